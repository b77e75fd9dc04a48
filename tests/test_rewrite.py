"""Jobs that know no layouts give the same rows when rewritten onto them."""

import datetime

import pytest
from pyspark.sql import functions as F

from splitforge import measures
from splitforge.catalog import table
from splitforge.layout import LayoutSpec
from splitforge.operators import colocate, index
from splitforge.plans.rewrite import Catalog, JobSpec, Predicate, choose, explain, optimize, plain


@pytest.fixture(scope="module")
def catalog(spark, sf):
    orders, lines = table(spark, sf, "orders"), table(spark, sf, "lineitem")
    layout = index.build(orders, "o_totalprice", LayoutSpec(split_rows=300, page_rows=16))
    index.add_secondary(layout, "o_custkey")
    co = colocate.build({"lineitem": (lines, "l_orderkey"), "orders": (orders, "o_orderkey")}, 4, {"lineitem": "l_shipdate"})
    return Catalog(spark, {"orders": orders, "lineitem": lines}, {"orders": [layout]}, {"orders": [(layout, "o_custkey")]}, (co,))


def jobs():
    price = lambda op, v: Predicate("o_totalprice", op, v)
    return [
        (JobSpec("orders", (price(">", 480_000.0),), columns=("o_orderkey",)), "index"),
        (JobSpec("orders", (price(">", 10_000.0), price("<=", 12_000.0)), columns=("o_orderkey",)), "index"),
        (JobSpec("orders", (price(">", 1_000.0),), columns=("o_orderkey",)), "scan"),
        (JobSpec("orders", (Predicate("o_custkey", "=", 7),), columns=("o_orderkey",)), "secondary"),
        (JobSpec("orders", (Predicate("o_orderstatus", "in", ("F",)), Predicate("", "sql", "o_orderkey % 3 = 1")), columns=("o_orderkey",)), "scan"),
        (JobSpec("orders", (), group=("o_orderstatus",), aggregates=(F.count("*").alias("n"),)), "scan"),
    ]


def test_selections(catalog):
    for job, kind in jobs():
        assert choose(catalog, "orders", job.filters).kind == kind, job
        assert measures.same_rows(optimize(job, catalog), plain(job, catalog))
        assert explain(job, catalog).first().choice == kind


def test_join(catalog):
    week = (Predicate("l_shipdate", ">=", datetime.datetime(2000, 1, 15)), Predicate("l_shipdate", "<", datetime.datetime(2000, 1, 23)))
    job = JobSpec("lineitem", week, ("orders", "l_orderkey", "o_orderkey"), group=("l_suppkey",), aggregates=(F.count("*").alias("n"),))
    assert explain(job, catalog).first().choice == "co-located indexed join"
    got = optimize(job, catalog)
    assert measures.exchanges(got) == 1
    assert measures.same_rows(got, plain(job, catalog))


@pytest.fixture(scope="module")
def kinds(spark):
    """Rows with a key of each kind, nulls among them, and an index on each."""
    import random
    from decimal import Decimal

    rng = random.Random(4)
    rows = []
    for k in range(400):
        moment = datetime.datetime(2000, 1, 1) + datetime.timedelta(hours=rng.randint(0, 24 * 60), microseconds=rng.choice([0, 1, 500_000]))
        row = (rng.choice([rng.randint(-20, 60), (1 << 63) - 1, -(1 << 63)]), Decimal(rng.randint(-2000, 6000)).scaleb(-2), rng.choice([rng.uniform(-5, 50), float(rng.randint(-5, 50))]), moment.date(), moment, moment, f"k{rng.randint(0, 60)}")
        rows.append((k, *(None if rng.random() < 0.05 else v for v in row)))
    df = spark.createDataFrame(rows, "id int, whole long, money decimal(10,2), real double, day date, naive timestamp_ntz, zoned timestamp, word string").repartition(1)
    path = index.new_path(spark, "kinds")
    df.write.parquet(path)
    df = spark.read.parquet(path)
    columns = df.columns[1:]
    layouts = {c: index.build(df, c, LayoutSpec(split_rows=60, page_rows=4)) for c in columns}
    return df, layouts


def test_bounds_between_keys(spark, kinds):
    """optimize gives plain's rows whatever the bounds: fractions, out of range, dates against times."""
    from decimal import Decimal

    df, layouts = kinds
    noon = datetime.datetime(2000, 1, 15, 12)
    values = {
        "whole": [5, 5.5, -3.2, Decimal("7.25"), 1 << 63, -(1 << 63) - 1, 1 << 70, (1 << 63) - 1, -(1 << 63), 1e300, float("inf"), None, 2.0],
        "money": [10, 10.005, 10.01, Decimal("10.005"), Decimal("10.01"), -3.999, 1e9, None], "real": [5, 5.5, Decimal("5.5"), float("inf"), -float("inf"), 0.0, None],
        "day": [datetime.date(2000, 1, 15), noon, datetime.datetime(2000, 1, 15), None], "naive": [noon, datetime.date(2000, 1, 15), noon + datetime.timedelta(microseconds=1), None],
        "zoned": [noon, noon.replace(tzinfo=datetime.timezone(datetime.timedelta(hours=5))), datetime.date(2000, 1, 15), None], "word": ["k3", "", "k", "zz", None],
    }
    jobs = []
    for column, some in values.items():
        predicates = [Predicate(column, op, v) for op in ("=", "<", "<=", ">", ">=") for v in some]
        predicates += [Predicate(column, "between", (a, b)) for a, b in zip(some, some[1:], strict=False)] + [Predicate(column, "in", tuple(some[:3]))]
        jobs += [(column, p) for p in predicates]
    served = 0
    for column, p in jobs:
        stock, stored = df.where(p.sql(df.schema[column].dataType)), layouts[column]
        ranges = p.ranges(df.schema[column].dataType)
        want = sorted(r.id for r in stock.select("id").collect())
        if ranges is not None:
            served += 1
            got = index.read(stored, ranges, ["id", column]).where(p.sql(df.schema[column].dataType)).select("id")
            assert sorted(r.id for r in got.collect()) == want, p
    assert served > 0.85 * len(jobs)
    job = JobSpec("t", (Predicate("whole", "<", 5.5), Predicate("whole", ">", -3.2)), columns=("id",))
    catalog = Catalog(spark, {"t": df}, {"t": [layouts["whole"]]})
    assert measures.same_rows(optimize(job, catalog), plain(job, catalog))
