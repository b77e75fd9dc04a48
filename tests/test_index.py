"""Indexed layouts: every access path gives what a scan gives, and reads little."""

import random

import pytest
from pyspark.sql import functions as F

from splitforge import measures
from splitforge.catalog import table
from splitforge.functions.ranges import KeyRange
from splitforge.layout import LayoutSpec
from splitforge.operators import index
from splitforge.session import new_path


@pytest.fixture(scope="module")
def layout(spark, sf):
    return index.build(table(spark, sf, "orders"), "o_totalprice", LayoutSpec(split_rows=200, page_rows=16))


@pytest.mark.parametrize("spec", [{}, {"arrangement": "range"}, {"sort": "local"}, {"part": (40, 120)}])
def test_index_equals_scan(spark, sf, spec):
    lay = index.build(table(spark, sf, "orders"), "o_totalprice", LayoutSpec(split_rows=200, page_rows=16, **spec))
    assert measures.same_rows(lay.rows(), table(spark, sf, "orders"))
    rng = random.Random(3)
    for _ in range(3):
        lo = rng.uniform(0, 500_000)
        r = KeyRange(lo, lo + rng.choice([0.0, 5_000.0, 200_000.0]), rng.random() < 0.5, rng.random() < 0.5)
        want = table(spark, sf, "orders").where(r.on(F.col("o_totalprice")))
        for access in ("index", "scan", "auto"):
            assert measures.same_rows(index.read(lay, r, access=access), want)


def test_both_sorts_store_the_same(spark, sf, layout):
    other = index.build(table(spark, sf, "orders"), "o_totalprice", LayoutSpec(split_rows=200, page_rows=16, sort="local"))
    assert measures.same_rows(layout.data().select("o_orderkey", "split_id", "ikey"), other.data().select("o_orderkey", "split_id", "ikey"))


def test_headers_and_footers(spark, sf, layout):
    rows = table(spark, sf, "orders").count()
    assert layout.headers().agg(F.sum("n_rows")).first()[0] == rows
    assert layout.headers().count() == -(-rows // 200)
    assert measures.footers_tile(layout)
    walked = {r.split_id: r.split_start for r in index.footer_walk(layout).collect()}
    assert walked == {r.split_id: r.split_start for r in layout.footers().collect()}
    disorder = layout.data().withColumn("before", F.expr("lag(ikey) over (partition by split_id order by pos)")).where("before > ikey").count()
    assert disorder == 0


def test_rows_read_are_bounded(spark, sf):
    lines = table(spark, sf, "lineitem")
    lay = index.build(lines, "l_shipdate", LayoutSpec(split_rows=3000, page_rows=64, file_options={"parquet.block.size": "65536", "parquet.page.row.count.limit": "64", "parquet.page.size": "4096"}))
    import datetime

    r = lay.range(datetime.datetime(2000, 1, 15), datetime.datetime(2000, 1, 23))
    got = index.read(lay, r, ["l_orderkey", "l_shipdate"])
    splits = lay.headers().count()
    assert measures.scan_rows(got) <= got.count() + splits * 64 * 4
    assert "PushedFilters" in measures.plan_text(got)


def test_directory_overhead(spark, sf):
    lay = index.build(table(spark, sf, "lineitem"), "l_partkey", LayoutSpec(split_rows=3000, page_rows=128))
    assert measures.index_overhead(lay) < 0.02


def test_scan_plan_rows(spark, layout):
    r = KeyRange(100_000.0, 120_000.0)
    keys = {}
    for row in layout.data().select("split_id", "ikey").collect():
        keys.setdefault(row.split_id, []).append(row.ikey)
    for row in index.scan_plan(layout, r).collect():
        below = sum(k < r.lo for k in keys[row.split_id])
        assert row.row_from == (below if row["class"] in ("left", "full", "point") else 0)


def test_secondary_inverted_compact(spark, sf, layout):
    index.add_secondary(layout, "o_custkey")
    want = table(spark, sf, "orders").where("o_custkey between 5 and 9")
    assert measures.same_rows(index.read_secondary(layout, "o_custkey", KeyRange(5, 9, True, True)), want)
    merged = index.compact(layout, 4)
    assert measures.same_rows(merged.rows(), table(spark, sf, "orders"))
    assert merged.headers().count() == -(-layout.headers().count() // 4)


def test_null_keys_one_row_and_no_rows(spark):
    path = new_path(spark, "nulls")
    spark.createDataFrame([(1, None), (2, 5), (3, None), (4, 2)], "id long, k long").coalesce(1).write.parquet(path)
    lay = index.build(spark.read.parquet(path), "k", LayoutSpec(split_rows=10))
    assert {r.id for r in index.read(lay, KeyRange()).collect()} == {2, 4}
    assert {r.id for r in index.null_rows(lay).collect()} == {1, 3}
    assert lay.headers().first().n_null_keys == 2
    empty = new_path(spark, "empty")
    spark.createDataFrame([], "id long, k long").write.parquet(empty)
    none = index.build(spark.read.parquet(empty), "k", LayoutSpec(split_rows=10))
    assert index.read(none, KeyRange(1, 2)).count() == 0


def test_missing_manifests_fall_back_to_a_scan(spark, layout):
    bare = new_path(spark, "bare")
    layout.data().write.partitionBy("split_id").parquet(f"{bare}/data")
    lay = index.open_layout(spark, bare, "o_totalprice", layout.rows(), layout.spec)
    assert not lay.has_manifests
    r = KeyRange(100_000.0, 120_000.0)
    assert measures.same_rows(index.read(lay, r), index.read(layout, r))


def test_split_size_trades_tasks_for_coverage(spark, sf):
    small, large = (index.build(table(spark, sf, "orders"), "o_totalprice", LayoutSpec(split_rows=n)) for n in (100, 400))
    r = KeyRange(400_000.0, None)
    assert small.headers().count() == pytest.approx(4 * large.headers().count(), abs=4)
    assert measures.coverage(large, r)[2] > 3 * measures.coverage(small, r)[2]
    a, b = (measures.recovery_rows(150_000, n, 10)["lost_per_task"] for n in (1000, 4000))
    assert b == 4 * a


def test_sidecar_is_optional(spark, sf):
    from splitforge.sources.splits import InlineSplitSource

    lay = index.build(table(spark, sf, "orders"), "o_totalprice", LayoutSpec(split_rows=200, page_rows=16, index_placement="inline"))
    spark.dataSource.register(InlineSplitSource)
    for lo, hi in ((100_000.0, 120_000.0), (0.0, 1e9), (7.0, 8.0)):
        rows = spark.read.format("inline_splits").schema(lay.stored_schema).option("lo", str(lo)).option("hi", str(hi)).load(f"{lay.path}/_inline")
        got = rows.where(KeyRange(lo, hi, True, True).on(F.col("ikey"))).select(*lay.columns)
        assert measures.same_rows(got, index.read(lay, KeyRange(lo, hi, True, True)))
