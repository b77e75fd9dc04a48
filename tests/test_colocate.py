"""Joins without shuffles equal joins with shuffles."""

import pytest
from pyspark.sql import functions as F

from splitforge import baselines, measures
from splitforge.catalog import table
from splitforge.operators import colocate, related
from splitforge.workloads.joins import week_range


@pytest.fixture(scope="module")
def pair(spark, sf):
    return {"lineitem": (table(spark, sf, "lineitem"), "l_orderkey"), "orders": (table(spark, sf, "orders"), "o_orderkey")}


@pytest.fixture(scope="module")
def stored(pair):
    return colocate.build(pair, 4, {"lineitem": "l_shipdate"})


COLUMNS = ["l_orderkey", "l_linenumber", "l_extendedprice", "o_orderkey", "o_totalprice"]


def test_no_exchange_and_same_rows(spark, pair, stored):
    stock = baselines.repartition_join(pair["lineitem"][0], pair["orders"][0], ("l_orderkey", "o_orderkey")).select(COLUMNS)
    for strategy in ("merge", "shuffle_hash"):
        joined = colocate.join(stored, "lineitem", "orders", strategy=strategy)
        assert measures.exchanges(joined) == 0
        assert all(measures.bucketed_scans(joined))
        assert measures.same_rows(joined.select(COLUMNS), stock)
    again = colocate.join_reshuffle(stored, "lineitem", "orders")
    assert measures.exchanges(again) == 2 and measures.exchanges(stock) == 2
    assert measures.same_rows(again.select(COLUMNS), stock)


def test_indexed_join_has_one_shuffle_for_the_groups(pair, stored):
    week = colocate.join_indexed(stored, "lineitem", "orders", week_range())
    assert measures.exchanges(week) == 0
    grouped = colocate.join_group(week, ["l_suppkey"], F.count("*").alias("n"))
    assert measures.exchanges(grouped) == 1
    plain = pair["lineitem"][0].where("l_shipdate >= '2000-01-15' and l_shipdate < '2000-01-23'").join(pair["orders"][0], F.col("l_orderkey") == F.col("o_orderkey"))
    assert measures.same_rows(week.select(COLUMNS), plain.select(COLUMNS))


def test_secondary_over_co_groups(pair, stored):
    entries = colocate.add_secondary(stored, "lineitem", "l_shipdate")
    got = colocate.join_secondary(stored, "lineitem", entries, "orders", week_range())
    want = colocate.join_indexed(stored, "lineitem", "orders", week_range())
    assert measures.same_rows(got.select(COLUMNS), want.select(COLUMNS))


def test_index_on_the_join_key_is_not_sorted_anew(pair):
    lay = colocate.build(pair, 4, {"lineitem": "l_orderkey"})
    from splitforge.functions.ranges import KeyRange

    got = colocate.join_indexed(lay, "lineitem", "orders", KeyRange(10, 50))
    want = pair["lineitem"][0].where("l_orderkey >= 10 and l_orderkey < 50").join(pair["orders"][0], F.col("l_orderkey") == F.col("o_orderkey"))
    assert measures.same_rows(got.select(COLUMNS), want.select(COLUMNS))


@pytest.mark.parametrize("batch", [1, 3, 8192])
def test_stream_join_of_the_worked_example(spark, batch):
    t = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c"), (4, "d"), (None, "n")], "k int, t string")
    s = spark.createDataFrame([(1, "x"), (2, "y"), (2, "z"), (3, "w"), (4, "v"), (None, "m")], "k2 long, s string")
    lay = colocate.build_interleaved({"t": (t, "k"), "s": (s, "k2")}, 2)
    got = {(r.jk, r.t, r.s) for r in colocate.join_stream(lay, batch).collect()}
    assert got == {(1, "a", "x"), (1, "b", "x"), (2, "c", "y"), (2, "c", "z"), (4, "d", "v")}
    assert colocate.read_interleaved(lay, "t").count() == 5


def test_stream_join_of_an_empty_side(spark):
    t = spark.createDataFrame([], "k long, t string")
    s = spark.createDataFrame([(1, "x")], "k2 long, s string")
    assert colocate.join_stream(colocate.build_interleaved({"t": (t, "k"), "s": (s, "k2")}, 2)).count() == 0


def test_no_group_straddles_tasks(spark, pair):
    lay = colocate.build_interleaved(pair, 4, {"parquet.block.size": "32768", "parquet.enable.dictionary": "false"})
    old = spark.conf.get("spark.sql.files.maxPartitionBytes")
    spark.conf.set("spark.sql.files.maxPartitionBytes", "60000")
    try:
        joined = colocate.join_stream(lay)
        assert measures.exchanges(joined) == 0
        per_task = joined.select("jk", F.spark_partition_id().alias("p")).distinct().groupBy("jk").count().where("count > 1").count()
        assert per_task == 0
        assert measures.same_rows(joined.select(COLUMNS), baselines.repartition_join(pair["lineitem"][0], pair["orders"][0], ("l_orderkey", "o_orderkey")).select(COLUMNS))
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old)


def test_headers_cover_all_rows(pair, stored):
    heads = stored.headers().groupBy("rel").agg(F.sum("n_rows").alias("n"), F.count("*").alias("splits")).collect()
    assert {h.rel: h.n for h in heads} == {n: df.count() for n, (df, _) in pair.items()}
    assert all(h.splits == 4 for h in heads)


def test_multiway_in_one_round(spark, sf):
    c, o, line = (table(spark, sf, t) for t in ("customer", "orders", "lineitem"))
    got = related.one_round_multiway(c, o, line, ("c_custkey", "o_custkey"), ("o_orderkey", "l_orderkey"), (2, 3))
    want = c.join(o, F.col("c_custkey") == F.col("o_custkey")).join(line, F.col("o_orderkey") == F.col("l_orderkey"))
    assert measures.same_rows(got.select("c_custkey", *COLUMNS), want.select("c_custkey", *COLUMNS))


def test_directories_of_co_splits(spark, pair, stored):
    """Every page's first key is stored; the rows they give for a week hold all of its lines, null dates or not."""
    r = week_range()
    trees = stored.directories("lineitem")
    rows = spark.table(stored.tables["lineitem"]).select("pos", "ikey", F.regexp_extract(F.col("_metadata.file_name"), r"_(\d{5})(?:\.|-)", 1).cast("long").alias("split_id")).collect()
    assert set(trees) == {x.split_id for x in rows}
    for split, tree in trees.items():
        first, end = tree.rows(r)
        mine = [x for x in rows if x.split_id == split]
        assert all(first <= x.pos < end for x in mine if r.holds(x.ikey))
        assert end - first <= sum(r.holds(x.ikey) for x in mine) + 2 * colocate.PAGE_ROWS
    nulls = pair["lineitem"][0].withColumn("l_shipdate", F.when(F.col("l_linenumber") > 1, F.col("l_shipdate")))
    lay = colocate.build({"lineitem": (nulls, "l_orderkey"), "orders": pair["orders"]}, 3, {"lineitem": "l_shipdate"})
    want = nulls.where("l_shipdate >= timestamp_ntz'2000-01-15' and l_shipdate < timestamp_ntz'2000-01-23'").count()
    assert colocate.join_indexed(lay, "lineitem", "orders", r).count() == want > 0


def test_stream_join_of_a_hot_key(spark):
    """One key with many rows on both sides, over many batches: the product comes in pieces."""
    t = spark.range(300).select(F.lit(7).cast("long").alias("k"), F.col("id").alias("a")).union(spark.range(20).select("id", F.col("id") + 1000))
    s = spark.range(500).select(F.lit(7).cast("long").alias("k2"), F.col("id").alias("b")).union(spark.range(20).select("id", "id"))
    lay = colocate.build_interleaved({"t": (t, "k"), "s": (s, "k2")}, 2)
    got = colocate.join_stream(lay, 64)
    assert measures.same_rows(got.select("k", "a", "b"), t.join(s, F.col("k") == F.col("k2")).select("k", "a", "b"))


@pytest.mark.parametrize("at_once", [False, True])
def test_runs_over_batch_edges(at_once):
    import pyarrow as pa

    from splitforge.operators.pipeline import group_runs

    keys = [None, None, 1, 1, 1, 2, 3, 3, 3, 3, 3, 4]
    for size in (1, 2, 3, 5, 12):
        table = pa.table({"k": pa.array(keys, pa.int64()), "v": pa.array(range(12), pa.int64())})
        seen = []

        def take(rows):
            seen.append(rows.column("k").to_pylist())
            return rows

        out = list(group_runs(["k"], take, at_once)(iter(table.to_batches(max_chunksize=size))))
        assert [v for b in out for v in b.column(1).to_pylist()] == list(range(12))
        if not at_once:
            assert seen == [[None] * 2, [1] * 3, [2], [3] * 5, [4]]
        assert sum(len(set(x)) for x in seen) == 5  # no key is cut
