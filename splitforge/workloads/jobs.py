"""Jobs on the ten hooks, relational algebra on them, rewritten jobs and the fault models."""

from __future__ import annotations

import datetime
import decimal
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import measures
from ..catalog import table
from ..operators import pipeline, relational, trace
from ..operators.pipeline import JobHooks
from ..plans.rewrite import Catalog, JobSpec, Predicate, optimize
from ..registry import register
from . import stored
from .indexes import COLUMNS, PRICE_SQL, SPLIT_SIZES, WEEK
from .joins import _task_sql, money


def group_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of cents and count for each flag, with a pre-reduce over each batch of map output."""

    def reduce_group(rows: pa.Table) -> pa.Table:
        return pa.table({"l_returnflag": rows.column(0).slice(0, 1), "n": pa.array([pc.sum(rows.column("n")).as_py()], pa.int64()), "cents": pa.array([pc.sum(rows.column("cents")).as_py()], pa.int64())})

    schema = "l_returnflag string, n long, cents long"
    hooks = JobHooks(
        map_item=[F.col("l_returnflag"), F.lit(1).cast("long").alias("n"), (money("l_extendedprice") * 100).cast("long").alias("cents")],
        pre_reduce=lambda df: df.mapInArrow(pipeline.partial_sums(["l_returnflag"], {"n": "n", "cents": "cents"}), schema),
        group_key=["l_returnflag"], reduce_group=reduce_group, reduce_schema=schema,
    )
    return pipeline.run_job(table(spark, sf_dir, "lineitem"), hooks)


def map_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    hooks = JobHooks(map_item=lambda rows: rows.where("l_quantity > 49").select("l_orderkey", "l_linenumber", "l_quantity"))
    return pipeline.run_job(table(spark, sf_dir, "lineitem"), hooks)


def multimap_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A map that gives many items for one: token counts."""

    def reduce_group(rows: pa.Table) -> pa.Table:
        return pa.table({"token": rows.column("token").slice(0, 1), "n": pa.array([pc.sum(rows.column("n")).as_py()], pa.int64())})

    hooks = JobHooks(
        map_item=lambda rows: rows.select(F.explode(F.split("text", " ")).alias("token")).where("token <> ''"),
        pre_reduce=lambda rows: rows.groupBy("token").agg(F.count("*").alias("n")),
        group_key=["token"], reduce_group=reduce_group, reduce_schema="token string, n long",
    )
    return pipeline.run_job(table(spark, sf_dir, "documents"), hooks)


def _flag_sums(on: bool):
    """Counts and cents for each flag by a job whose reduce gets whole runs, with the pre-reduce on or off."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema = "l_returnflag string, n long, cents long"
        hooks = JobHooks(
            map_item=[F.col("l_returnflag"), F.lit(1).cast("long").alias("n"), (money("l_extendedprice") * 100).cast("long").alias("cents")],
            pre_reduce=(lambda df: df.mapInArrow(pipeline.partial_sums(["l_returnflag"], {"n": "n", "cents": "cents"}), schema)) if on else None,
            group_key=["l_returnflag"], reduce_runs=lambda rows: next(_added(rows, ["l_returnflag"], ["n", "cents"])), reduce_schema=schema,
        )
        return pipeline.run_job(table(spark, sf_dir, "lineitem"), hooks)

    return run


def _added(rows: pa.Table, keys: list[str], sums: list[str]):
    out = rows.group_by(keys, use_threads=False).aggregate([(c, "sum") for c in sums])
    yield out.select([*keys, *[f"{c}_sum" for c in sums]]).rename_columns([*keys, *sums])


def combine_effect(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items that the maps gave and that reach the reducers after a pre-reduce, in each of eight fixed parts."""
    hooks = JobHooks(
        map_item=[F.pmod("l_orderkey", F.lit(8)).cast("int").alias("part"), F.col("l_suppkey"), F.lit(1).cast("long").alias("before")],
        pre_reduce=lambda rows: rows.groupBy("part", "l_suppkey").agg(F.sum("before").alias("before")),
        route_key=lambda n: F.pmod("part", F.lit(n)), order_key=[F.col("part")], group_key=["part"],
        reduce_runs=lambda rows: next(_added(rows.append_column("after", pa.array([1] * len(rows), pa.int64())), ["part"], ["before", "after"])),
        reduce_schema="part int, before long, after long",
    )
    return pipeline.run_job(table(spark, sf_dir, "lineitem"), hooks)


#: Order keys of a block, blocks of a split, items that a mapper's memory holds, and reducers of the planned job.
_PLAN_KEYS, _PLAN_BLOCKS, _PLAN_BUDGET, _PLAN_REDUCERS = 250, 2, 620, 2


def job_plan_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operators in the plan of a job over ``lineitem``, cut by order key, whose maps keep lines of more than 25 pieces and spill them."""
    cut = table(spark, sf_dir, "lineitem").where("l_orderkey IS NOT NULL").select(F.floor(F.col("l_orderkey") / _PLAN_KEYS).alias("block_id"), F.when(F.col("l_quantity") > 25, 1).alias("kept"))
    blocks = cut.groupBy("block_id").agg(F.count("kept").alias("items"))
    splits = pipeline.plan_splits(blocks, _PLAN_BLOCKS).groupBy("split_id").agg(F.min("block_id").alias("first_block"), F.count("*").alias("blocks"), F.sum("items").alias("items"))
    return trace.job_plan_over(splits, _PLAN_REDUCERS, _PLAN_BUDGET).groupBy("subplan", "op").agg(F.count("*").alias("n"))


_PLAN_SQL = f"""WITH s AS (SELECT l_orderkey // {_PLAN_KEYS * _PLAN_BLOCKS} AS split_id, count(DISTINCT l_orderkey // {_PLAN_KEYS}) AS blocks, count(*) FILTER (WHERE l_quantity > 25) AS items FROM lineitem WHERE l_orderkey IS NOT NULL GROUP BY 1),
  m AS (SELECT blocks, greatest(1, ceil(items / {int(_PLAN_BUDGET * trace.SPILL_SHARE)}))::BIGINT AS spills FROM s),
  t AS (SELECT count(*) AS mappers, sum(blocks) AS blocks, sum(spills) AS spills, count(*) FILTER (WHERE spills > 1) AS merged, count(*) FILTER (WHERE spills >= 3) AS regrouped FROM m)
SELECT subplan, op, n::BIGINT AS n FROM t, LATERAL (VALUES ('load', 'cut', 1), ('load', 'store', blocks), ('map', 'plan', 1), ('map', 'scan', mappers), ('map', 'read_items', mappers), ('map', 'map', mappers),
  ('map', 'partition_by_memory', mappers), ('map', 'partition_by_route', spills), ('map', 'sort', spills), ('map', 'group', spills + regrouped), ('map', 'pre_reduce', spills + regrouped), ('map', 'store_spill', spills),
  ('map', 'merge', merged), ('map', 'store', merged), ('shuffle', 'fetch', mappers * {_PLAN_REDUCERS}), ('reduce', 'merge', {_PLAN_REDUCERS}), ('reduce', 'group', {_PLAN_REDUCERS}), ('reduce', 'reduce', {_PLAN_REDUCERS}), ('reduce', 'store', {_PLAN_REDUCERS})) v(subplan, op, n)
WHERE n > 0"""


def block_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the blocks that a file is cut in, 1,000 rows each."""
    blocks = pipeline.cut_blocks(table(spark, sf_dir, "orders"), 1000)
    return blocks.groupBy("block_id").agg(F.count("*").alias("rows"))


def blocks_to_splits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks and rows of each split, three blocks to a split."""
    splits = pipeline.plan_splits(pipeline.cut_blocks(table(spark, sf_dir, "orders"), 1000), 3)
    return splits.groupBy("split_id").agg(F.count_distinct("block_id").alias("blocks"), F.count("*").alias("rows"))


#: The tables are one file each, so a file's blocks are the table's.
_BLOCKS_SQL = "SELECT b AS block_id, least(1000, n - b * 1000)::BIGINT AS rows FROM (SELECT count(*) AS n FROM orders), range(1000000) t(b) WHERE b * 1000 < n"


def mod_route(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that each of five reducers gets under modulo routing."""
    schema = "reducer int, n long"

    def reduce_group(rows: pa.Table) -> pa.Table:
        return pa.table({"reducer": rows.column("reducer").slice(0, 1), "n": pa.array([len(rows)], pa.int64())})

    hooks = JobHooks(
        map_item=[F.pmod("o_orderkey", F.lit(5)).cast("int").alias("reducer")], route_key=lambda n: F.pmod("reducer", F.lit(n)),
        group_key=["reducer"], reduce_group=reduce_group, reduce_schema=schema,
    )
    return pipeline.run_job(table(spark, sf_dir, "orders"), hooks, 5)


def route_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Under the default hash routing: reducers that got rows, all rows, and rows that a reducer got of another's keys."""
    route = pipeline.default_route(["o_orderkey"])
    hooks = JobHooks(
        map_item=[F.col("o_orderkey"), route(8).cast("int").alias("reducer")], group_key=["o_orderkey"],
        reduce_runs=lambda rows: next(_added(rows.append_column("n", pa.array([1] * len(rows), pa.int64())), ["reducer"], ["n"])), reduce_schema="reducer int, n long",
    )
    got = pipeline.run_job(table(spark, sf_dir, "orders"), hooks, 8).withColumn("place", F.spark_partition_id())
    return got.agg(F.count_distinct("reducer").alias("reducers"), F.sum("n").alias("rows"), F.sum(F.when(F.col("place") != F.col("reducer"), F.col("n")).otherwise(0)).alias("misplaced"))


def ra_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.group(table(spark, sf_dir, "lineitem"), ["l_returnflag", "l_linestatus"], "l_linenumber")


def ra_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    left = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    return relational.join(left, table(spark, sf_dir, "nation").select("n_nationkey", "n_name"), ("s_nationkey", "n_nationkey"))


def ra_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k"))
    return relational.union(a, table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k")))


def catalog(spark: SparkSession, sf_dir: str) -> Catalog:
    tables = {t: table(spark, sf_dir, t) for t in ("orders", "lineitem")}
    layouts = {"orders": [stored.indexed(spark, sf_dir, "orders", "o_totalprice", arrangement="arrival", split_rows=2000)]}
    return Catalog(spark, tables, layouts, {}, (stored.visits_and_pages(spark, sf_dir),))


def rewrite_selection(spark: SparkSession, sf_dir: str) -> DataFrame:
    return optimize(JobSpec("orders", (Predicate("o_totalprice", ">", 499000.0),), columns=COLUMNS), catalog(spark, sf_dir))


def rewrite_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    week = (Predicate("l_shipdate", ">=", WEEK[0]), Predicate("l_shipdate", "<", WEEK[1]))
    sums = (F.sum(money("l_extendedprice")).cast("double").alias("revenue"), (F.sum(money("o_totalprice")).cast("double") / F.count("*")).alias("avg_rank"), F.count("*").alias("visits"))
    job = JobSpec("lineitem", week, ("orders", "l_orderkey", "o_orderkey"), group=("l_suppkey",), aggregates=sums, order=(F.desc("revenue"), F.col("l_suppkey")), limit=1)
    return optimize(job, catalog(spark, sf_dir))


#: Nodes that ``lineitem`` is dealt to by order key.
_NODES = 10


def slowdown(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each of ten nodes of ``lineitem`` that may fail, the rows that the busiest node works off without and with the failure, and the slowdown.

    The lost node's rows are done again by the others, in equal parts.
    """
    held = table(spark, sf_dir, "lineitem").groupBy(F.pmod("l_orderkey", F.lit(_NODES)).alias("node")).agg(F.count("*").alias("rows"))
    others = held.select(F.col("node").alias("other"), F.col("rows").alias("own"))
    runs = held.join(F.broadcast(others), F.col("node") != F.col("other")).groupBy("node").agg(
        F.greatest(F.max("own"), F.max("rows")).cast("double").alias("normal"), F.max(F.col("own") + F.col("rows") / (_NODES - 1)).alias("failure")
    )
    signed, percent = measures.slowdown(F.col("normal"), F.col("failure"))
    return runs.select("node", "normal", "failure", signed.alias("slowdown_signed"), percent.alias("slowdown_pct"))


_SLOWDOWN_SQL = f"""WITH h AS (SELECT l_orderkey % {_NODES} AS node, count(*) AS rows FROM lineitem GROUP BY 1),
  r AS (SELECT a.node, greatest(max(b.rows), max(a.rows))::DOUBLE AS normal, max(b.rows + a.rows / {_NODES - 1}) AS failure FROM h a JOIN h b ON a.node <> b.node GROUP BY 1)
SELECT node, normal, failure, (normal - failure) / normal * 100 AS slowdown_signed, (failure - normal) / normal * 100 AS slowdown_pct FROM r"""


def recovery_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows done again after one of ten nodes fails half-way, for each split size."""
    n = table(spark, sf_dir, "orders").count()
    rows = [(s, m["splits"], m["finished_lost"], m["redone"]) for s in SPLIT_SIZES for m in [measures.recovery_rows(n, s, 10)]]
    return spark.createDataFrame(rows, "split_rows int, splits long, finished_lost long, redone long")


_RECOVERY_SQL = f"""WITH t AS (SELECT count(*) AS n FROM orders), s AS (SELECT split_rows, n, ceil(n / split_rows)::BIGINT AS splits, least(split_rows, n) AS per FROM t, (VALUES {", ".join(f"({x})" for x in SPLIT_SIZES)}) v(split_rows)),
  d AS (SELECT *, ceil(splits / 10)::BIGINT AS own, floor(ceil(splits / 10) * 0.5)::BIGINT AS done FROM s)
SELECT split_rows, splits, (done * per)::BIGINT AS finished_lost, least(n, (done + least(2, own - done)) * per)::BIGINT AS redone FROM d"""


def straggler(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Modelled finish times with one of ten nodes five times slower: work pushed to it all the same, and whether running its
    last tasks again on a replica is faster."""
    n = table(spark, sf_dir, "lineitem").count()
    spans = [(s, *[measures.makespan(s, n, 10, 5.0, policy) for policy in ("push", "replica")]) for s in SPLIT_SIZES]
    return spark.createDataFrame([(s, float(push), replica < push) for s, push, replica in spans], "split_rows int, push double, replica_faster boolean")


_STRAGGLER_SQL = f"""SELECT split_rows, (ceil(ceil((SELECT count(*) FROM lineitem) / split_rows) / 10) * split_rows * 5)::DOUBLE AS push, true AS replica_faster
FROM (VALUES {", ".join(f"({s})" for s in SPLIT_SIZES)}) v(split_rows)"""

#: Bounds that are no keys: (table, column, operator, value, the same in SQL).
BOUNDS = [
    ("lineitem", "l_partkey", "<", 5.5, "l_partkey < 5.5"), ("lineitem", "l_partkey", "=", 5.5, "l_partkey = 5.5"), ("lineitem", "l_partkey", ">=", 4.1, "l_partkey >= 4.1"),
    ("lineitem", "l_partkey", "between", (2.5, 7.5), "l_partkey BETWEEN 2.5 AND 7.5"), ("lineitem", "l_partkey", "<", 1 << 70, "true"), ("lineitem", "l_partkey", ">", 1 << 70, "false"),
    ("lineitem", "l_partkey", "in", (3, 4.5, 9), "l_partkey IN (3, 9)"), ("lineitem", "l_shipdate", "<", datetime.datetime(2000, 1, 15, 12), "l_shipdate < TIMESTAMP '2000-01-15 12:00:00'"),
    ("lineitem", "l_shipdate", ">=", datetime.date(2000, 1, 15), "l_shipdate >= TIMESTAMP '2000-01-15'"), ("orders", "o_totalprice", ">", 400_000, "o_totalprice > 400000"),
    ("orders", "o_totalprice", "<=", decimal.Decimal("20000.005"), "o_totalprice <= 20000.005"), ("orders", "o_totalprice", "between", (499000.0, None), "false"),
]


def rewrite_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of predicates whose bounds lie between keys, beyond them, or of other types, by the rewriter."""
    tables = {t: table(spark, sf_dir, t) for t in ("orders", "lineitem")}
    layouts = {"orders": [stored.indexed(spark, sf_dir, "orders", "o_totalprice", arrangement="arrival", split_rows=2000)],
               "lineitem": [stored.indexed(spark, sf_dir, "lineitem", "l_partkey"), stored.indexed(spark, sf_dir, "lineitem", "l_shipdate")]}
    stock = Catalog(spark, tables, layouts)
    out = []
    for k, (name, column, op, value, _) in enumerate(BOUNDS):
        found = optimize(JobSpec(name, (Predicate(column, op, value),), aggregates=(F.count("*").alias("rows"),)), stock)
        out.append(found.select(F.lit(k).alias("bound"), "rows"))
    return reduce(DataFrame.unionByName, out)


_BOUNDS_SQL = " UNION ALL ".join(f"SELECT {k} AS bound, count(*) AS rows FROM {t} WHERE {w}" for k, (t, *_, w) in enumerate(BOUNDS))


register("q_job_group_sum", group_sum, "SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) * 100 AS BIGINT) AS cents FROM lineitem GROUP BY 1")
for _name, _on in {"q_job_prereduce_on": True, "q_job_prereduce_off": False}.items():
    register(_name, _flag_sums(_on), "SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) * 100 AS BIGINT) AS cents FROM lineitem GROUP BY 1")
register("q_job_map_only", map_only, "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity > 49")
register("q_multimap_tokens", multimap_tokens, "SELECT token, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS token FROM documents) t WHERE token <> '' GROUP BY 1")
register("q_combine_effect", combine_effect, "SELECT (l_orderkey % 8)::INT AS part, count(*) AS before, count(DISTINCT l_suppkey) AS after FROM lineitem GROUP BY 1")
register("q_job_plan_ops", job_plan_ops, _PLAN_SQL)
register("q_block_sizes", block_sizes, _BLOCKS_SQL)
register("q_blocks_to_splits", blocks_to_splits, f"SELECT block_id // 3 AS split_id, count(*) AS blocks, sum(rows)::BIGINT AS rows FROM ({_BLOCKS_SQL}) GROUP BY 1")
register("q_mod_route", mod_route, "SELECT (o_orderkey % 5)::INT AS reducer, count(*) AS n FROM orders GROUP BY 1")
register("q_route_histogram", route_histogram, "SELECT 8::BIGINT AS reducers, count(*) AS rows, 0::BIGINT AS misplaced FROM orders")
register("q_ra_select", lambda s, d: relational.select(table(s, d, "part"), F.col("p_size") > 40), "SELECT * FROM part WHERE p_size > 40")
register("q_ra_project", lambda s, d: relational.project(table(s, d, "part"), "p_partkey", "p_brand"), "SELECT p_partkey, p_brand FROM part")
register("q_ra_group", ra_group, "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_linenumber)::BIGINT AS total FROM lineitem GROUP BY 1, 2")
register("q_ra_join", ra_join, "SELECT s_suppkey, s_nationkey, n_nationkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
register("q_ra_union", ra_union, "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")
register("q_ra_distinct", lambda s, d: relational.distinct(table(s, d, "part"), ["p_brand", "p_size"]), "SELECT DISTINCT p_brand, p_size FROM part")
register("q_ra_sort", lambda s, d: relational.sort(table(s, d, "orders").select("o_orderkey"), "o_orderkey"), "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey) AS place FROM orders")
register("q_rewrite_selection", rewrite_selection, PRICE_SQL)
register("q_rewrite_join", rewrite_join, _task_sql())
register("q_slowdown", slowdown, _SLOWDOWN_SQL)
register("q_recovery_rows", recovery_rows, _RECOVERY_SQL)
register("q_straggler", straggler, _STRAGGLER_SQL)
register("q_rewrite_bounds", rewrite_bounds, _BOUNDS_SQL)
