"""Joins: the experiment task in all variants, and the aggregate over the whole join."""

from __future__ import annotations

import datetime

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import baselines, measures
from ..catalog import table
from ..functions.keys import key_value, order_key
from ..functions.ranges import KeyRange
from ..operators import colocate, related
from ..registry import register
from ..session import planned_with
from . import stored
from .indexes import WEEK, WEEK_SQL

MONEY = "decimal(18,2)"


def money(column: str) -> Column:
    return F.col(column).cast(MONEY)


# ------------------------------------------------------- the whole join, summed by priority


def by_priority(joined: DataFrame) -> DataFrame:
    return colocate.join_group(joined, ["o_orderpriority"], F.count("*").alias("n"), F.sum(money("l_extendedprice")).cast("double").alias("revenue"))


BY_PRIORITY_SQL = """SELECT o_orderpriority, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue
FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"""


def _pair(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")


def join_stock(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_priority(baselines.repartition_join(*_pair(spark, sf_dir), ("l_orderkey", "o_orderkey")))


def join_reshuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_priority(colocate.join_reshuffle(stored.plain_pair(spark, sf_dir), "lineitem", "orders"))


def join_colocated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_priority(colocate.join(stored.plain_pair(spark, sf_dir), "lineitem", "orders", strategy="merge"))


def join_colocated_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_priority(colocate.join_stream(stored.interleaved_pair(spark, sf_dir)))


def join_shuffled_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = _pair(spark, sf_dir)
    return by_priority(lines.join(orders.hint("shuffle_hash"), lines.l_orderkey == orders.o_orderkey))


#: Largest stored bytes of a table that the broadcast variant sends to all tasks.
BROADCAST_BYTES = 64 << 20


def join_broadcast(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The small table is sent to all tasks if its size allows; beyond that the join shuffles."""
    lines, orders = _pair(spark, sf_dir)
    small = orders.select("o_orderkey", "o_orderpriority")
    size = int(str(small._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return by_priority(lines.join(F.broadcast(small) if size <= BROADCAST_BYTES else small, lines.l_orderkey == orders.o_orderkey))


def join_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = _pair(spark, sf_dir)
    make = lambda: colocate.build({"lineitem": (lines, "l_orderkey"), "orders": (orders, "o_orderkey")}, 4)
    return by_priority(colocate.join(stored.once(spark, sf_dir, "node pair", make), "lineitem", "orders", strategy="merge"))


# ------------------------------------------------------- the task: top source of a week


def week_range(end: datetime.datetime = WEEK[1]) -> KeyRange:
    from pyspark.sql import types as T

    return KeyRange(key_value(WEEK[0], T.TimestampNTZType()), key_value(end, T.TimestampNTZType()))


def top_source(joined: DataFrame, key: str = "l_suppkey", revenue: str = "l_extendedprice", rank: str = "o_totalprice", top: int | None = 1) -> DataFrame:
    """Per source the revenue, mean rank and visits; the ``top`` by revenue, ties to the smaller key."""
    sums = joined.groupBy(key).agg(F.sum(money(revenue)).alias("r"), F.sum(money(rank)).alias("s"), F.count("*").alias("visits"))
    out = sums.select(key, F.col("r").cast("double").alias("revenue"), (F.col("s").cast("double") / F.col("visits")).alias("avg_rank"), "visits")
    return out.orderBy(F.desc("revenue"), key).limit(top) if top else out


def _task_sql(where: str = WEEK_SQL) -> str:
    return f"""SELECT l_suppkey, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue,
      CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_rank, count(*) AS visits
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {where} GROUP BY 1 ORDER BY revenue DESC, l_suppkey LIMIT 1"""


def task_indexed(n_splits: int = 8, end: datetime.datetime = WEEK[1]):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        layout = stored.visits_and_pages(spark, sf_dir, n_splits)
        return top_source(colocate.join_indexed(layout, "lineitem", "orders", week_range(end)))

    return run


def task_stock(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = _pair(spark, sf_dir)
    week = lines.where((F.col("l_shipdate") >= F.lit(WEEK[0]).cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit(WEEK[1]).cast("timestamp_ntz")))
    return top_source(baselines.repartition_join(week, orders, ("l_orderkey", "o_orderkey")))


def task_secondary(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.plain_pair(spark, sf_dir)
    entries = stored.once(spark, sf_dir, "co secondary", lambda: colocate.add_secondary(layout, "lineitem", "l_shipdate"))
    return top_source(colocate.join_secondary(layout, "lineitem", entries, "orders", week_range()))


def task_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mean rank over the distinct pages a source visited."""
    week = colocate.join_indexed(stored.visits_and_pages(spark, sf_dir), "lineitem", "orders", week_range())
    revenue = week.groupBy("l_suppkey").agg(F.sum(money("l_extendedprice")).cast("double").alias("revenue"), F.count("*").alias("visits"))
    pages = week.select("l_suppkey", "l_orderkey", "o_totalprice").distinct().groupBy("l_suppkey").agg(F.sum(money("o_totalprice")).alias("s"), F.count("*").alias("pages"))
    out = revenue.join(pages, "l_suppkey").select("l_suppkey", "revenue", (F.col("s").cast("double") / F.col("pages")).alias("avg_rank"), "visits")
    return out.orderBy(F.desc("revenue"), "l_suppkey").limit(1)


_DISTINCT_SQL = f"""WITH w AS (SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {WEEK_SQL}),
  r AS (SELECT l_suppkey, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue, count(*) AS visits FROM w GROUP BY 1),
  p AS (SELECT l_suppkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_rank FROM (SELECT DISTINCT l_suppkey, l_orderkey, o_totalprice FROM w) GROUP BY 1)
SELECT l_suppkey, revenue, avg_rank, visits FROM r JOIN p USING (l_suppkey) ORDER BY revenue DESC, l_suppkey LIMIT 1"""


def task_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The second pair of tables: events of a week and their customers, by type."""
    both = {"events": (table(spark, sf_dir, "events"), "user_id"), "customer": (table(spark, sf_dir, "customer"), "c_custkey")}
    layout = stored.once(spark, sf_dir, "co events", lambda: colocate.build(both, 8, {"events": "ts"}))
    kind = layout.schemas["events"]["ts"].dataType
    r = KeyRange(key_value(datetime.datetime(2024, 1, 15), kind), key_value(datetime.datetime(2024, 1, 22), kind))
    return top_source(colocate.join_indexed(layout, "events", "customer", r), "event_type", "value", "c_acctbal", None)


_EVENTS_SQL = """SELECT event_type, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS revenue,
  CAST(sum(CAST(c_acctbal AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_rank, count(*) AS visits
FROM events JOIN customer ON user_id = c_custkey WHERE ts >= TIMESTAMP '2024-01-15' AND ts < TIMESTAMP '2024-01-22' GROUP BY 1"""


def join_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    week = colocate.join_indexed(stored.visits_and_pages(spark, sf_dir), "lineitem", "orders", week_range())
    return colocate.join_group(week, ["l_returnflag"], F.count("*").alias("n"), F.sum(money("l_extendedprice")).cast("double").alias("revenue"))


def join_three_way(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = colocate.join_many(stored.plain_pair(spark, sf_dir))
    return joined.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("n_lines").alias("lines"))


# ------------------------------------------------------- what the co-layout holds


def copart_headers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the stored headers of the eight splits say of each table."""
    heads = stored.plain_pair(spark, sf_dir).headers().where("rel <> 'counts'").groupBy("rel")
    return heads.agg(F.count_distinct("split_id").alias("splits"), F.sum("n_rows").alias("n_rows"), F.min("first_key").alias("first_key"), F.max("last_key").alias("last_key"))


def join_split_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per number of splits: shuffles of the week's join before grouping, and its rows."""
    rows = []
    for n in (4, 8, 16):
        joined = colocate.join_indexed(stored.visits_and_pages(spark, sf_dir, n), "lineitem", "orders", week_range())
        rows.append((n, measures.exchanges(joined), joined.count()))
    return spark.createDataFrame(rows, "n_splits int, exchanges int, rows long")


def join_cogroup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The streaming join's twin by the engine's own co-grouping: both sides of a key meet in one call."""
    import numpy as np
    import pyarrow as pa

    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")

    def pair(left: pa.Table, right: pa.Table) -> pa.Table:
        i, j = np.repeat(np.arange(len(left)), len(right)), np.tile(np.arange(len(right)), len(left))
        return pa.table({"o_orderpriority": right.column("o_orderpriority").take(pa.array(j)), "l_extendedprice": left.column("l_extendedprice").take(pa.array(i))})

    return by_priority(lines.groupBy("l_orderkey").cogroup(orders.groupBy("o_orderkey")).applyInArrow(pair, "o_orderpriority string, l_extendedprice double"))


def task_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The task by a database on each node: tables placed by key, each node's lines indexed by date, joined there."""
    layout = stored.visits_and_pages(spark, sf_dir, 4)
    return top_source(colocate.join(layout, "lineitem", "orders", strategy="merge", where=lambda df: df.where(week_range().on(F.col("ikey")))))


def copart_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both tables, read back from the interleaved layout: key and money of every row."""
    layout = stored.interleaved_pair(spark, sf_dir)
    orders = colocate.read_interleaved(layout, "orders").select(F.lit("orders").alias("rel"), F.col("o_orderkey").alias("k"), F.col("o_totalprice").alias("v"))
    return orders.unionByName(colocate.read_interleaved(layout, "lineitem").select(F.lit("lineitem").alias("rel"), F.col("l_orderkey").alias("k"), F.col("l_extendedprice").alias("v")))


# ------------------------------------------------------- outer, semi and anti


def join_left(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = colocate.join(stored.plain_pair(spark, sf_dir), "orders", "lineitem", "left", "merge")
    return joined.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.col("l_orderkey").isNull().cast("long")).alias("unmatched"))


def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    return colocate.join(stored.plain_pair(spark, sf_dir), "orders", "lineitem", "left_anti", "merge").select("o_orderkey", "o_totalprice")


def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return colocate.join(stored.plain_pair(spark, sf_dir), "orders", "lineitem", "left_semi", "merge").select("o_orderkey", "o_totalprice")


def join_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    sums = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n_lines"))
    late = table(spark, sf_dir, "orders").where("o_totalprice > 250000").select("o_orderkey", "o_totalprice")
    return late.join(sums, late.o_orderkey == sums.l_orderkey, "full").select("o_orderkey", "l_orderkey", "n_lines")


def join_theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An inequality join of two tables of fixed size (25 and 5 rows)."""
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    return n.join(F.broadcast(r), n.n_regionkey < r.r_regionkey).select("n_nationkey", "r_regionkey")


def join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Key ranges against split headers by overlap: manifests, not data."""
    from .indexes import RANGES

    ranges = spark.createDataFrame([(k, lo, hi) for k, lo, hi, *_ in RANGES], "range_id int, lo double, hi double")
    heads = stored.by_order(spark, sf_dir).headers()
    return heads.join(F.broadcast(ranges), (F.col("lo") <= F.col("last_key")) & (F.col("hi") > F.col("first_key"))).select("range_id", "split_id")


def asof_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each order's latest earlier order date of the same customer."""
    from pyspark.sql import Window

    rows = table(spark, sf_dir, "orders")
    earlier = Window.partitionBy("o_custkey").orderBy(order_key(F.col("o_orderdate"), rows.schema["o_orderdate"].dataType)).rangeBetween(Window.unboundedPreceding, -1)  # microseconds
    return rows.select("o_orderkey", F.max("o_orderdate").over(earlier).alias("previous"))


def merge_phase(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem")
    revenue = lines.groupBy("l_suppkey").agg(F.sum(money("l_extendedprice")).cast("double").alias("revenue"))
    counts = lines.where("l_quantity > 25").groupBy("l_suppkey").agg(F.count("*").alias("large"))
    return related.merge_phase(revenue, counts, "l_suppkey").select("l_suppkey", "revenue", "large")


def one_round_multiway(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer, orders, lines = (table(spark, sf_dir, t) for t in ("customer", "orders", "lineitem"))
    joined = related.one_round_multiway(customer, orders, lines, ("c_custkey", "o_custkey"), ("o_orderkey", "l_orderkey"))
    return joined.groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index and co-location, each on and off: shuffles before grouping and rows read of the week's join."""
    layout = stored.visits_and_pages(spark, sf_dir)
    r = week_range()
    week = lambda df: df.where(r.on(F.col("ikey")))
    out = []
    # A scan has the same predicate and no help from the pages (the optimizer sees through ikey + 0).
    for name, pushed in (("index", "true"), ("scan", "false")):
        with planned_with(spark, spark__sql__parquet__filterPushdown=pushed):
            cells = {"co-located": colocate.join(layout, "lineitem", "orders", where=week)}
            n = layout.n_splits + 1
            left, right = week(layout.stored("lineitem")).repartition(n, "jk"), layout.stored("orders").repartition(n, "jk")
            cells["reshuffled"] = left.hint("shuffle_hash").join(right, "jk")
            for how, joined in cells.items():
                variant = f"{name}, {how}"
                out.append(("join", variant, "exchanges", measures.exchanges(joined), "shuffles"))
                out.append(("join", variant, "rows read", measures.scan_rows(joined), "rows"))
                out.append(("join", variant, "rows shuffled", measures.shuffle_records(joined), "rows"))
    return measures.as_rows(spark, out)


def ablation_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the ablation must show: co-location saves the shuffles, and the index reads less than a scan, never less than asked for."""
    cells = ablation(spark, sf_dir).groupBy("variant").pivot("measure", ["exchanges", "rows read", "rows shuffled"]).agg(F.max("value"))
    least = cells.agg(F.max("rows read")).first()[0]  # a number
    how = F.split("variant", ", ")
    return cells.select(
        how[0].alias("access"), how[1].alias("placement"),
        (F.col("exchanges") > 0).alias("shuffles"), (F.col("rows shuffled") > 0).alias("moves_rows"), (F.col("rows read") < least).alias("reads_less"),
    )


_ABLATION_SQL = """SELECT access, placement, placement = 'reshuffled' AS shuffles, placement = 'reshuffled' AS moves_rows, access = 'index' AS reads_less
  FROM (VALUES ('index'), ('scan')) a(access), (VALUES ('co-located'), ('reshuffled')) p(placement)"""

for _name, _query in {
    "q_join_stock": join_stock, "q_join_reshuffle": join_reshuffle, "q_join_colocated": join_colocated, "q_join_colocated_stream": join_colocated_stream,
    "q_join_shuffled_hash": join_shuffled_hash, "q_join_broadcast": join_broadcast, "q_join_nodedb": join_nodes, "q_join_cogroup": join_cogroup,
}.items():
    register(_name, _query, BY_PRIORITY_SQL)
for _name, _query in {
    "q_join_indexed": task_indexed(), "q_join_secondary": task_secondary, "q_join_task": task_indexed(), "q_join_task_stock": task_stock,
    "q_join_task_small": task_indexed(16), "q_join_task_large": task_indexed(4), "q_join_task_nodedb": task_nodes,
}.items():
    register(_name, _query, _task_sql())
register("q_join_task_halfopen", task_indexed(8, datetime.datetime(2000, 1, 22)), _task_sql(WEEK_SQL.replace("2000-01-23", "2000-01-22")))
register("q_join_task_distinct", task_distinct, _DISTINCT_SQL)
register("q_join_task_events", task_events, _EVENTS_SQL)
register("q_join_group", join_group, f"SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {WEEK_SQL} GROUP BY 1")
register("q_join_three_way", join_three_way, "SELECT o_orderpriority, count(*) AS n, sum(n_lines)::BIGINT AS lines FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN (SELECT l_orderkey AS k, count(*) AS n_lines FROM lineitem GROUP BY 1) ON k = o_orderkey GROUP BY 1")
register("q_join_left_colocated", join_left, "SELECT o_orderpriority, count(*) AS n, count(*) FILTER (WHERE l_orderkey IS NULL) AS unmatched FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
register("q_anti_colocated", join_anti, "SELECT o_orderkey, o_totalprice FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
register("q_join_semi", join_semi, "SELECT o_orderkey, o_totalprice FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
register("q_join_full", join_full, "SELECT o_orderkey, l_orderkey, n_lines FROM (SELECT * FROM orders WHERE o_totalprice > 250000) FULL JOIN (SELECT l_orderkey, count(*) AS n_lines FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey")
register("q_join_theta", join_theta, "SELECT n_nationkey, r_regionkey FROM nation, region WHERE n_regionkey < r_regionkey")
register("q_join_range", join_range, """SELECT range_id, split_id FROM (SELECT o_orderkey // 2000 AS split_id, min(o_totalprice) AS f, max(o_totalprice) AS l FROM orders GROUP BY 1),
  (VALUES (1, 0.0, 500.0), (2, 1000.0, 1000.0), (3, 250000.0, 250000.0), (4, 250000.0, 260000.0), (5, 100.0, 250000.0), (6, 250000.0, 9999999.0), (7, 100.0, 9999999.0), (8, 600000.0, 700000.0), (9, 300000.0, 200000.0), (10, 499000.0, 499900.0), (11, 1100.0, 2000.0), (12, 495000.0, 500000.0)) r(range_id, lo, hi)
  WHERE lo <= l AND hi > f""")
register("q_asof_floor", asof_floor, "SELECT o.o_orderkey, (SELECT max(p.o_orderdate) FROM orders p WHERE p.o_custkey = o.o_custkey AND p.o_orderdate < o.o_orderdate) AS previous FROM orders o")
register("q_merge_phase", merge_phase, "SELECT l_suppkey, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue, count(*) FILTER (WHERE l_quantity > 25) AS large FROM lineitem GROUP BY 1 HAVING count(*) FILTER (WHERE l_quantity > 25) > 0")
register("q_one_round_multiway", one_round_multiway, "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
register("q_ablation", ablation)
register("q_ablation_relations", ablation_rows, _ABLATION_SQL)
register("q_copart_headers", copart_headers, "SELECT 'lineitem' AS rel, 8::BIGINT AS splits, count(*) AS n_rows, min(l_orderkey) AS first_key, max(l_orderkey) AS last_key FROM lineitem UNION ALL SELECT 'orders', 8, count(*), min(o_orderkey), max(o_orderkey) FROM orders")
register("q_join_split_sweep", join_split_sweep, f"SELECT s AS n_splits, 0 AS exchanges, (SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {WEEK_SQL}) AS rows FROM (VALUES (4), (8), (16)) v(s)")
register("q_copart_roundtrip", copart_roundtrip, "SELECT 'orders' AS rel, o_orderkey AS k, o_totalprice AS v FROM orders UNION ALL SELECT 'lineitem', l_orderkey, l_extendedprice FROM lineitem")
register("q_copart_read_one_side", lambda spark, sf_dir: colocate.read_interleaved(stored.interleaved_pair(spark, sf_dir), "orders"), "SELECT * FROM orders")
