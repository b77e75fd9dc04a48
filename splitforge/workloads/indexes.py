"""Selections and indexes: every access path, split sizes, and what the manifests hold."""

from __future__ import annotations

import datetime
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import baselines, measures
from ..catalog import table
from ..functions.overlap import classify_columns
from ..functions.ranges import KeyRange
from ..layout import IndexedLayout
from ..operators import index
from ..plans.rewrite import Catalog, JobSpec, Predicate, choose, explain, optimize
from ..registry import register
from ..session import new_path, planned_with
from ..sources import convert
from ..sources.splits import IndexedSplitSource, InlineSplitSource, store_inline
from . import stored

PRICE = KeyRange(499000.0, None, False)
PRICE_SQL = "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 499000"
COLUMNS = ("o_orderkey", "o_totalprice")
WEEK = (datetime.datetime(2000, 1, 15), datetime.datetime(2000, 1, 23))
WEEK_SQL = "l_shipdate >= TIMESTAMP '2000-01-15' AND l_shipdate < TIMESTAMP '2000-01-23'"
SPLIT_SIZES = (500, 1000, 2000, 4000)
#: Closed and open ranges around the prices of the orders: (id, low, high, low closed, high closed).
RANGES = [
    (1, 0.0, 500.0, True, False), (2, 1000.0, 1000.0, True, True), (3, 250000.0, 250000.0, True, False), (4, 250000.0, 260000.0, True, False),
    (5, 100.0, 250000.0, True, False), (6, 250000.0, 9999999.0, True, False), (7, 100.0, 9999999.0, True, True), (8, 600000.0, 700000.0, True, False),
    (9, 300000.0, 200000.0, True, False), (10, 499000.0, 499900.0, False, True), (11, 1100.0, 2000.0, True, True), (12, 495000.0, 500000.0, False, False),
]


def _prices(spark: SparkSession, sf_dir: str, arrangement: str = "arrival", split_rows: int = 2000) -> IndexedLayout:
    return stored.indexed(spark, sf_dir, "orders", "o_totalprice", arrangement=arrangement, split_rows=split_rows)


def sel_stock(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.scan_select(table(spark, sf_dir, "orders"), F.col("o_totalprice") > 499000, *COLUMNS)


def sel_scan_on_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.read(_prices(spark, sf_dir), PRICE, COLUMNS, access="scan")


def sel_index(arrangement: str, split_rows: int = 2000):
    return lambda spark, sf_dir: index.read(_prices(spark, sf_dir, arrangement, split_rows), PRICE, COLUMNS)


def sel_pysource(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = _prices(spark, sf_dir)
    spark.dataSource.register(IndexedSplitSource)
    rows = spark.read.format("indexed_splits").schema(layout.stored_schema).option("lo", str(PRICE.lo)).load(layout.path)
    return rows.where(PRICE.on(F.col("ikey"))).select(*COLUMNS)


def sel_inline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Selection over splits that carry their index in their own file."""
    layout = _prices(spark, sf_dir)
    path = stored.once(spark, sf_dir, "inline orders", lambda: store_inline(layout))
    spark.dataSource.register(InlineSplitSource)
    rows = spark.read.format("inline_splits").schema(layout.stored_schema).option("lo", str(PRICE.lo)).load(path)
    return rows.where(PRICE.on(F.col("ikey"))).select(*COLUMNS)


def sel_nodes(chunks: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        make = lambda: baselines.build_node_databases(table(spark, sf_dir, "orders"), "o_orderkey", "o_totalprice", 4, chunks)
        return stored.once(spark, sf_dir, f"nodes {chunks}", make).select(PRICE, *COLUMNS)

    return run


_LINE = ("l_orderkey", "l_suppkey", "l_extendedprice")


def sel_partial(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "lineitem", "l_shipdate", part=(500, 1500))
    return index.read(layout, layout.range(*WEEK), _LINE)


def sel_secondary(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "lineitem", "l_partkey")
    stored.once(spark, sf_dir, "secondary l_shipdate", lambda: index.add_secondary(layout, "l_shipdate"))
    from ..functions.keys import key_value

    kind = layout.schema["l_shipdate"].dataType
    return index.read_secondary(layout, "l_shipdate", KeyRange(*(key_value(d, kind) for d in WEEK)), _LINE)


def sel_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "events", "ts", split_rows=500)
    return index.read(layout, layout.range(datetime.datetime(2024, 1, 15), datetime.datetime(2024, 1, 22)), ("event_id", "user_id", "value"))


def sel_point(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "lineitem", "l_partkey")
    return index.read(layout, layout.point(7), ("l_orderkey", "l_partkey", "l_quantity"))


def sel_multi_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "lineitem", "l_partkey")
    ranges = [layout.range(5, 12), layout.range(10, 15), layout.range(100, 103, True, True)]
    return index.read(layout, ranges, ("l_orderkey", "l_partkey", "l_quantity"))


def sel_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.read(stored.indexed(spark, sf_dir, "orders", "o_orderpriority"), KeyRange.prefix("1"), ("o_orderkey", "o_orderpriority"))


def sel_empty(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "lineitem", "l_partkey")
    return index.read(layout, layout.range(50, 50), ("l_orderkey", "l_partkey", "l_quantity"))


def covering_agg(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "lineitem", "l_shipdate")
    rows = index.read(layout, layout.range(*WEEK), ("l_extendedprice",))
    return rows.agg(F.count("*").alias("n"), F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("revenue"))


def headers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored.by_order(spark, sf_dir).headers().select("split_id", "n_rows", "first_key", "last_key")


def overlap_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each of the fixed ranges against each header; both sides are manifests, not data."""
    ranges = spark.createDataFrame(RANGES, "range_id int, lo double, hi double, lo_closed boolean, hi_closed boolean")
    heads = stored.by_order(spark, sf_dir).headers()
    label = classify_columns(*(F.col(c) for c in ("lo", "hi", "lo_closed", "hi_closed", "first_key", "last_key")))
    return heads.crossJoin(F.broadcast(ranges)).select("split_id", "range_id", label.alias("class"))


_RANGE_VALUES = ", ".join(f"({i}, {a}::DOUBLE, {b}::DOUBLE, {str(c).lower()}, {str(d).lower()})" for i, a, b, c, d in RANGES)
_HEADS_SQL = "SELECT o_orderkey // 2000 AS split_id, count(*) AS n_rows, min(o_totalprice) AS first_key, max(o_totalprice) AS last_key FROM orders GROUP BY 1"
_CLASS_SQL = """CASE WHEN lo > hi OR (lo = hi AND NOT (lo_closed AND hi_closed)) OR lo > last_key OR (lo = last_key AND NOT lo_closed)
    OR hi < first_key OR (hi = first_key AND NOT hi_closed) THEN 'none' WHEN lo = hi THEN 'point'
    WHEN first_key <= lo AND hi <= last_key THEN 'full' WHEN first_key <= lo THEN 'left' WHEN hi <= last_key THEN 'right' ELSE 'span' END"""


def footer_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each split found from the end of the footers backwards, and whether it starts where adding up forwards says."""
    layout = stored.by_order(spark, sf_dir)
    forwards = layout.footers().select("split_id", F.col("split_start").alias("forwards"))
    return index.footer_walk(layout).join(forwards, "split_id").select("split_id", (F.col("split_start") == F.col("forwards")).alias("agrees"))


def scan_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.by_order(spark, sf_dir)
    return index.scan_plan(layout, layout.range(250000.0, 260000.0))


def directory_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = stored.indexed(spark, sf_dir, "orders", "o_totalprice", F.lit(0), "one split", split_rows=1 << 30)
    keys = spark.range(20).select((F.col("id") * 25000.0 + 1000.0).alias("key"))
    return index.lookup_rows(layout, keys)


#: Predicates that the advisor is asked about, and the same in SQL.
ASKED = (
    ("o_totalprice", ">", 499000.0), ("o_totalprice", ">", 1000.0), ("o_orderpriority", "prefix", "1"),
    ("o_totalprice", "between", (7.0, 8.0)), ("o_custkey", "=", 7), ("o_totalprice", "in", (5.0, 1e6)),
)
ASKED_SQL = ("o_totalprice > 499000", "o_totalprice > 1000", "o_orderpriority LIKE '1%'", "o_totalprice BETWEEN 7 AND 8", "o_custkey = 7", "o_totalprice IN (5, 1e6)")


def _asked(spark: SparkSession, sf_dir: str) -> tuple[Catalog, list[JobSpec]]:
    layouts = {"orders": [_prices(spark, sf_dir), stored.indexed(spark, sf_dir, "orders", "o_orderpriority")]}
    return Catalog(spark, {"orders": table(spark, sf_dir, "orders")}, layouts), [JobSpec("orders", (Predicate(*p),)) for p in ASKED]


def advisor_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog, jobs = _asked(spark, sf_dir)
    return reduce(DataFrame.unionByName, [explain(job, catalog).withColumn("predicate", F.lit(k)) for k, job in enumerate(jobs)])


def advisor_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per predicate: rows by the way the advisor takes, and whether its estimate covers them."""
    catalog, jobs = _asked(spark, sf_dir)
    paths = [choose(catalog, job.table, job.filters) for job in jobs]
    found = [optimize(job, catalog).agg(F.lit(k).alias("predicate"), F.count("*").alias("n")) for k, job in enumerate(jobs)]
    parts = [rows.withColumn("covered", F.col("n") <= path.est_rows) for rows, path in zip(found, paths, strict=True)]
    return reduce(DataFrame.unionByName, parts)


_ADVISOR_SQL = " UNION ALL ".join(f"SELECT {k} AS predicate, count(*) AS n, true AS covered FROM orders WHERE {where}" for k, where in enumerate(ASKED_SQL))


def split_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per split size: splits, and rows selected through the index."""
    rows = []
    for size in SPLIT_SIZES:
        layout = _prices(spark, sf_dir, split_rows=size)
        rows.append((size, layout.headers().count(), index.read(layout, PRICE, COLUMNS).count()))
    return spark.createDataFrame(rows, "split_rows int, n_splits long, selected long")


_SWEEP_SQL = f"""SELECT s.split_rows, ceil((SELECT count(*) FROM orders) / s.split_rows)::BIGINT AS n_splits,
  (SELECT count(*) FROM orders WHERE o_totalprice > 499000) AS selected FROM (VALUES {", ".join(f"({s})" for s in SPLIT_SIZES)}) s(split_rows)"""


def tasks_by_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tasks of a scan of the layout for each split size, with a file a task."""
    rows = []
    with planned_with(spark, spark__sql__files__openCostInBytes=str(64 << 20), spark__sql__files__maxPartitionBytes=str(64 << 20)):
        for size in SPLIT_SIZES:
            rows.append((size, measures.tasks(_prices(spark, sf_dir, split_rows=size).rows())))
    return spark.createDataFrame(rows, "split_rows int, n_tasks long")


def index_coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of a range, splits opened for it, rows for each of them."""
    layout = stored.by_order(spark, sf_dir)
    return spark.createDataFrame([measures.coverage(layout, layout.range(450000.0, None, False))], "rows long, opened long, per_split double")


#: Least prices of the selectivity sweep: none, nearly none, some, half, nearly all, all, and outside the prices.
LEAST_PRICES = (1e9, 499900.0, 495000.0, 450000.0, 250000.0, 1500.0, 0.0, -5.0)


def selectivity_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per least price: rows by the index, and by what the advisor takes instead where a scan is cheaper."""
    layout = _prices(spark, sf_dir)
    rows = []
    for k, least in enumerate(LEAST_PRICES):
        r = layout.range(least, None)
        rows.append((k, index.read(layout, r, COLUMNS).count(), index.read(layout, r, COLUMNS, access="auto").count()))
    return spark.createDataFrame(rows, "step int, by_index long, by_choice long")


_SELECTIVITY_SQL = " UNION ALL ".join(f"SELECT {k} AS step, count(*) AS by_index, count(*) AS by_choice FROM orders WHERE o_totalprice >= {x}" for k, x in enumerate(LEAST_PRICES))


def inverted_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    lists = index.build_inverted(table(spark, sf_dir, "documents"), "doc_id", "text")
    return lists.select("token", F.size("ids").alias("n"), F.array_join("ids", ",").alias("ids"))


def convert_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "supplier")
    path = new_path(spark, "csv")
    rows.write.csv(path)
    return convert.to_binary(spark, path, rows.schema.simpleString()[7:-1].replace(":", " "), new_path(spark, "binary"))


def load_stock_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    copy = baselines.plain_load(table(spark, sf_dir, "lineitem"))
    return copy.agg(F.count("*").alias("n"), F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("revenue"))


def compact_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.compact(_prices(spark, sf_dir, split_rows=500), 4).rows()


def measure_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Structural measures of both arrangements: overhead, coverage, rows read."""
    out = []
    for arrangement in ("arrival", "range"):
        layout = _prices(spark, sf_dir, arrangement)
        rows, opened, per = measures.coverage(layout, PRICE)
        out += [("selection", arrangement, "rows", rows, "rows"), ("selection", arrangement, "splits opened", opened, "splits"), ("selection", arrangement, "coverage", per, "rows/split")]
        out += [("selection", arrangement, "index overhead", measures.index_overhead(layout), "share")]
        out += [("selection", arrangement, "rows read", measures.scan_rows(index.read(layout, PRICE, COLUMNS)), "rows")]
    out.append(("selection", "stock", "rows read", measures.scan_rows(sel_stock(spark, sf_dir)), "rows"))
    return measures.as_rows(spark, out)


for _name, _query in {
    "q_sel_stock": sel_stock, "q_sel_scan_on_layout": sel_scan_on_layout, "q_sel_index_arrival": sel_index("arrival"), "q_sel_index_range": sel_index("range"),
    "q_sel_pysource": sel_pysource, "q_sel_inline": sel_inline, "q_sel_nodedb": sel_nodes(1), "q_sel_nodedb_chunks": sel_nodes(20), "q_sel_small": sel_index("arrival", 1000), "q_sel_large": sel_index("arrival", 4000),
}.items():
    register(_name, _query, PRICE_SQL)
for _name, _query in {"q_sel_partial_index": sel_partial, "q_sel_secondary": sel_secondary}.items():
    register(_name, _query, f"SELECT l_orderkey, l_suppkey, l_extendedprice FROM lineitem WHERE {WEEK_SQL}")
register("q_sel_events", sel_events, "SELECT event_id, user_id, value FROM events WHERE ts >= TIMESTAMP '2024-01-15' AND ts < TIMESTAMP '2024-01-22'")
register("q_sel_point", sel_point, "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_partkey = 7")
register("q_sel_multi_range", sel_multi_range, "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE (l_partkey >= 5 AND l_partkey < 15) OR l_partkey BETWEEN 100 AND 103")
register("q_sel_prefix", sel_prefix, "SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderpriority LIKE '1%'")
register("q_sel_empty", sel_empty, "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_partkey >= 50 AND l_partkey < 50")
register("q_covering_agg", covering_agg, f"SELECT count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem WHERE {WEEK_SQL}")
register("q_index_headers", headers, _HEADS_SQL)
register("q_index_roundtrip", lambda spark, sf_dir: _prices(spark, sf_dir).rows(), "SELECT * FROM orders")
register("q_overlap_classes", overlap_classes, f"SELECT split_id, range_id, {_CLASS_SQL} AS class FROM ({_HEADS_SQL}) h, (VALUES {_RANGE_VALUES}) r(range_id, lo, hi, lo_closed, hi_closed)")
register("q_footer_walk", footer_walk, f"SELECT split_id, true AS agrees FROM ({_HEADS_SQL}) h")
register(
    "q_scan_plan",
    scan_plan,
    f"""SELECT h.split_id, {_CLASS_SQL} AS class, CASE WHEN first_key <= lo THEN (SELECT count(*) FROM orders o WHERE o.o_orderkey // 2000 = h.split_id AND o.o_totalprice < 250000) ELSE 0 END AS row_from
    FROM ({_HEADS_SQL}) h, (VALUES (250000.0::DOUBLE, 260000.0::DOUBLE, true, false)) r(lo, hi, lo_closed, hi_closed) WHERE {_CLASS_SQL} <> 'none'""",
)
register("q_directory_lookup", directory_lookup, "SELECT k.key, (SELECT count(*) FROM orders WHERE o_totalprice < k.key) AS row FROM (SELECT i * 25000.0::DOUBLE + 1000.0 AS key FROM range(20) t(i)) k")
register("q_advisor_choice", advisor_choice)
register("q_advisor_rows", advisor_rows, _ADVISOR_SQL)
register("q_split_sweep", split_sweep, _SWEEP_SQL)
register("q_tasks_by_split", tasks_by_split, _SWEEP_SQL.replace("AS n_splits", "AS n_tasks").replace(",\n  (SELECT count(*) FROM orders WHERE o_totalprice > 499000) AS selected", ""))
register("q_index_coverage", index_coverage, "SELECT count(*) AS rows, count(DISTINCT o_orderkey // 2000) AS opened, count(*) / count(DISTINCT o_orderkey // 2000) AS per_split FROM orders WHERE o_totalprice > 450000")
register("q_sel_selectivities", selectivity_sweep, _SELECTIVITY_SQL)
register(
    "q_inverted_list",
    inverted_list,
    """SELECT token, count(*)::INT AS n, string_agg(doc_id::VARCHAR, ',' ORDER BY doc_id) AS ids FROM
    (SELECT DISTINCT doc_id, unnest(string_split(text, ' ')) AS token FROM documents) t WHERE token <> '' GROUP BY token""",
)
register("q_convert_roundtrip", convert_roundtrip, "SELECT * FROM supplier")
register("q_load_stock_rows", load_stock_rows, "SELECT count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem")
register("q_compact_roundtrip", compact_roundtrip, "SELECT * FROM orders")
register("q_measures_selection", measure_rows)
