"""The operators that users of the layouts need around them, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..catalog import KEYS, table
from ..registry import register
from ..streaming import ingest
from .joins import MONEY, money

LINK = r'href="([^"]+)"'


def _scan(name: str):
    return lambda spark, sf_dir: table(spark, sf_dir, name).agg(F.count("*").alias("n"), F.sum(KEYS[name]).cast("long").alias("key_sum"))


for _t, _k in KEYS.items():
    register(f"q_scan_{_t}", _scan(_t), f"SELECT count(*) AS n, sum({_k})::BIGINT AS key_sum FROM {_t}")


def _where(name: str, condition: str, *columns: str):
    return lambda spark, sf_dir: table(spark, sf_dir, name).where(condition).select(*columns)


register(
    "q_project",
    lambda s, d: table(s, d, "part").select("p_partkey", F.upper("p_brand").alias("brand"), (F.col("p_size") * 2).alias("twice")),
    "SELECT p_partkey, upper(p_brand) AS brand, p_size * 2 AS twice FROM part",
)
register("q_filter_range", _where("part", "p_size BETWEEN 10 AND 12", "p_partkey", "p_size"), "SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 10 AND 12")
register("q_filter_in", _where("part", "p_size IN (1, 7, 50)", "p_partkey", "p_size"), "SELECT p_partkey, p_size FROM part WHERE p_size IN (1, 7, 50)")
register("q_filter_like", _where("orders", "o_orderpriority LIKE '%H'", "o_orderkey", "o_orderpriority"), "SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderpriority LIKE '%H'")
register("q_filter_null", _where("orders", "o_orderdate IS NOT NULL AND NOT (o_orderstatus <=> 'F')", "o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderdate IS NOT NULL AND o_orderstatus IS DISTINCT FROM 'F'")
register("q_filter_or", _where("orders", "o_totalprice < 2000 OR o_totalprice > 498000", "o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice < 2000 OR o_totalprice > 498000")

# ------------------------------------------------------------------ aggregation


def agg_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.sum(money("l_extendedprice")).cast("double").alias("revenue"))


_AGG_SQL = "SELECT l_suppkey, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem GROUP BY 1"


def agg_sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Grouping by sorting: rows are sorted by key, and a run ends where the key changes."""
    import pyarrow as pa

    from ..operators.pipeline import JobHooks, run_job

    def reduce_runs(rows: pa.Table) -> pa.Table:
        sums = rows.group_by("l_suppkey", use_threads=False).aggregate([([], "count_all"), ("cents", "sum")])
        return sums.select(["l_suppkey", "count_all", "cents_sum"]).rename_columns(["l_suppkey", "n", "cents"])

    cents = (money("l_extendedprice") * 100).cast("long").alias("cents")
    hooks = JobHooks(map_item=[F.col("l_suppkey"), cents], group_key=["l_suppkey"], reduce_runs=reduce_runs, reduce_schema="l_suppkey long, n long, cents long")
    return run_job(table(spark, sf_dir, "lineitem"), hooks).select("l_suppkey", "n", (F.col("cents").cast("decimal(18,2)") / 100).cast(MONEY).cast("double").alias("revenue"))


def table_function_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table function of the user's: the words of each text, one a row, by how often they occur."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="token: string")
    class Words:
        def eval(self, text: str):
            for word in (text or "").split(" "):
                if word:
                    yield (word,)

    spark.udtf.register("splitforge_words", Words)
    table(spark, sf_dir, "documents").select("text").createOrReplaceTempView("splitforge_texts")
    return spark.sql("SELECT w.token, count(*) AS n FROM splitforge_texts d, LATERAL splitforge_words(d.text) w GROUP BY w.token")


register("q_agg_hash", agg_hash, _AGG_SQL)
register("q_agg_sort", agg_sort, _AGG_SQL)
register("q_udtf_words", table_function_words, "SELECT token, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS token FROM documents) t WHERE token <> '' GROUP BY 1")
register("q_distinct", lambda s, d: table(s, d, "lineitem").select("l_returnflag", "l_linestatus").distinct(), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
register("q_count_distinct", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("n")), "SELECT l_returnflag, count(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY 1")
register(
    "q_approx_distinct_error",
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(
        F.countDistinct("l_orderkey").alias("n"),
        (F.abs(F.approx_count_distinct("l_orderkey", 0.02) - F.countDistinct("l_orderkey")) <= 0.1 * F.countDistinct("l_orderkey")).alias("near"),
    ),
    "SELECT l_returnflag, count(DISTINCT l_orderkey) AS n, true AS near FROM lineitem GROUP BY 1",
)
register("q_approx_distinct", lambda s, d: table(s, d, "lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("n")))

_SUMS = "count(*) AS n, sum(l_linenumber)::BIGINT AS lines"


def _sums(grouped) -> DataFrame:
    return grouped.agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"))


register("q_cube", lambda s, d: _sums(table(s, d, "lineitem").cube("l_returnflag", "l_linestatus")), f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
register("q_rollup", lambda s, d: _sums(table(s, d, "lineitem").rollup("l_returnflag", "l_linestatus")), f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
register(
    "q_grouping_sets",
    lambda s, d: _sums(table(s, d, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus")),
    f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))",
)
register(
    "q_pivot",
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count("l_orderkey")).na.fill(0),
    "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS \"F\", count(*) FILTER (WHERE l_linestatus = 'O') AS \"O\" FROM lineitem GROUP BY 1",
)
register(
    "q_unpivot",
    lambda s, d: table(s, d, "part").select("p_partkey", F.col("p_size").cast("long").alias("size"), F.length("p_name").cast("long").alias("name_length")).unpivot("p_partkey", ["size", "name_length"], "what", "value"),
    "SELECT p_partkey, 'size' AS what, p_size::BIGINT AS value FROM part UNION ALL SELECT p_partkey, 'name_length', length(p_name)::BIGINT FROM part",
)
register(
    "q_maxby_source",
    lambda s, d: agg_hash(s, d).agg(F.max_by("l_suppkey", F.struct("revenue", -F.col("l_suppkey"))).alias("l_suppkey"), F.max("revenue").alias("revenue")),
    f"SELECT l_suppkey, revenue FROM ({_AGG_SQL}) ORDER BY revenue DESC, l_suppkey LIMIT 1",
)
register(
    "q_percentile",
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", F.lit(0.5)).alias("median")),
    "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median FROM lineitem GROUP BY 1",
)

# ------------------------------------------------------------------ windows, order, sets


def win_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(by).alias("rn"), F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("dr"))


def win_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of equal status in key order, per customer: a run starts where the value differs from the one before."""
    by = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    new = F.coalesce((F.lag("o_orderstatus").over(by) != F.col("o_orderstatus")).cast("int"), F.lit(1))
    runs = table(spark, sf_dir, "orders").withColumn("new", new).withColumn("run", F.sum("new").over(by))
    return runs.groupBy("o_custkey", "run", "o_orderstatus").agg(F.count("*").alias("n"))


def win_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    day = F.unix_date(F.to_date("o_orderdate"))
    rows = table(spark, sf_dir, "orders").withColumn("day", day)
    week = Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-6, 0)
    return rows.select("o_orderkey", F.count("*").over(week).alias("n"))


def total_sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Total order with a rank: range-partitioned counts instead of one task."""
    from ..operators import relational

    return relational.sort(table(spark, sf_dir, "customer").select("c_custkey"), "c_custkey")


register("q_win_rank", win_rank, "SELECT o_orderkey, (row_number() OVER w)::INT AS rn, (rank() OVER w)::INT AS rk, (dense_rank() OVER w)::INT AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
register(
    "q_win_runs",
    win_runs,
    """SELECT o_custkey, run, o_orderstatus, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY o_custkey ORDER BY o_orderkey)::BIGINT AS run FROM
    (SELECT *, CASE WHEN lag(o_orderstatus) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) = o_orderstatus THEN 0 ELSE 1 END AS new FROM orders)) GROUP BY 1, 2, 3""",
)
register(
    "q_win_range",
    win_range,
    "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate::DATE RANGE BETWEEN INTERVAL 6 DAYS PRECEDING AND CURRENT ROW) AS n FROM orders",
)
register("q_sort", total_sort, "SELECT c_custkey, row_number() OVER (ORDER BY c_custkey) AS place FROM customer")
register("q_topk", lambda s, d: table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")


def topk_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").withColumn("place", F.row_number().over(by)).where("place <= 3").select("o_orderpriority", "o_orderkey", "place")


register("q_topk_group", topk_group, "SELECT o_orderpriority, o_orderkey, place FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey)::INT AS place FROM orders) WHERE place <= 3")


def _buyers(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k")), table(spark, sf_dir, "events").select(F.col("user_id").alias("k"))


def _set(op: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = _buyers(spark, sf_dir)
        return {"union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.subtract(b)}[op]()

    return run


for _op in ("union", "intersect", "except"):
    register(f"q_{_op}", _set(_op), f"SELECT o_custkey AS k FROM orders {_op.upper()} SELECT user_id FROM events")

# ------------------------------------------------------------------ functions


def week_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").where((F.to_date("l_shipdate") >= "2000-01-15") & (F.to_date("l_shipdate") <= "2000-01-22"))
    return rows.groupBy(F.to_date("l_shipdate").alias("day")).agg(F.count("*").alias("n"))


def url_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^https?://([^/]+)", 1).alias("host"), F.substring_index("url", "/", -1).alias("last"))


def json_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


def cogroup_arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_join(F.transform(F.sort_array(F.collect_list("l_partkey")), lambda x: x.cast("string")), ",").alias("parts"))
    return table(spark, sf_dir, "orders").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("parts", F.lit("")).alias("parts"))


def embedding_norm(spark: SparkSession, sf_dir: str) -> DataFrame:
    square = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.sqrt(square).cast("decimal(18,4)").cast("double").alias("norm"))


register("q_week_filter", week_filter, "SELECT l_shipdate::DATE AS day, count(*) AS n FROM lineitem WHERE l_shipdate::DATE BETWEEN DATE '2000-01-15' AND DATE '2000-01-22' GROUP BY 1")
register("q_url_parts", url_parts, "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, string_split(url, '/')[-1] AS last FROM pages")
register("q_json_k", json_k, "SELECT json_extract_string(props, '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
register("q_cogroup_arrays", cogroup_arrays, "SELECT o_orderkey, coalesce(string_agg(l_partkey::VARCHAR, ',' ORDER BY l_partkey), '') AS parts FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
register("q_embedding_norm", embedding_norm, "SELECT vec_id, CAST(CAST(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))) AS DECIMAL(18,4)) AS DOUBLE) AS norm FROM embeddings")

# ------------------------------------------------------------------ other tasks of the benchmark


def link_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = table(spark, sf_dir, "pages").select(F.explode(F.regexp_extract_all("html", F.lit(LINK), F.lit(1))).alias("target"))
    return links.groupBy("target").agg(F.count("*").alias("n"))


register("q_pattern_search", lambda s, d: table(s, d, "documents").where(F.col("text").contains("token = ")).select("doc_id"), "SELECT doc_id FROM documents WHERE contains(text, 'token = ')")
register("q_agg_large", agg_hash, _AGG_SQL)
register(
    "q_agg_small",
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.sum(money("l_extendedprice")).cast("double").alias("revenue")),
    "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem GROUP BY 1",
)
register("q_link_count", link_count, f"SELECT target, count(*) AS n FROM (SELECT unnest(regexp_extract_all(html, '{LINK}', 1)) AS target FROM pages) GROUP BY 1")

# ------------------------------------------------------------------ event-time windows


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ingest.tumbling(_events(spark, sf_dir))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ingest.sliding(_events(spark, sf_dir))


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ingest.sessions(_events(spark, sf_dir), "user_id")


register("q_tumbling", tumbling, "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n FROM events GROUP BY 1")
register("q_sliding", sliding, "SELECT start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY, date_trunc('day', ts)::TIMESTAMP]) AS start FROM events) GROUP BY 1")
register(
    "q_session",
    sessions,
    """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 1 HOUR AS "end", count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM
    (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""",
)
