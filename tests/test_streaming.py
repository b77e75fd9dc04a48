"""Indexing on arrival, windows with late rows, run detection over micro-batches."""

import datetime

from pyspark.sql import functions as F

from splitforge import measures
from splitforge.catalog import table
from splitforge.functions.ranges import KeyRange
from splitforge.layout import LayoutSpec
from splitforge.operators import index
from splitforge.session import new_path
from splitforge.sources import convert
from splitforge.streaming import ingest


def _empty(spark, like, name):
    path = new_path(spark, name)
    like.limit(0).write.parquet(path)
    return index.build(spark.read.schema(like.schema).parquet(path), "k", LayoutSpec(split_rows=50, page_rows=8))


def test_replayed_batches_add_nothing(spark):
    rows = spark.range(120).select((F.col("id") % 40).alias("k"), "id")
    layout = _empty(spark, rows, "arrive")
    ingest.append(layout, rows, 1)
    ingest.append(layout, rows, 1)
    assert layout.rows().count() == 120
    ingest.append(layout, rows.where("id < 10"), 2)
    assert layout.rows().count() == 130
    assert layout.headers().agg(F.sum("n_rows")).first()[0] == 130
    assert measures.same_rows(index.read(layout, KeyRange(3, 5)), layout.rows().where("k >= 3 and k < 5"))


def test_stream_to_index_and_compaction(spark, tmp_path):
    source = str(tmp_path / "in")
    rows = spark.range(90).select((F.col("id") % 30).alias("k"), "id")
    rows.repartition(3).write.parquet(source)
    layout = _empty(spark, rows, "stream")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", "1").parquet(source)
    ingest.start(stream, layout, str(tmp_path / "ckpt")).awaitTermination(120)
    assert measures.same_rows(layout.rows(), rows)
    merged = index.compact(layout, ingest.SPLITS_PER_BATCH * 10)
    assert merged.headers().count() == 1 and measures.same_rows(merged.rows(), rows)


def test_late_rows_are_dropped_by_the_watermark(spark, tmp_path):
    source = str(tmp_path / "in")
    for k, hours in enumerate(([0, 10, 20], [1, 21])):
        when = [(datetime.datetime(2024, 1, 1) + datetime.timedelta(hours=h),) for h in hours]
        spark.createDataFrame(when, "ts timestamp_ntz").coalesce(1).write.parquet(f"{source}/{k}")
    stream = spark.readStream.schema("ts timestamp_ntz").option("maxFilesPerTrigger", "1").option("recursiveFileLookup", "true").parquet(source)
    counts = ingest.tumbling(ingest.with_watermark(stream, "1 hour"), "1 hour")
    query = counts.writeStream.outputMode("update").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert spark.table("late").agg(F.sum("n")).first()[0] in (4, 5)


def test_run_lengths_over_batches(spark, tmp_path):
    source = str(tmp_path / "in")
    for k, rows in enumerate(([("a", 1, "x"), ("a", 2, "x"), ("b", 1, "q")], [("a", 3, "x"), ("a", 4, "y")])):
        spark.createDataFrame(rows, "key string, at long, value string").coalesce(1).write.parquet(f"{source}/{k}")
    old = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        stream = spark.readStream.schema("key string, at long, value string").option("maxFilesPerTrigger", "1").option("recursiveFileLookup", "true").parquet(source)
        query = ingest.run_lengths(stream).writeStream.format("memory").queryName("runs").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
        query.awaitTermination(180)
        assert {tuple(r) for r in spark.table("runs").collect()} == {("a", "x", 3)}
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", old)


def test_stream_static_join(spark, sf, tmp_path):
    source = str(tmp_path / "in")
    table(spark, sf, "events").select(F.col("user_id").alias("c_custkey"), "value").write.parquet(source)
    stream = spark.readStream.schema("c_custkey long, value double").parquet(source)
    joined = ingest.stream_static(stream, table(spark, sf, "customer").select("c_custkey", "c_mktsegment"), "c_custkey")
    query = joined.writeStream.format("memory").queryName("joined").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert spark.table("joined").count() == table(spark, sf, "events").count()


def test_conversion_and_sinks(spark, sf, tmp_path):
    rows = table(spark, sf, "supplier")
    rows.write.json(str(tmp_path / "j"))
    schema = "s_suppkey long, s_name string, s_nationkey int, s_acctbal double"
    assert measures.same_rows(convert.to_binary(spark, str(tmp_path / "j"), schema, str(tmp_path / "p"), "json"), rows)
    assert measures.same_rows(convert.to_orc(rows, str(tmp_path / "o")), rows)
    assert convert.read_lines(spark, str(tmp_path / "j")).count() == rows.count()
