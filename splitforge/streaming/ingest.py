"""Indexing on arrival: each micro-batch becomes new splits of a layout."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from ..functions.keys import order_key
from ..layout import IndexedLayout, write_manifests

#: Split ids of a batch: batch_id * SPLITS_PER_BATCH + number.
SPLITS_PER_BATCH = 1 << 20


def append(layout: IndexedLayout, rows: DataFrame, batch_id: int) -> None:
    """Add a batch as splits of its own. A batch seen before replaces its own splits, so replays add nothing.
    Only the batch's own splits are read for its headers and directories.
    """
    ikey = order_key(F.col(layout.key), layout.kind)
    parts = F.lit(max(1, -(-rows.count() // layout.spec.split_rows)))
    number = F.pmod(F.xxhash64(*layout.columns), parts)
    tagged = rows.withColumns({"ikey": ikey, "split_id": F.lit(batch_id * SPLITS_PER_BATCH) + number})
    pos = (F.row_number().over(Window.partitionBy("split_id").orderBy(F.col("ikey").asc_nulls_last())) - 1).cast("long")
    stored = tagged.withColumn("pos", pos).select(layout.stored_schema.names).sortWithinPartitions("split_id", "pos")
    writer = stored.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("split_id")
    writer.options(**layout.spec.file_options).parquet(f"{layout.path}/data")
    first = batch_id * SPLITS_PER_BATCH
    write_manifests(layout, batch_id + 1, first, first + SPLITS_PER_BATCH)


def start(stream: DataFrame, layout: IndexedLayout, checkpoint: str, once: bool = True) -> StreamingQuery:
    """Index a stream as it arrives."""
    writer = stream.writeStream.foreachBatch(lambda rows, batch: append(layout, rows, batch)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def empty_layout(like: IndexedLayout, path: str) -> IndexedLayout:
    return replace(like, path=path)


def with_watermark(events: DataFrame, delay: str = "1 hour", column: str = "ts") -> DataFrame:
    """Event time as a zoned timestamp with a watermark (timestamps without zone have none)."""
    return events.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def tumbling(events: DataFrame, size: str = "1 day", column: str = "ts") -> DataFrame:
    return events.groupBy(F.window(column, size).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day", column: str = "ts") -> DataFrame:
    return events.groupBy(F.window(column, size, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, key: str, gap: str = "1 hour", column: str = "ts") -> DataFrame:
    return events.groupBy(key, F.session_window(column, gap).alias("w")).agg(F.count("*").alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


class RunLengths(StatefulProcessor):
    """Runs of equal values for each key, carried over micro-batches as a join carries its last group."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("run", "value string, n long")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timers: object) -> Iterator[pd.DataFrame]:  # noqa: N802
        value, n = self.state.get() if self.state.exists() else (None, 0)
        out = []
        for frame in rows:
            for v in frame.sort_values(frame.columns[1])["value"]:
                if v == value:
                    n += 1
                else:
                    if n:
                        out.append((key[0], value, n))
                    value, n = v, 1
        self.state.update((value, n))
        yield pd.DataFrame(out, columns=["key", "value", "n"])


def run_lengths(stream: DataFrame) -> DataFrame:
    """(key, value, n) of the closed runs of a stream (key string, at long, value string)."""
    return stream.groupBy("key").transformWithStateInPandas(RunLengths(), "key string, value string, n long", "Append", "None")


def stream_static(stream: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """A stream joined to a stored table."""
    return stream.join(static, on)
