"""Split-resident indexes: bulk load, index scans, secondary and partial indexes."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.keys import order_key
from ..functions.overlap import SEEKS, classify, classify_range
from ..functions.ranges import KeyRange, union
from ..layout import KNOWN_PAGES, NAMED_SPLITS, IndexedLayout, LayoutSpec, write_manifests
from ..session import new_path

def arrival_split_ids(df: DataFrame, split_rows: int) -> DataFrame:
    """``df`` (a file scan) with ``split_id`` (runs of ``split_rows`` rows of a file) and ``__at``, the row in the split.

    Ids depend on file names and row numbers only, so a retried task gives the same.
    """
    file, row = F.col("_metadata.file_path"), F.col("_metadata.row_index")
    tagged = df.select("*", file.alias("__file"), (row / split_rows).cast("long").alias("__part"), (row % split_rows).alias("__at"))
    sizes = tagged.groupBy("__file").agg((F.max("__part") + 1).alias("parts"))
    before = Window.orderBy("__file").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    bases = sizes.select("__file", F.coalesce(F.sum("parts").over(before), F.lit(0)).alias("base"))
    split = F.col("base") + F.col("__part")
    return tagged.join(bases, "__file").withColumn("split_id", split).drop("__file", "__part", "base")


def _number_in_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sort each split locally and number its rows (the variant that doesn't use the engine's sort).

    Rows come by split, so one split is held at a time.
    """
    held: list[pa.RecordBatch] = []

    def numbered() -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(held)
        held.clear()
        rows = rows.take(pc.sort_indices(rows, sort_keys=[("ikey", "ascending")], null_placement="at_end")).combine_chunks()
        yield from rows.set_column(rows.schema.get_field_index("pos"), "pos", pa.array(np.arange(len(rows)))).to_batches(max_chunksize=10_000)

    for batch in batches:
        ids = np.asarray(batch.column(batch.schema.get_field_index("split_id")))
        cuts = np.flatnonzero(np.diff(ids)) + 1
        for start, end in zip(np.r_[0, cuts], np.r_[cuts, len(ids)], strict=True):
            if start < end:
                if held and held[0].column(held[0].schema.get_field_index("split_id"))[0].as_py() != ids[start]:
                    yield from numbered()
                held.append(batch.slice(start, end - start))
    if held:
        yield from numbered()


def build(df: DataFrame, key: str, spec: LayoutSpec | None = None, path: str | None = None, split_ids: Column | None = None) -> IndexedLayout:
    """Store ``df`` split by split, each sorted by ``key``, with headers and directories.

    One shuffle: rows go to their split and are sorted there by the engine (``sort='shuffle'``,
    numbered by a window over that very order) or by the task (``'local'``). Null keys form an
    unindexed tail of their split. ``split_ids`` names the splits instead of the arrangement.
    """
    spec = spec or LayoutSpec()
    spark = df.sparkSession
    path = path or new_path(spark, f"index-{key}")
    layout = IndexedLayout(spark, path, key, df.schema, spec)
    ikey = order_key(F.col(key), layout.kind)
    if split_ids is not None:
        tagged = df.withColumn("split_id", split_ids.cast("long"))
    elif spec.arrangement == "arrival":
        tagged = arrival_split_ids(df, spec.split_rows)
    else:
        tagged = df
    tagged = tagged.withColumn("ikey", ikey)
    # A partial index leaves the rows of a split where they arrived outside its part.
    order = [F.col("ikey").asc_nulls_last()]
    if spec.part is not None:
        if spec.arrangement != "arrival" or split_ids is not None:
            raise ValueError("a partial index needs the arrival arrangement")
        lo, hi = spec.part
        inside = (F.col("__at") >= lo) & (F.col("__at") < hi)
        order = [F.when(F.col("__at") < lo, 0).when(F.col("__at") < hi, 1).otherwise(2), F.when(inside, F.col("ikey")).asc_nulls_last(), F.col("__at")]
    if split_ids is None and spec.arrangement == "range":
        # One shuffle by ranges of the key; a task is a split, and the engine's row counter numbers its sorted rows.
        splits = max(1, -(-df.count() // spec.split_rows))
        ranged = tagged.repartitionByRange(splits, F.col("ikey").asc_nulls_last()).sortWithinPartitions(F.col("ikey").asc_nulls_last())
        stored = ranged.withColumns({"split_id": F.spark_partition_id().cast("long"), "pos": F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))})
    elif spec.sort == "local" and spec.part is None:
        routed = tagged.withColumn("pos", F.lit(0).cast("long")).repartition("split_id").sortWithinPartitions("split_id")
        stored = routed.select(layout.stored_schema.names).mapInArrow(_number_in_task, layout.stored_schema)
    else:
        pos = (F.row_number().over(Window.partitionBy("split_id").orderBy(*order)) - 1).cast("long")
        stored = tagged.withColumn("pos", pos)
    stored = stored.select(layout.stored_schema.names)
    if split_ids is not None or spec.arrangement != "range":
        stored = stored.sortWithinPartitions("split_id", "pos")
    writer = stored.write.partitionBy("split_id")
    writer.options(**spec.file_options).mode("overwrite").parquet(f"{path}/data")
    write_manifests(layout)
    if spec.index_placement == "inline":
        from ..sources.splits import store_inline

        store_inline(layout)
    return layout


# ---------------------------------------------------------------- scans


def scan_plan(layout: IndexedLayout, r: KeyRange, exact: bool = True) -> DataFrame:
    """(split_id, class, row_from) of the splits a scan touches.

    ``row_from`` is the first row >= the low key: the directory gives its page; with
    ``exact`` that page alone is read to find the row, else it is the page's start.
    """
    kind = layout.key_type
    heads = layout.headers().select("split_id", "first_key", "last_key", "part_lo", classify_range(r, F.col("first_key"), F.col("last_key"), kind).alias("class"))
    heads = heads.where("class <> 'none'")
    if r.lo is None:
        return heads.select("split_id", "class", F.lit(0).cast("long").alias("row_from"))
    low = F.lit(r.lo).cast(kind)
    below = (F.col("first_key") < low) if r.lo_closed else (F.col("first_key") <= low)
    pages = layout.directory().where(below).groupBy("split_id").agg(F.max("row_start").alias("page_start"))
    found = heads.join(pages, "split_id", "left")
    start = F.when(F.col("class").isin(*SEEKS), F.coalesce("page_start", F.col("part_lo"))).otherwise(F.lit(0))
    found = found.select("split_id", "class", start.cast("long").alias("page_start"))
    if not exact:
        return found.withColumnRenamed("page_start", "row_from")
    seek = found.where(F.col("class").isin(*SEEKS)).select("split_id", "page_start")
    key_below = (F.col("ikey") < low) if r.lo_closed else (F.col("ikey") <= low)
    in_page = layout.data().where(key_below).select("split_id", "pos").join(F.broadcast(seek), "split_id")  # a row for each split
    in_page = in_page.where((F.col("pos") >= F.col("page_start")) & (F.col("pos") < F.col("page_start") + layout.spec.page_rows))
    skipped = in_page.groupBy("split_id").agg(F.count("*").alias("skipped"))
    row = F.col("page_start") + F.coalesce("skipped", F.lit(0))
    return found.join(skipped, "split_id", "left").select("split_id", "class", row.cast("long").alias("row_from"))


def touched_splits(layout: IndexedLayout, ranges: Sequence[KeyRange]) -> DataFrame:
    """(split_id) whose header says that a range may have rows there."""
    heads = layout.headers()
    classes = [classify_range(r, F.col("first_key"), F.col("last_key"), layout.key_type) for r in ranges]
    hit = F.lit(False)
    for c in classes:
        hit = hit | (c != "none")
    return heads.where(hit).select("split_id")


def _in_splits(data: DataFrame, splits: DataFrame) -> DataFrame:
    """Rows of the named splits: a partition filter, or beyond NAMED_SPLITS a pruning semi join."""
    ids = [r.split_id for r in splits.limit(NAMED_SPLITS + 1).collect()]
    if len(ids) <= NAMED_SPLITS:
        return data.where(F.col("split_id").isin(ids) if ids else F.lit(False))
    return data.join(splits, "split_id", "left_semi")


def page_bounds(layout: IndexedLayout, ranges: Sequence[KeyRange]) -> dict[int, tuple[int, int]] | None:
    """split_id -> (first row, end row) of the pages that the directories give for the ranges, of the
    splits that the headers don't rule out; None if the driver keeps no directories of this layout."""
    if layout.known_splits is None or layout.known_directories is None:
        return None
    out = {}
    for i, first, last in layout.known_splits:
        hit = [layout.known_directories[i].rows(r) for r in ranges if classify(r, first, last) != "none"]
        if hit and max(end for _, end in hit) > min(start for start, _ in hit):
            out[i] = min(start for start, _ in hit), max(end for _, end in hit)
    return out


def _touched_rows(layout: IndexedLayout, ranges: Sequence[KeyRange]) -> DataFrame:
    """Rows of the touched splits from the page where each range begins to the page where it ends.

    Where the driver keeps the manifests, splits are named and rows bounded without a job; the
    bound on ``pos`` is pushed to the pages, as the range on ``ikey`` is.
    """
    if layout.known_splits is None:
        return layout.data().join(touched_splits(layout, ranges), "split_id", "left_semi")
    bounds = page_bounds(layout, ranges)
    ids = list(bounds) if bounds is not None else [i for i, first, last in layout.known_splits if any(classify(r, first, last) != "none" for r in ranges)]
    data = layout.data()
    if len(ids) < len(layout.known_splits):
        data = data.where(F.col("split_id").isin(ids) if ids else F.lit(False))
    if bounds:
        data = data.where(F.col("pos").between(min(s for s, _ in bounds.values()), max(e for _, e in bounds.values()) - 1))
    return data


def read(layout: IndexedLayout, ranges: KeyRange | Sequence[KeyRange], columns: Sequence[str] | None = None, access: str = "index") -> DataFrame:
    """Rows whose key lies in the ranges, by the index or by a scan.

    The index path skips whole splits by their headers (a partition filter, before tasks
    exist) and pages inside the rest by a pushed range on ``ikey``.
    """
    wanted = union([ranges] if isinstance(ranges, KeyRange) else ranges)
    columns = list(columns or layout.columns)
    data = layout.data()
    condition = F.lit(False)
    for k, r in enumerate(wanted):
        condition = r.on(F.col("ikey")) if k == 0 else condition | r.on(F.col("ikey"))
    if access == "auto":
        access = choose_access(layout, wanted)
    if access == "scan" or not layout.has_manifests:
        key = order_key(F.col(layout.key), layout.kind)
        rows = F.lit(False)
        for r in wanted:
            rows = rows | r.on(key)
        return data.where(rows).select(*columns)
    if layout.spec.part is None:
        return _touched_rows(layout, wanted).where(condition).select(*columns)
    lo, hi = layout.spec.part
    inside = (F.col("pos") >= lo) & (F.col("pos") < hi)
    covered = _touched_rows(layout, wanted).where(inside & condition)
    return covered.select(*columns).unionByName(data.where(~inside & condition).select(*columns))


def null_rows(layout: IndexedLayout, columns: Sequence[str] | None = None) -> DataFrame:
    """The unindexed tail: rows with a null key."""
    return layout.data().where("ikey is null").select(*(columns or layout.columns))


def estimate_rows(layout: IndexedLayout, ranges: Sequence[KeyRange]) -> tuple[int, int, int]:
    """(rows in the ranges by the directories, at page grain; splits touched; all rows)."""
    hit, inside = F.lit(False), F.lit(False)
    for r in ranges:
        hit = hit | (classify_range(r, F.col("first_key"), F.col("last_key"), layout.key_type) != "none")
        inside = inside | r.on(F.col("first_key"))
    heads = layout.headers().agg(F.coalesce(F.sum("n_rows"), F.lit(0)), F.coalesce(F.sum(hit.cast("long")), F.lit(0))).first()
    pages = layout.directory().where(inside).count()
    return min(heads[0], (pages + heads[1]) * layout.spec.page_rows), heads[1], heads[0]


def choose_access(layout: IndexedLayout, ranges: Sequence[KeyRange], most: float = 0.2) -> str:
    """``index`` if the directories expect at most this share of the rows, else ``scan``."""
    if not layout.has_manifests:
        return "scan"
    rows, _, total = estimate_rows(layout, ranges)
    return "index" if rows <= most * max(total, 1) else "scan"


# ---------------------------------------------------------------- more indexes


def add_secondary(layout: IndexedLayout, key: str) -> str:
    """An unclustered index on another column: (ikey, split_id, pos) sorted by key; returns its folder."""
    ikey = order_key(F.col(key), layout.schema[key].dataType)
    path = f"{layout.path}/_secondary-{key}"
    entries = layout.data().select(ikey.alias("ikey"), "split_id", "pos").where("ikey is not null")
    entries.repartitionByRange("ikey").sortWithinPartitions("ikey").write.mode("overwrite").options(**layout.spec.file_options).parquet(path)
    return path


def read_secondary(layout: IndexedLayout, key: str, r: KeyRange, columns: Sequence[str] | None = None) -> DataFrame:
    """Rows by a secondary index: entries first, then their positions in the touched splits."""
    entries = layout.spark.read.parquet(f"{layout.path}/_secondary-{key}").where(r.on(F.col("ikey"))).select("split_id", "pos")
    columns = list(columns or layout.columns)
    rows = _in_splits(layout.data(), entries.select("split_id").distinct())
    return rows.join(entries, ["split_id", "pos"], "left_semi").select(*columns)


def build_inverted(docs: DataFrame, id_column: str, text_column: str, path: str | None = None) -> DataFrame:
    """Token -> sorted distinct ids, bulk loaded by the engine's grouping."""
    tokens = docs.select(F.col(id_column).alias("id"), F.explode(F.split(F.col(text_column), " ")).alias("token")).where("token <> ''")
    return tokens.distinct().groupBy("token").agg(F.sort_array(F.collect_list("id")).alias("ids"))


def compact(layout: IndexedLayout, factor: int, path: str | None = None) -> IndexedLayout:
    """A layout whose splits hold ``factor`` of the old ones, rows unchanged."""
    spec = replace(layout.spec, split_rows=layout.spec.split_rows * factor)
    out = replace(layout, path=path or new_path(layout.spark, "compact"), spec=spec)
    merged = layout.data().withColumn("split_id", (F.col("split_id") / factor).cast("long"))
    pos = (F.row_number().over(Window.partitionBy("split_id").orderBy(F.col("ikey").asc_nulls_last())) - 1).cast("long")
    stored = merged.withColumn("pos", pos).select(out.stored_schema.names).sortWithinPartitions("split_id", "pos")
    stored.write.partitionBy("split_id").options(**spec.file_options).parquet(f"{out.path}/data")
    write_manifests(out)
    return out


def footer_walk(layout: IndexedLayout) -> DataFrame:
    """Split starts found from the end backwards: each footer tells where the one before ends."""
    from ..layout import FOOTER_BYTES

    step = F.col("split_bytes") + FOOTER_BYTES
    total = F.sum(step).over(Window.partitionBy(F.lit(1)))
    behind = F.sum(step).over(Window.orderBy(F.desc("split_id")).rowsBetween(Window.unboundedPreceding, 0))  # a row for each split
    return layout.footers().select("split_id", "file", "split_bytes", (total - behind).cast("long").alias("split_start"))


def walk_footers(length: int, split_sizes: Sequence[int], footer_bytes: int) -> list[tuple[int, int, int]]:
    """(start, size, footer position), last split first, of a file that ends with its last footer."""
    out, end = [], length
    for size in reversed(split_sizes):
        footer = end - footer_bytes
        out.append((footer - size, size, footer))
        end = footer - size
    return out


def open_layout(spark: SparkSession, path: str, key: str, like: DataFrame, spec: LayoutSpec | None = None) -> IndexedLayout:
    """A stored layout again; without manifests it is scanned (with a warning)."""
    return IndexedLayout(spark, path, key, like.schema, spec or LayoutSpec())


def lookup_rows(layout: IndexedLayout, keys: DataFrame) -> DataFrame:
    """(key, row): lower bounds of ``keys`` (key) in a layout of one split, by the directory's tree and then in one page."""
    tree = (layout.known_directories or {}).get(0)
    if tree is None:
        raise ValueError(f"the directory has more than {KNOWN_PAGES} pages: join with directory() instead")
    sent = layout.spark.sparkContext.broadcast(tree)  # KNOWN_PAGES pages at most

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pages = [sent.value.page(k) for k in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([0 if p is None else sent.value.row_starts[p] for p in pages], pa.int64())], names=["key", "start"])

    found = keys.select(F.col("key").cast(layout.key_type).alias("key")).distinct().mapInArrow(find, f"key {layout.key_type}, start long")
    page = F.col("pos") - F.col("pos") % layout.spec.page_rows
    in_page = layout.data().where("ikey is not null").select("ikey", page.alias("start"))
    below = found.join(in_page, "start", "left").groupBy("key", "start").agg(F.sum((F.col("ikey") < F.col("key")).cast("long")).alias("below"))
    return below.select("key", (F.col("start") + F.coalesce("below", F.lit(0))).cast("long").alias("row"))
