"""Co-partitioned tables and joins without a shuffle.

``side_by_side``: each table is bucketed by the join key, with equal buckets and key types;
joins of them need no exchange. Loading also stores a header for each split and table, and for clustered
tables a page directory of each split. ``interleaved``: one file for each split holds the groups of
equal keys of all tables one after another; a streaming join walks it.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.keys import order_key
from ..functions.directory import PageDirectory
from ..functions.ranges import KeyRange, union
from ..layout import KNOWN_PAGES
from ..session import new_path
from .pairs import fields, matches, run_starts

SMALL_PAGES = {"parquet.block.size": "262144", "parquet.page.row.count.limit": "128", "parquet.page.size": "8192"}


@dataclass(frozen=True)
class CoLayout:
    """Tables stored together: name -> (stored table, columns); ``join_key`` is the common key."""

    spark: SparkSession
    n_splits: int
    names: tuple[str, ...]
    tables: dict[str, str]
    schemas: dict[str, T.StructType]
    keys: dict[str, str]
    paths: dict[str, str]
    clustered: dict[str, str] = field(default_factory=dict)
    interleaved: str | None = None
    manifests: str = ""
    kept: dict[str, dict[int, PageDirectory] | None] = field(default_factory=dict)

    def index_column(self, name: str) -> str:
        """The stored column that a clustered table is sorted by inside its splits."""
        return "jk" if self.clustered[name] == self.keys[name] else "ikey"

    def stored(self, name: str) -> DataFrame:
        """Rows of one table with ``jk`` (the join key) and, if clustered, ``ikey``."""
        return self.spark.table(self.tables[name]).drop("pos")

    def read(self, name: str) -> DataFrame:
        return self.stored(name).select(*self.schemas[name].names)

    def headers(self) -> DataFrame:
        """(split_id, rel, n_rows, first_key, last_key), a row for each split and table, as stored by loading; keys are join keys."""
        return self.spark.read.parquet(f"{self.manifests}/headers")

    def directory(self, name: str) -> DataFrame:
        """(split_id, page, first_key, row_start) of a clustered table: a row for each page of each split."""
        return self.spark.read.parquet(f"{self.manifests}/directory-{name}")

    def directories(self, name: str) -> dict[int, PageDirectory] | None:
        """The page directory of every split, kept by the driver up to KNOWN_PAGES pages, else None."""
        if name not in self.kept:
            pages = self.directory(name).select("split_id", "row_start", "first_key", "n_rows").limit(KNOWN_PAGES + 1).collect()
            found: dict[int, list] = {}
            for p in sorted(pages, key=lambda p: (p.split_id, p.row_start)):
                found.setdefault(p.split_id, []).append(p)
            trees = {k: PageDirectory.of_pages([p.first_key for p in ps], [p.row_start for p in ps], ps[0].n_rows) for k, ps in found.items()}
            self.kept[name] = trees if len(pages) <= KNOWN_PAGES else None
        return self.kept[name]

    def bounds(self, name: str, ranges: Sequence[KeyRange]) -> tuple[int, int] | None:
        """(first row, end row) that hold the ranges' rows in every split, by the directories; None if they are not kept."""
        trees = self.directories(name)
        if trees is None:
            return None
        found = [tree.rows(r) for tree in trees.values() for r in ranges if not r.empty]
        found = [(a, b) for a, b in found if a < b]
        return (min(a for a, _ in found), max(b for _, b in found)) if found else (0, 0)


#: Rows of a page of a clustered split.
PAGE_ROWS = 128


def _write_manifests(layout: CoLayout) -> None:
    """Headers and directories from the rows just stored; only they are shuffled."""
    heads = []
    for name in layout.names:
        files = layout.spark.read.parquet(layout.paths[name]).withColumn("file", F.col("_metadata.file_name"))
        split = F.regexp_extract("file", r"_(\d{5})(?:\.|-)", 1).cast("long").alias("split_id")  # the bucket that Spark writes into file names
        heads.append(files.select(split, "jk").groupBy("split_id").agg(F.lit(name).alias("rel"), F.count("*").alias("n_rows"), F.min("jk").alias("first_key"), F.max("jk").alias("last_key")))
        if name in layout.clustered:
            key = F.col(layout.index_column(name))
            rows = files.groupBy(split).agg(F.count("*").alias("n_rows"))
            # Null keys come first in a split, so a page's first key is its least one.
            pages = files.where(key.isNotNull()).groupBy(split, (F.col("pos") / PAGE_ROWS).cast("long").alias("page")).agg(F.min(key).alias("first_key"))
            pages = pages.select("split_id", "page", "first_key", (F.col("page") * PAGE_ROWS).alias("row_start")).join(rows, "split_id")
            pages.repartition("split_id").sortWithinPartitions("split_id", "page").write.parquet(f"{layout.manifests}/directory-{name}")
    reduce(DataFrame.unionByName, heads).coalesce(1).write.parquet(f"{layout.manifests}/headers")


def common_type(kinds: Sequence[T.DataType]) -> str:
    """One type that all join keys are cast to before hashing: equal keys of unlike types hash apart."""
    whole = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
    if all(isinstance(k, whole) for k in kinds):
        return "long"
    if len({k.simpleString() for k in kinds}) == 1:
        return kinds[0].simpleString()
    raise TypeError(f"no common join key type of {[k.simpleString() for k in kinds]}")


def _save(df: DataFrame, n_splits: int, path: str, order: list[str], options: dict[str, str], numbered: bool) -> str:
    """Store a table by split; ``numbered`` adds ``pos``, the row's place in its split, which breaks ties of the order."""
    name = f"splitforge_{uuid.uuid4().hex[:16]}"
    rows = df.repartition(n_splits, "jk")
    if numbered:  # a task holds whole splits, one as a rule; the engine's row counter numbers its sorted rows
        row = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
        rows = rows.sortWithinPartitions(*order).withColumn("pos", row)
        order = [*order, "pos"]
    writer = rows.write.format("parquet").bucketBy(n_splits, "jk").sortBy(*order)
    writer.options(**options).option("path", path).mode("overwrite").saveAsTable(name)
    return name


def build(tables: dict[str, tuple[DataFrame, str]], n_splits: int = 8, clustered: dict[str, str] | None = None, options: dict[str, str] | None = None) -> CoLayout:
    """Co-partition tables (name -> (rows, join column)): one shuffle of each, once.

    ``clustered`` names a column by which a table's rows are sorted inside its splits (the
    clustered index of the split); where it is the join column itself nothing is sorted anew. Null
    keys are kept and join nothing.
    """
    clustered = clustered or {}
    spark = next(iter(tables.values()))[0].sparkSession
    kind = common_type([df.schema[key].dataType for df, key in tables.values()])
    saved, paths = {}, {}
    for name, (df, key) in tables.items():
        rows, order = df.withColumn("jk", F.col(key).cast(kind)), ["jk"]
        if (by := clustered.get(name)) is not None:
            rows = rows.withColumn("ikey", order_key(F.col(by), df.schema[by].dataType))
            order = ["jk"] if by == key else ["ikey"]
        paths[name] = new_path(spark, f"co-{name}")
        saved[name] = _save(rows, n_splits, paths[name], order, options or SMALL_PAGES, name in clustered)
    layout = CoLayout(
        spark, n_splits, tuple(tables), saved, {n: df.schema for n, (df, _) in tables.items()}, {n: k for n, (_, k) in tables.items()}, paths, clustered, manifests=new_path(spark, "co-manifests")
    )
    _write_manifests(layout)
    return layout


# ---------------------------------------------------------------- joins over buckets


def join(layout: CoLayout, left: str, right: str, how: str = "inner", strategy: str = "shuffle_hash", where: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Join two of the tables inside their splits: no exchange; ``jk`` is the common key."""
    a, b = layout.stored(left), layout.stored(right)
    if where is not None:
        a = where(a)
    b = b.drop("ikey") if "ikey" in a.columns else b
    return a.hint(strategy).join(b, "jk", how)


def join_many(layout: CoLayout, names: Sequence[str] | None = None, strategy: str = "merge") -> DataFrame:
    """Join any subset of the tables on their common key, still without an exchange."""
    frames = [layout.stored(n).drop("ikey") for n in names or layout.names]
    return reduce(lambda a, b: a.hint(strategy).join(b, "jk"), frames)


def join_reshuffle(layout: CoLayout, left: str, right: str, how: str = "inner") -> DataFrame:
    """The same join with both sides shuffled again: what a join pays without co-location."""
    n = layout.n_splits + 1  # another number of parts, so the stored one cannot serve
    a, b = (layout.stored(x).drop("ikey").repartition(n, "jk") for x in (left, right))
    return a.hint("merge").join(b, "jk", how)


def join_indexed(
    layout: CoLayout, indexed: str, other: str, r: KeyRange | Sequence[KeyRange], how: str = "inner", where: Callable[[DataFrame], DataFrame] | None = None
) -> DataFrame:
    """The clustered side is read by key range, then joined in the split.

    The directories say which rows of the splits may hold the range; that bound and the range itself are
    pushed to the pages. ``where`` filters the rows further.
    """
    if indexed not in layout.clustered:
        raise ValueError(f"{indexed} has no clustered index")
    ranges = union([r] if isinstance(r, KeyRange) else r)
    column = F.col(layout.index_column(indexed))
    rows = layout.spark.table(layout.tables[indexed]).where(reduce(lambda a, b: a | b, [x.on(column) for x in ranges], F.lit(False)))
    if (bounds := layout.bounds(indexed, ranges)) is not None:
        rows = rows.where((F.col("pos") >= bounds[0]) & (F.col("pos") < bounds[1]))
    rows = rows.drop("pos", "ikey")
    rows = rows if where is None else where(rows)
    return rows.hint("shuffle_hash").join(layout.stored(other).drop("ikey"), "jk", how)


def join_group(joined: DataFrame, by: Sequence[str], *aggregates: Column) -> DataFrame:
    """Group a co-located join by other columns: only partial groups are shuffled."""
    return joined.groupBy(*by).agg(*aggregates)


def add_secondary(layout: CoLayout, name: str, key: str) -> DataFrame:
    """An unclustered index of a stored table: (ikey, file, row) sorted by key; rows stay where they are."""
    path = new_path(layout.spark, f"co-secondary-{name}")
    rows = layout.spark.read.parquet(layout.paths[name])
    kind = layout.schemas[name][key].dataType
    entries = rows.select(order_key(F.col(key), kind).alias("ikey"), F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("row"))
    entries.where("ikey is not null").repartitionByRange("ikey").sortWithinPartitions("ikey").write.options(**SMALL_PAGES).parquet(path)
    return layout.spark.read.parquet(path)


def join_secondary(layout: CoLayout, name: str, entries: DataFrame, other: str, r: KeyRange, how: str = "inner") -> DataFrame:
    """Entries of the range name rows; those are picked from their splits and joined there."""
    wanted = entries.where(r.on(F.col("ikey"))).select("file", "row")
    rows = layout.stored(name).withColumns({"file": F.col("_metadata.file_name"), "row": F.col("_metadata.row_index")})
    # The selected positions go to the splits: the size of the selection is checked by the planner.
    picked = rows.join(wanted, ["file", "row"], "left_semi").drop("file", "row", "ikey")
    return picked.hint("shuffle_hash").join(layout.stored(other).drop("ikey"), "jk", how)


# ---------------------------------------------------------------- interleaved co-groups


def tag(tables: dict[str, tuple[DataFrame, str]]) -> DataFrame:
    """All rows of all tables with ``jk``, ``rel`` (number of the table) and a struct column for each table."""
    kind = common_type([df.schema[key].dataType for df, key in tables.values()])
    parts = [
        df.select(F.col(key).cast(kind).alias("jk"), F.lit(k).cast("byte").alias("rel"), F.struct("*").alias(name))
        for k, (name, (df, key)) in enumerate(tables.items())
    ]
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)


def build_interleaved(tables: dict[str, tuple[DataFrame, str]], n_splits: int = 8, options: dict[str, str] | None = None) -> CoLayout:
    """One folder whose files are splits of adjacent co-groups, ordered by (key, table)."""
    spark = next(iter(tables.values()))[0].sparkSession
    path = new_path(spark, "co-groups")
    rows = tag(tables).repartition(n_splits, "jk").sortWithinPartitions("jk", "rel")
    rows.write.options(**(options or {})).parquet(path)
    return CoLayout(spark, n_splits, tuple(tables), {}, {n: df.schema for n, (df, _) in tables.items()}, {n: k for n, (_, k) in tables.items()}, {}, {}, path)


def read_interleaved(layout: CoLayout, name: str) -> DataFrame:
    """Rows of one table; the other's rows are filtered at the scan."""
    rows = layout.spark.read.parquet(layout.interleaved).where(F.col("rel") == layout.names.index(name))
    return rows.select(f"{name}.*")


#: Joined rows of a batch.
BATCH_ROWS = 8192


def join_stream(layout: CoLayout, batch_rows: int | None = None) -> DataFrame:
    """Map-only join of the two interleaved tables. A batch is joined at once; state is the left
    rows of the last key, carried over, as its right rows may go on in the next batch.

    Reads through the library's own source, one task for each split, so a group never
    meets a task border whatever the file settings of the session are.
    """
    left, right = layout.names
    a, b = layout.schemas[left], layout.schemas[right]
    spark = layout.spark
    from ..sources.splits import CoGroupSource

    spark.dataSource.register(CoGroupSource)
    stored = spark.read.parquet(layout.interleaved).schema
    rows = spark.read.format("splitforge_cogroups").schema(stored).option("batch_rows", str(batch_rows or BATCH_ROWS)).load(layout.interleaved)
    out = T.StructType([T.StructField("jk", stored["jk"].dataType), *a.fields, *b.fields])
    names = out.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None  # the left rows of the last key
        for batch in batches:
            rows = pa.Table.from_batches([batch]).select([0, 1, 2, 3])
            rows = rows.filter(pc.is_valid(rows.column(0)))
            if held is not None:
                rows = pa.concat_tables([held, rows])
            rows = rows.combine_chunks()
            if not len(rows):
                continue
            key, rel, one, two = (c.chunk(0) if c.num_chunks else c.combine_chunks() for c in rows.columns)
            right, starts = np.asarray(rel) == 1, run_starts([key])
            one, two = fields(one), fields(two)
            for i, j in matches(starts, right):
                i, j = pa.array(i), pa.array(j)
                yield pa.RecordBatch.from_arrays([key.take(i), *[c.take(i) for c in one], *[c.take(j) for c in two]], names=names)
            last = rows.slice(int(starts[-1]))
            held = last.slice(0, int((~right[starts[-1] :]).sum()))

    return rows.mapInArrow(run, out)
