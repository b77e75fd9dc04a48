"""Stored layouts: data files of splits, and their headers, footers and directories.

A layout is a folder: ``data`` (Parquet, a folder for each split), ``_headers``, ``_footers``,
``_directory`` and, for secondary indexes, ``_secondary``. Index and data are separate
objects, so the data stay readable without the index.
"""

from __future__ import annotations

import logging
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.directory import PageDirectory
from .functions.keys import Key, key_type
from .functions.ranges import KeyRange
from .session import path_exists

log = logging.getLogger(__name__)
#: Columns that a layout adds to the rows.
ADDED = ("split_id", "ikey", "pos")
FOOTER_BYTES = 16
#: Splits whose headers the driver keeps and names one by one in a scan; more stay a table.
NAMED_SPLITS = 10_000
#: Pages whose first keys the driver keeps; of larger directories the engine reads what a scan needs.
KNOWN_PAGES = 200_000


@dataclass(frozen=True)
class LayoutSpec:
    """How a table is stored. Small pages let small test files prune as large ones do."""

    split_rows: int = 2000
    page_rows: int = 128
    fanout: int = 16
    arrangement: str = "arrival"  # or "range"
    index_placement: str = "sidecar"  # or "inline"
    sort: str = "shuffle"  # or "local"
    part: tuple[int, int] | None = None  # rows of each split that the index covers
    file_options: dict[str, str] = field(default_factory=lambda: {"parquet.block.size": "262144", "parquet.page.row.count.limit": "128", "parquet.page.size": "8192"})


@dataclass(frozen=True)
class IndexedLayout:
    spark: SparkSession
    path: str
    key: str
    schema: T.StructType
    spec: LayoutSpec

    @property
    def columns(self) -> list[str]:
        return self.schema.names

    @property
    def kind(self) -> T.DataType:
        return self.schema[self.key].dataType

    @property
    def key_type(self) -> str:
        return key_type(self.kind)

    def range(self, lo: object = None, hi: object = None, lo_closed: bool = True, hi_closed: bool = False) -> KeyRange:
        """A key range from values, which need not be keys: bounds between keys are rounded inwards."""
        found = KeyRange.between(lo, hi, lo_closed, hi_closed, self.kind)
        if found is None:
            raise ValueError(f"{lo!r}, {hi!r} bound no range of {self.kind.simpleString()}")
        return found

    def point(self, value: object) -> KeyRange:
        return self.range(value, value, True, True)

    @property
    def stored_schema(self) -> T.StructType:
        key = T.StructField("ikey", {"long": T.LongType(), "double": T.DoubleType(), "string": T.StringType()}[self.key_type])
        return T.StructType([*self.schema.fields, key, T.StructField("pos", T.LongType()), T.StructField("split_id", T.LongType())])

    @cached_property
    def _files(self) -> DataFrame:
        return self.spark.read.schema(self.stored_schema).parquet(f"{self.path}/data")

    def data(self) -> DataFrame:
        """All rows with ADDED columns; the files are listed once."""
        return self._files

    @cached_property
    def known_splits(self) -> list[tuple[int, Key | None, Key | None]] | None:
        """(split_id, first key, last key) of every split, kept by the driver up to NAMED_SPLITS of them, else None."""
        rows = self.headers().select("split_id", "first_key", "last_key").limit(NAMED_SPLITS + 1).collect()
        return [tuple(r) for r in rows] if len(rows) <= NAMED_SPLITS else None

    @cached_property
    def total_rows(self) -> int:
        """Rows by the headers."""
        return int(self.headers().agg(F.coalesce(F.sum("n_rows"), F.lit(0))).first()[0])

    @cached_property
    def known_directories(self) -> dict[int, PageDirectory] | None:
        """The page directory of every split, kept by the driver up to KNOWN_PAGES pages in all, else None."""
        pages = self.directory().select("split_id", "row_start", "first_key").limit(KNOWN_PAGES + 1).collect()
        if len(pages) > KNOWN_PAGES:
            return None
        found: dict[int, list] = {}
        for p in sorted(pages, key=lambda p: (p.split_id, p.row_start)):
            found.setdefault(p.split_id, []).append(p)
        ends = {r.split_id: r.part_hi for r in self.headers().select("split_id", "part_hi").collect()}  # a row for each split, fewer than pages
        return {s: PageDirectory.of_pages([p.first_key for p in ps], [p.row_start for p in ps], ends[s], self.spec.fanout) for s, ps in found.items()}

    def changed(self) -> None:
        """Forget what is kept of the files: they were added to."""
        for name in ("_files", "known_splits", "has_manifests", "known_directories", "total_rows"):
            self.__dict__.pop(name, None)

    def rows(self) -> DataFrame:
        """The table as it was: a full scan stays possible."""
        return self.data().select(*self.columns)

    def headers(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/_headers")

    def footers(self) -> DataFrame:
        """(split_id, file, split_bytes, split_start): sizes as stored, starts by adding them up (a row for each split)."""
        stored = self.spark.read.parquet(f"{self.path}/_footers")
        before = Window.orderBy("split_id").rowsBetween(Window.unboundedPreceding, -1)
        start = F.coalesce(F.sum(F.col("split_bytes") + FOOTER_BYTES).over(before), F.lit(0)).cast("long")
        return stored.select("split_id", "file", "split_bytes", start.alias("split_start"))

    def directory(self) -> DataFrame:
        """(split_id, page, first_key, row_start): a row for each page."""
        return self.spark.read.parquet(f"{self.path}/_directory")

    @cached_property
    def has_manifests(self) -> bool:
        found = all(path_exists(self.spark, f"{self.path}/{m}") for m in ("_headers", "_directory"))
        if not found:
            log.warning("%s has no manifests: it is scanned", self.path)
        return found

    def split_directory(self, split_id: int) -> PageDirectory:
        """The page directory of one split, in memory."""
        pages = self.directory().where(F.col("split_id") == split_id).orderBy("row_start").collect()  # pages of one split
        header = self.headers().where(F.col("split_id") == split_id).first()
        rows = header.part_hi - header.part_lo if header else 0
        return PageDirectory.of_pages([p.first_key for p in pages], [p.row_start for p in pages], rows, self.spec.fanout)


def write_manifests(layout: IndexedLayout, generation: int = 0, first_split: int | None = None, end_split: int | None = None) -> None:
    """Headers, footers and directories from the stored rows; only small rows are shuffled.

    They are kept by generation: a later load writes those of its own splits (``first_split`` to
    ``end_split``) and replaces none but its own.
    """
    spec = layout.spec
    layout.changed()
    data = layout.data()
    if first_split is not None:
        data = data.where((F.col("split_id") >= first_split) & (F.col("split_id") < end_split))
    data = data.select("split_id", "ikey", "pos", F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_size").alias("bytes"))
    covered = F.col("ikey").isNotNull()
    if spec.part is not None:
        covered &= (F.col("pos") >= spec.part[0]) & (F.col("pos") < spec.part[1])
    key = F.when(covered, F.col("ikey"))
    width = F.coalesce(F.octet_length(F.col("ikey")), F.lit(0)) if layout.key_type == "string" else F.lit(8)
    first = F.lit(spec.part[0] if spec.part else 0)
    pages = data.where(covered & ((F.col("pos") - first) % spec.page_rows == 0))
    pages = pages.select("split_id", ((F.col("pos") - first) / spec.page_rows).cast("long").alias("page"), F.col("ikey").alias("first_key"), F.col("pos").alias("row_start"), (width + 8).alias("bytes"))

    def put(rows: DataFrame, name: str) -> None:
        rows.write.mode("overwrite").parquet(f"{layout.path}/{name}/generation={generation}")

    put(pages.repartition("split_id").sortWithinPartitions("split_id", "page"), "_directory")
    own = F.col("generation") == generation
    index_bytes = layout.directory().where(own).groupBy("split_id").agg(F.sum("bytes").alias("index_bytes"))
    headers = (
        data.groupBy("split_id")
        .agg(
            F.min("file").alias("file"), F.count("*").alias("n_rows"), F.sum(F.col("ikey").isNull().cast("long")).alias("n_null_keys"),
            F.max("bytes").alias("data_bytes"), F.min(key).alias("first_key"), F.max(key).alias("last_key"),
            F.coalesce(F.min(F.when(covered, F.col("pos"))), F.lit(0)).alias("part_lo"), F.coalesce(F.max(F.when(covered, F.col("pos"))) + 1, F.lit(0)).alias("part_hi"),
        )
        .join(index_bytes, "split_id", "left")
        .select("*", F.lit(layout.key).alias("key_col"), F.lit(True).alias("clustered"))
        .fillna(0, ["index_bytes"])
    )
    put(headers, "_headers")
    put(layout.headers().where(own).select("split_id", "file", (F.col("data_bytes") + F.col("index_bytes")).alias("split_bytes")), "_footers")
