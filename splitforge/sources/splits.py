"""Python data sources over stored splits: one task for each split, early stops, pushed ranges."""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, Filter, InputPartition
from pyspark.sql.datasource import EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType

from ..functions.directory import PageDirectory
from ..functions.overlap import SEEKS, classify
from ..functions.ranges import KeyRange
from ..layout import IndexedLayout


def open_file(uri: str):
    """(file system, path) of a URI, by Arrow's own file systems."""
    import pyarrow.fs as fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def normal_uri(path: str) -> str:
    return "file:///" + path.removeprefix("file:").lstrip("/") if path.startswith(("file:", "/")) else path


def list_parquet(path: str) -> list[str]:
    import pyarrow.fs as fs

    system, root = open_file(normal_uri(path))
    found = system.get_file_info(fs.FileSelector(root, recursive=True))
    return sorted(f.path for f in found if f.is_file and f.base_name.endswith(".parquet") and not f.base_name.startswith(("_", ".")))


class FilePartition(InputPartition):
    def __init__(self, root: str, path: str):
        super().__init__(path)
        self.root, self.path = root, path


def _file(part: FilePartition):
    import pyarrow.parquet as pq

    system, _ = open_file(normal_uri(part.root))
    return pq.ParquetFile(system.open_input_file(part.path))


class CoGroupSource(DataSource):
    """Interleaved co-groups: the rows of a split in order, never cut between tasks."""

    @classmethod
    def name(cls) -> str:
        return "splitforge_cogroups"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _CoGroupReader(self.options)


class _CoGroupReader(DataSourceReader):
    def __init__(self, options: dict):
        self.root, self.rows = options["path"], int(options.get("batch_rows", 8192))

    def partitions(self) -> list[InputPartition]:
        return [FilePartition(self.root, p) for p in list_parquet(self.root)]

    def read(self, partition: FilePartition) -> Iterator[pa.RecordBatch]:
        yield from _file(partition).iter_batches(batch_size=self.rows)


INLINE_KEY = b"splitforge.directory"


def store_inline(layout: IndexedLayout) -> str:
    """The layout once more with header and directory inside each split's own file; returns the folder.

    A task writes the file of one split under a name of its attempt and then renames it, so a repeated
    attempt replaces the same file.
    """
    root, spec, columns = f"{layout.path}/_inline", layout.spec, layout.stored_schema.names

    def write(key: tuple, table: pa.Table) -> pa.Table:
        import pyarrow.fs as fs
        import pyarrow.parquet as pq

        system, folder = open_file(normal_uri(root))
        system.create_dir(folder, recursive=True)
        table = table.select(columns).sort_by("pos")
        keys = [k for k in table.column("ikey").to_pylist() if k is not None]
        tree = PageDirectory.build(keys, spec.page_rows, spec.fanout)
        told = {"first": keys[0] if keys else None, "last": keys[-1] if keys else None, "rows": len(keys), "levels": tree.levels, "row_starts": tree.row_starts, "fanout": spec.fanout}
        name = f"{folder}/split_id={key[0].as_py()}.parquet"
        draft = f"{folder}/.{uuid.uuid4().hex}"
        with system.open_output_stream(draft) as out:
            pq.write_table(table.replace_schema_metadata({INLINE_KEY: json.dumps(told).encode()}), out, row_group_size=max(spec.page_rows, 1))
        if system.get_file_info(name).type != fs.FileType.NotFound:
            system.delete_file(name)
        system.move(draft, name)
        return pa.table({"split_id": pa.array([key[0].as_py()], pa.int64())})

    layout.data().groupBy("split_id").applyInArrow(write, "split_id long").count()
    return root


class InlineSplitSource(DataSource):
    """Splits that carry their own directory: the reader needs no other file.

    The key range comes as options ``lo`` and ``hi`` (JSON values, both closed).
    """

    @classmethod
    def name(cls) -> str:
        return "inline_splits"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _InlineReader(self.options, schema)


class _InlineReader(DataSourceReader):
    def __init__(self, options: dict, schema: StructType):
        self.root, self.names = options["path"].rstrip("/"), schema.names
        self.lo, self.hi = (json.loads(options[k]) if k in options else None for k in ("lo", "hi"))

    def partitions(self) -> list[InputPartition]:
        return [FilePartition(self.root, p) for p in list_parquet(self.root)]

    def read(self, partition: FilePartition) -> Iterator[pa.RecordBatch]:
        file = _file(partition)
        told = json.loads(file.schema_arrow.metadata[INLINE_KEY])
        label = classify(KeyRange(self.lo, self.hi, True, True), told["first"], told["last"])
        if label == "none":
            return
        start = 0
        if label in SEEKS:
            tree = PageDirectory(tuple(tuple(x) for x in told["levels"]), tuple(told["row_starts"]), told["rows"], told["fanout"])
            page = tree.page(self.lo)
            start = tree.row_starts[page] if page is not None else 0
        row = 0
        for k in range(file.num_row_groups):
            rows = file.metadata.row_group(k).num_rows
            if row + rows > start:
                table = file.read_row_group(k, columns=self.names)
                yield from table.select(self.names).to_batches()
                last = file.metadata.row_group(k).column(file.schema_arrow.get_field_index("ikey")).statistics
                if self.hi is not None and last is not None and last.has_min_max and last.max > self.hi:
                    return
            row += rows


class IndexedSplitSource(DataSource):
    """An indexed layout's rows; a range on ``ikey`` skips row groups and stops early.

    The range comes as options ``lo`` and ``hi`` (JSON values, both closed), or, with option ``push``, from
    the query's filters (needs ``spark.sql.python.filterPushdown.enabled``). Filters apply in any case.
    """

    @classmethod
    def name(cls) -> str:
        return "indexed_splits"

    def reader(self, schema: StructType) -> DataSourceReader:
        push = self.options.get("push", "false") == "true"
        return (_PushingReader if push else _IndexedReader)(self.options, schema)


class _IndexedReader(DataSourceReader):
    def __init__(self, options: dict, schema: StructType):
        self.root = options["path"].rstrip("/") + "/data"
        self.names = schema.names
        self.lo, self.hi = (json.loads(options[k]) if k in options else None for k in ("lo", "hi"))

    def partitions(self) -> list[InputPartition]:
        return [FilePartition(self.root, p) for p in list_parquet(self.root)]

    def read(self, partition: FilePartition) -> Iterator[pa.RecordBatch]:
        file = _file(partition)
        place = file.schema_arrow.get_field_index("ikey")
        split = int(partition.path.rsplit("split_id=", 1)[1].split("/", 1)[0])
        names = [n for n in self.names if n != "split_id"]
        for k in range(file.num_row_groups):
            stats = file.metadata.row_group(k).column(place).statistics
            if stats is not None and stats.has_min_max:
                if self.lo is not None and stats.max < self.lo:
                    continue
                if self.hi is not None and stats.min > self.hi:
                    return  # keys ascend: nothing further can match
            table = file.read_row_group(k, columns=names)
            if "split_id" in self.names:
                table = table.append_column("split_id", pa.array([split] * len(table), pa.int64()))
            yield from table.select(self.names).to_batches()


class _PushingReader(_IndexedReader):
    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:  # noqa: N802  (Spark's name)
        for f in filters:
            if getattr(f, "attribute", None) == ("ikey",):
                if isinstance(f, (GreaterThan, GreaterThanOrEqual, EqualTo)):
                    self.lo = f.value if self.lo is None else max(self.lo, f.value)
                if isinstance(f, (LessThan, LessThanOrEqual, EqualTo)):
                    self.hi = f.value if self.hi is None else min(self.hi, f.value)
            yield f  # Spark applies them again: the residual filter
