"""A batch job as a plan with ten replaceable functions.

cut_blocks -> plan_splits -> read_items -> map_item -> (pre_reduce) -> route_key -> order_key ->
group_key -> reduce_group, with spill_budget steering the model in :mod:`trace`. Only the map
function is mandatory. Routing, ordering and grouping take columns, so they stay with the
optimizer; the functions over items take Arrow batches.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .pairs import run_starts

Batches = Iterator[pa.RecordBatch]
Schema = str | T.StructType


@dataclass(frozen=True)
class JobHooks:
    """The functions of a job. ``map_item`` is columns (one row for a row), a DataFrame function
    (any number of rows, as explode gives) or a function over Arrow batches with a schema.

    ``reduce_group`` gets the rows of one key; ``reduce_runs`` may stand in for it and gets those of many
    keys at once, each whole and in order, which saves a call for each key."""

    map_item: list[Column] | Callable[[DataFrame], DataFrame] | None = None
    map_batches: Callable[[Batches], Batches] | None = None
    map_schema: Schema | None = None
    pre_reduce: Callable[[DataFrame], DataFrame] | None = None
    route_key: Callable[[int], Column] | None = None
    order_key: list[Column] = field(default_factory=list)
    group_key: list[str] = field(default_factory=list)
    reduce_group: Callable[[pa.Table], pa.Table] | None = None
    reduce_runs: Callable[[pa.Table], pa.Table] | None = None
    reduce_schema: Schema | None = None


def _map(df: DataFrame, hooks: JobHooks) -> DataFrame:
    if hooks.map_batches is not None:
        return df.mapInArrow(hooks.map_batches, hooks.map_schema)
    if callable(hooks.map_item):
        return hooks.map_item(df)
    if hooks.map_item:
        return df.select(*hooks.map_item)
    raise ValueError("a job needs a map function")


def group_runs(group_key: list[str], reduce_group: Callable[[pa.Table], pa.Table], at_once: bool = False) -> Callable[[Batches], Batches]:
    """Grouping by sorting: runs of equal keys in the incoming order, carried over batch edges.

    With ``at_once`` the function gets all runs that end within a batch, else one run at a time.
    """

    def flush(rows: pa.Table) -> Batches:
        yield from reduce_group(rows).combine_chunks().to_batches()

    def run(batches: Batches) -> Batches:
        held: list[pa.RecordBatch] = []  # the rows of the last key

        for batch in batches:
            if not len(batch):
                continue
            rows = pa.Table.from_batches([*([held[-1].slice(len(held[-1]) - 1)] if held else []), batch]).combine_chunks()
            extra = len(rows) - len(batch)
            starts = run_starts([rows.column(k).combine_chunks() if rows.column(k).num_chunks != 1 else rows.column(k).chunk(0) for k in group_key])
            starts = starts[starts >= extra] - extra if extra else starts
            if not len(starts):  # the key goes on
                held.append(batch)
                continue
            first, last = int(starts[0]), int(starts[-1])
            if first:
                held.append(batch.slice(0, first))
            done = [*held, batch.slice(first, last - first)] if at_once else held
            if sum(map(len, done)):
                yield from flush(pa.Table.from_batches(done))
            if not at_once:
                for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                    yield from flush(pa.Table.from_batches([batch.slice(a, b - a)]))
            held = [batch.slice(last)]
        if held:
            yield from flush(pa.Table.from_batches(held))

    return run


def default_route(group_key: list[str]) -> Callable[[int], Column]:
    """Reducer of a row: hash of the whole key modulo the number of reducers."""
    return lambda n: F.pmod(F.hash(*group_key), F.lit(n))


def run_job(df: DataFrame, hooks: JobHooks, n_reduce: int = 8) -> DataFrame:
    """The job's output: the union of its reducers' outputs; without a reduce function, of its maps'."""
    mapped = _map(df, hooks)
    reduce = hooks.reduce_runs or hooks.reduce_group
    if reduce is None:
        return mapped  # no shuffle, no sort
    if hooks.pre_reduce is not None:
        mapped = hooks.pre_reduce(mapped)
    route = (hooks.route_key or default_route(hooks.group_key))(n_reduce).cast("int")
    order = hooks.order_key or [F.col(k) for k in hooks.group_key]
    routed = mapped.repartitionById(n_reduce, route).sortWithinPartitions(*order)
    return routed.mapInArrow(group_runs(hooks.group_key, reduce, hooks.reduce_runs is not None), hooks.reduce_schema)


def partial_sums(keys: list[str], sums: dict[str, str]) -> Callable[[Batches], Batches]:
    """A pre-reduce over batches: one row for each key of a batch."""

    def run(batches: Batches) -> Batches:
        for batch in batches:
            table = pa.Table.from_batches([batch]).group_by(keys).aggregate([(c, "sum") for c in sums])
            yield from table.rename_columns([*keys, *sums.values()] if table.column_names[0] in keys else [*sums.values(), *keys]).select([*keys, *sums.values()]).to_batches()

    return run


def cut_blocks(df: DataFrame, block_rows: int) -> DataFrame:
    """``df`` (a file scan) with the file and ordinal of each row's block."""
    return df.select("*", F.col("_metadata.file_path").alias("block_file"), (F.col("_metadata.row_index") / block_rows).cast("long").alias("block_id"))


def plan_splits(blocks: DataFrame, blocks_per_split: int) -> DataFrame:
    """Blocks (block_id, ...) with the split that holds them: runs of ``blocks_per_split``."""
    return blocks.withColumn("split_id", (F.col("block_id") / blocks_per_split).cast("long"))


def read_items(df: DataFrame) -> DataFrame:
    """{offset, record} items of a file scan."""
    columns = list(df.columns)
    return df.select(F.col("_metadata.row_index").alias("offset"), F.struct(*columns).alias("record"))


def concat_items(left: str, right: str, left_fields: list[str], right_fields: list[str]) -> Column:
    """One record of two: all fields of both structs."""
    return F.struct(*[F.col(f"{left}.{f}").alias(f) for f in left_fields], *[F.col(f"{right}.{f}").alias(f) for f in right_fields])


def write(df: DataFrame, path: str, n_reduce: int) -> None:
    """One file for each reducer."""
    df.repartition(n_reduce).write.parquet(path)
