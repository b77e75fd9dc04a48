"""Jobs that know nothing of layouts, and their rewriting onto layouts.

A :class:`JobSpec` says what is wanted over plain tables. :func:`optimize` looks for a layout
that serves it: co-located tables for the join, an index for a range predicate; predicates
move onto index keys, with the original kept as a residual. Without a layout the plain
tables answer.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.keys import compare
from ..functions.ranges import KeyRange, union
from ..layout import IndexedLayout
from ..operators import colocate, index
from ..operators.colocate import CoLayout

#: Share of rows beyond which a scan is cheaper than the index.
SCAN_SHARE = 0.2
#: Costs in rows: opening a split, fetching one row by position.
OPEN_COST, POSITION_COST = 200, 64


@dataclass(frozen=True)
class Predicate:
    """``column op value``: =, <, <=, >, >=, between (pair), in (list), prefix, or any other as SQL text."""

    column: str
    op: str
    value: object = None

    def sql(self, kind: T.DataType | None = None) -> Column:
        """The condition on a column of type ``kind``."""
        c = F.col(self.column)
        match self.op:
            case "=" | "<" | "<=" | ">" | ">=":
                return compare(c, self.op, self.value, kind)
            case "between":
                return compare(c, ">=", self.value[0], kind) & compare(c, "<=", self.value[1], kind)
            case "in":
                return reduce(lambda a, b: a | b, [compare(c, "=", v, kind) for v in self.value], F.lit(False))
            case "prefix":
                return c.startswith(self.value)
            case "is null":
                return c.isNull()
            case "sql":
                return F.expr(self.value)
        raise ValueError(self.op)

    def ranges(self, kind: T.DataType) -> list[KeyRange] | None:
        """Key ranges of the same rows, or None if no index can serve it.

        Values between two keys are rounded so that no row is lost; null holds for no row.
        """
        v = self.value
        match self.op:
            case "=":
                bounds = [(v, v, True, True)]
            case "<":
                bounds = [(None, v, True, False)]
            case "<=":
                bounds = [(None, v, True, True)]
            case ">":
                bounds = [(v, None, False, False)]
            case ">=":
                bounds = [(v, None, True, False)]
            case "between":
                bounds = [(*v, True, True)]
            case "in" if len(v) <= 64:
                bounds = [(x, x, True, True) for x in v if x is not None]
            case "prefix":
                return [KeyRange.prefix(v)] if isinstance(kind, T.StringType) else None
            case _:
                return None
        if v is None or (self.op == "between" and None in v):
            return []
        if any(isinstance(x, float) and x != x for b in bounds for x in b[:2]):
            return None
        found = [KeyRange.between(*b, kind) for b in bounds]
        return None if None in found else union(found)


@dataclass(frozen=True)
class JobSpec:
    table: str
    filters: tuple[Predicate, ...] = ()
    join: tuple[str, str, str] | None = None  # other table, own key, its key
    columns: tuple[str, ...] = ()
    group: tuple[str, ...] = ()
    aggregates: tuple[Column, ...] = ()
    order: tuple[Column, ...] = ()
    limit: int | None = None


@dataclass(frozen=True)
class Catalog:
    """What is stored: plain tables, and layouts over them."""

    spark: SparkSession
    tables: dict[str, DataFrame]
    indexes: dict[str, list[IndexedLayout]] = field(default_factory=dict)
    secondary: dict[str, list[tuple[IndexedLayout, str]]] = field(default_factory=dict)
    colocated: tuple[CoLayout, ...] = ()


@dataclass(frozen=True)
class AccessPath:
    kind: str  # scan, index, secondary
    est_rows: int
    est_cost: float
    reason: str
    layout: IndexedLayout | None = None
    key: str | None = None
    ranges: tuple[KeyRange, ...] = ()
    predicate: Predicate | None = None


def _intersect(a: Sequence[KeyRange], b: Sequence[KeyRange]) -> list[KeyRange]:
    out = []
    for x in a:
        for y in b:
            lo, lo_closed = x.lo, x.lo_closed
            if y.lo is not None and (lo is None or y.lo > lo or (y.lo == lo and not y.lo_closed)):
                lo, lo_closed = y.lo, y.lo_closed
            hi, hi_closed = x.hi, x.hi_closed
            if y.hi is not None and (hi is None or y.hi < hi or (y.hi == hi and not y.hi_closed)):
                hi, hi_closed = y.hi, y.hi_closed
            if not (r := KeyRange(lo, hi, lo_closed, hi_closed)).empty:
                out.append(r)
    return out


def choose(catalog: Catalog, table: str, filters: Sequence[Predicate]) -> AccessPath:
    """The cheapest way to the rows: cost is rows read plus a charge for each split opened."""
    paths = []
    for layout in catalog.indexes.get(table, []):
        found: list[KeyRange] | None = None
        used = None
        for p in filters:
            if p.column == layout.key and (r := p.ranges(layout.kind)) is not None:
                found, used = r if found is None else _intersect(found, r), p
        if found is None or not layout.has_manifests:
            continue
        rows, splits, total = index.estimate_rows(layout, found)
        reason = f"{rows} of {total} rows in {splits} splits by {layout.key}"
        if rows <= SCAN_SHARE * max(total, 1) or not found:
            paths.append(AccessPath("index", rows, rows + splits * OPEN_COST, reason, layout, layout.key, tuple(found), used))
    for layout, key in catalog.secondary.get(table, []):
        for p in filters:
            if p.column != key or (r := p.ranges(layout.schema[key].dataType)) is None or len(r) != 1:
                continue
            entries = catalog.spark.read.parquet(f"{layout.path}/_secondary-{key}")
            most = layout.total_rows // POSITION_COST  # beyond that many positions a scan is cheaper
            rows = entries.where(r[0].on(F.col("ikey"))).limit(most + 1).count()
            if rows > most:
                continue
            paths.append(AccessPath("secondary", rows, rows * POSITION_COST, f"{rows} positions by {key}", layout, key, tuple(r), p))
    total = _table_rows(catalog, table)
    paths.append(AccessPath("scan", total, float(total), "full scan"))
    return min(paths, key=lambda p: p.est_cost)


def _table_rows(catalog: Catalog, table: str) -> int:
    """Rows of a table: by the headers of a layout, or from the planner's size of it. No data are read."""
    if catalog.indexes.get(table):
        return catalog.indexes[table][0].total_rows
    stats = catalog.tables[table]._jdf.queryExecution().optimizedPlan().stats()
    return int(str(stats.sizeInBytes())) // max(1, 8 * len(catalog.tables[table].columns))


def _rows(catalog: Catalog, path: AccessPath, table: str) -> DataFrame:
    if path.kind == "index":
        return index.read(path.layout, list(path.ranges))
    if path.kind == "secondary":
        return index.read_secondary(path.layout, path.key, path.ranges[0])
    return catalog.tables[table]


def _finish(df: DataFrame, job: JobSpec) -> DataFrame:
    if job.group or job.aggregates:
        df = df.groupBy(*job.group).agg(*job.aggregates)
    elif job.columns:
        df = df.select(*job.columns)
    if job.order:
        df = df.orderBy(*job.order)
    return df.limit(job.limit) if job.limit is not None else df


def _colocated(catalog: Catalog, job: JobSpec) -> CoLayout | None:
    other, own_key, other_key = job.join
    for layout in catalog.colocated:
        if layout.keys.get(job.table) == own_key and layout.keys.get(other) == other_key:
            return layout
    return None


def optimize(job: JobSpec, catalog: Catalog) -> DataFrame:
    """The job's rows by the best stored layouts."""
    residual = lambda df: df.where(_all(job.filters, df.schema)) if job.filters else df
    if job.join is None:
        return _finish(residual(_rows(catalog, choose(catalog, job.table, job.filters), job.table)), job)
    other, own_key, other_key = job.join
    layout = _colocated(catalog, job)
    if layout is None:
        left = residual(_rows(catalog, choose(catalog, job.table, job.filters), job.table))
        right = catalog.tables[other]
        return _finish(left.join(right, left[own_key] == right[other_key]), job)
    by = layout.clustered.get(job.table)
    ranges: list[KeyRange] | None = None
    for p in job.filters:
        if p.column == by and (r := p.ranges(layout.schemas[job.table][by].dataType)) is not None:
            ranges = r if ranges is None else _intersect(ranges, r)
    if ranges is None:
        return _finish(colocate.join(layout, job.table, other, where=residual), job)
    return _finish(colocate.join_indexed(layout, job.table, other, ranges, where=residual), job)


def _all(filters: Sequence[Predicate], schema: T.StructType) -> Column:
    return reduce(lambda a, b: a & b, [p.sql(schema[p.column].dataType if p.column in schema.names else None) for p in filters])


def plain(job: JobSpec, catalog: Catalog) -> DataFrame:
    """The job as submitted, over plain tables."""
    return optimize(job, replace(catalog, indexes={}, secondary={}, colocated=()))


def explain(job: JobSpec, catalog: Catalog) -> DataFrame:
    """(table, choice, est_rows, est_cost, reason) of what :func:`optimize` does."""
    rows = []
    if job.join is not None and (layout := _colocated(catalog, job)) is not None:
        by = layout.clustered.get(job.table)
        used = [p for p in job.filters if p.column == by]
        rows.append((job.table, "co-located indexed join" if used else "co-located join", 0, 0.0, f"{layout.n_splits} splits on {job.join[1]}"))
    else:
        path = choose(catalog, job.table, job.filters)
        rows.append((job.table, path.kind, path.est_rows, float(path.est_cost), path.reason))
    return catalog.spark.createDataFrame(rows, "table string, choice string, est_rows long, est_cost double, reason string")
