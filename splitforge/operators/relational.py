"""Relational algebra on the ten-hook job plan."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .pairs import fields, matches, run_starts
from .pipeline import JobHooks, run_job


def select(df: DataFrame, predicate: Column, n_reduce: int = 8) -> DataFrame:
    return run_job(df, JobHooks(map_item=lambda rows: rows.where(predicate)), n_reduce)


def project(df: DataFrame, *columns: str) -> DataFrame:
    return run_job(df, JobHooks(map_item=[F.col(c) for c in columns]))


def group(df: DataFrame, keys: list[str], value: str, n_reduce: int = 8) -> DataFrame:
    """keys, n, total: count and sum of whole numbers ``value``."""
    schema = ", ".join(f"{k} {df.schema[k].dataType.simpleString()}" for k in keys)

    def reduce_runs(rows: pa.Table) -> pa.Table:
        return rows.group_by(keys, use_threads=False).aggregate([([], "count_all"), (value, "sum")]).select([*keys, "count_all", f"{value}_sum"]).rename_columns([*keys, "n", "total"])

    hooks = JobHooks(map_item=[*map(F.col, keys), F.col(value).cast("long").alias(value)], group_key=keys, reduce_runs=reduce_runs, reduce_schema=f"{schema}, n long, total long")
    return run_job(df, hooks, n_reduce)


def join(left: DataFrame, right: DataFrame, on: tuple[str, str], n_reduce: int = 8) -> DataFrame:
    """Re-partition join in reduce: rows carry their side, a group gives the product of its two sides."""
    a, b = on
    kind = left.schema[a].dataType
    tagged = left.select(F.col(a).cast(kind).alias("__k"), F.lit(0).alias("__rel"), F.struct("*").alias("__l"))
    tagged = tagged.unionByName(right.select(F.col(b).cast(kind).alias("__k"), F.lit(1).alias("__rel"), F.struct("*").alias("__r")), allowMissingColumns=True)
    names = [*left.columns, *right.columns]
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in [*left.schema.fields, *right.schema.fields])

    def reduce_runs(rows: pa.Table) -> pa.Table:
        """The products of all keys in the rows, made of index arrays."""
        rows = rows.filter(pc.is_valid(rows.column("__k"))).combine_chunks()
        key, rel, one, two = (rows.column(c).combine_chunks() if rows.column(c).num_chunks != 1 else rows.column(c).chunk(0) for c in ("__k", "__rel", "__l", "__r"))
        found = [(i, j) for i, j in matches(run_starts([key]), np.asarray(rel) == 1)] if len(rows) else []
        i, j = (pa.array(np.concatenate(x)) for x in zip(*found, strict=True)) if found else (pa.array([], pa.int64()),) * 2
        return pa.table([*[c.take(i) for c in fields(one)], *[c.take(j) for c in fields(two)]], names=names)

    hooks = JobHooks(map_item=lambda rows: rows, group_key=["__k"], order_key=[F.col("__k"), F.col("__rel")], reduce_runs=reduce_runs, reduce_schema=schema)
    return run_job(tagged, hooks, n_reduce)


def union(left: DataFrame, right: DataFrame) -> DataFrame:
    return run_job(left.unionByName(right), JobHooks(map_item=lambda rows: rows))


def distinct(df: DataFrame, keys: list[str], n_reduce: int = 8) -> DataFrame:
    schema = ", ".join(f"{k} {df.schema[k].dataType.simpleString()}" for k in keys)
    hooks = JobHooks(map_item=[F.col(k) for k in keys], pre_reduce=lambda rows: rows.dropDuplicates(), group_key=keys, reduce_runs=lambda rows: rows.select(keys).group_by(keys, use_threads=False).aggregate([]), reduce_schema=schema)
    return run_job(df, hooks, n_reduce)


def sort(df: DataFrame, key: str, n_reduce: int = 8) -> DataFrame:
    """Total order: rows are routed by ranges of the key and sorted in the reducer; adds ``place``, its rank."""
    cuts = df.agg(F.percentile_approx(F.col(key).cast("double"), [k / n_reduce for k in range(1, n_reduce)], 10_000)).first()[0] or []
    borders = F.array(*[F.lit(c) for c in cuts])
    value = F.col(key).cast("double")
    part = F.size(F.filter(borders, lambda b: b < value)) if cuts else F.lit(0)
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields) + ", part int, row int"
    rows = df.withColumn("part", part.cast("int"))

    def reduce_group(table: pa.Table) -> pa.Table:
        return table.append_column("row", pa.array(range(1, len(table) + 1), pa.int32()))

    hooks = JobHooks(map_item=lambda r: r, route_key=lambda n: F.pmod("part", F.lit(n)), order_key=[F.col("part"), F.col(key)], group_key=["part"], reduce_group=reduce_group, reduce_schema=schema)
    placed = run_job(rows, hooks, n_reduce)
    sizes = rows.groupBy("part").agg(F.count("*").alias("rows"))
    before = sizes.alias("a").join(sizes.alias("b"), F.col("b.part") < F.col("a.part"), "left").groupBy(F.col("a.part").alias("part")).agg(F.coalesce(F.sum("b.rows"), F.lit(0)).alias("before"))
    return placed.join(F.broadcast(before), "part").withColumn("place", F.col("before") + F.col("row")).drop("part", "row", "before")  # a row for each reducer
