"""Usable vectors of a table, as bytes."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def usable_vectors(rows: DataFrame) -> DataFrame:
    """(vec_id, dims, vec binary of float64): the vectors that take part.

    Left out are null, empty and zero ones, those with null or non-finite components, and those of
    null id. Vectors of different lengths (dims) are never compared.
    """
    rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    sound = ~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == math.inf)) & F.exists("v", lambda x: x != 0)
    rows = rows.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0)).where(sound)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(2)
            flat, size = np.asarray(column.flatten(), np.float64), np.asarray(batch.column(1), np.int64)
            ends = np.cumsum(size) * 8
            raw = flat.tobytes()
            out = [raw[e - 8 * n : e] for e, n in zip(ends.tolist(), size.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(out, pa.binary())], names=["vec_id", "dims", "vec"])

    found = rows.select("vec_id", F.size("v").alias("dims"), "v").mapInArrow(run, "vec_id long, dims int, vec binary")
    return materialise(found, "vectors")


def matrix(column: pa.ChunkedArray | pa.Array, length: int) -> np.ndarray:
    """The vectors of one length as rows."""
    values = column.to_pylist()
    return np.frombuffer(b"".join(values), np.float64).reshape(len(values), length)
