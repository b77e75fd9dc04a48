"""Two designs the co-located join is set against: an extra merge phase, and a multiway join in one round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def merge_phase(left: DataFrame, right: DataFrame, on: str) -> DataFrame:
    """Merge two reduced, sorted inputs in a phase of their own after the reduce phases."""
    return left.hint("merge").join(right, on)


def one_round_multiway(r: DataFrame, s: DataFrame, t: DataFrame, rs: tuple[str, str], st: tuple[str, str], shares: tuple[int, int] = (4, 4)) -> DataFrame:
    """R join S join T in one shuffle round over a grid of reducers.

    S meets its cell by both keys; R is copied along the second axis and T along the
    first. Each result row appears in one cell only.
    """
    x, y = shares
    a = r.withColumn("__x", F.pmod(F.hash(F.col(rs[0]).cast("long")), F.lit(x))).withColumn("__y", F.explode(F.sequence(F.lit(0), F.lit(y - 1))))
    b = s.withColumn("__x", F.pmod(F.hash(F.col(rs[1]).cast("long")), F.lit(x))).withColumn("__y", F.pmod(F.hash(F.col(st[0]).cast("long")), F.lit(y)))
    c = t.withColumn("__y", F.pmod(F.hash(F.col(st[1]).cast("long")), F.lit(y))).withColumn("__x", F.explode(F.sequence(F.lit(0), F.lit(x - 1))))
    cells = ["__x", "__y"]
    a, b, c = (df.repartition(x * y, *cells) for df in (a, b, c))
    first = a.hint("shuffle_hash").join(b, [*(a[k] == b[k] for k in cells), F.col(rs[0]) == F.col(rs[1])]).drop(b["__x"]).drop(b["__y"])
    return first.join(c.withColumnsRenamed({"__x": "__x2", "__y": "__y2"}).hint("shuffle_hash"), (F.col("__x") == F.col("__x2")) & (F.col("__y") == F.col("__y2")) & (F.col(st[0]) == F.col(st[1]))).drop("__x", "__y", "__x2", "__y2")
