"""Connected components of a distributed edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for each node of ``edges`` (a, b); component is its smallest node.

    Alternates two star steps: each node hangs its smaller neighbours on its
    smallest neighbour, then its larger ones. Only edges move, each to one edge; a hub's minimum is
    pre-aggregated and its join is an ordinary one that adaptive execution may
    split. Each round is written to the shared folder. Nulls and self edges are ignored.
    """
    now = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a > b"), "edges")
    mark = None
    for _ in range(max_rounds):
        low = now.groupBy("a").agg(F.min("b").alias("m"))
        # A node's other smaller neighbours hang on the smallest one, and so does the node.
        moved = F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b"))
        small = now.join(low, "a").select(moved.alias("a"), F.col("m").alias("b"))
        both = small.union(small.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        # Its larger neighbours hang on the smallest node around it.
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = materialise(large, "edges")
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(seen) == mark:
            break
        mark = tuple(seen)
    else:
        raise RuntimeError(f"components not settled after {max_rounds} rounds")
    pairs = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return pairs.union(now.select(F.col("b").alias("node"), F.col("b").alias("component"))).distinct()
