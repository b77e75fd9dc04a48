"""Layouts of the given tables, made once for each session and folder of tables."""

from __future__ import annotations

from collections.abc import Callable
from typing import TypeVar

from pyspark.sql import Column, SparkSession

from ..catalog import table
from ..layout import IndexedLayout, LayoutSpec
from ..operators import colocate, index
from ..operators.colocate import CoLayout

X = TypeVar("X")
_MADE: dict[tuple, object] = {}


def once(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], X]) -> X:
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _MADE:
        _MADE[key] = make()
    return _MADE[key]


def indexed(spark: SparkSession, sf_dir: str, name: str, key: str, split_ids: Column | None = None, label: str = "", **spec: object) -> IndexedLayout:
    what = f"index {name} {key} {label} {sorted(spec.items())}"
    return once(spark, sf_dir, what, lambda: index.build(table(spark, sf_dir, name), key, LayoutSpec(**spec), split_ids=split_ids))


def by_order(spark: SparkSession, sf_dir: str) -> IndexedLayout:
    """``orders`` in splits of 2,000 order keys, each sorted by price: splits that SQL can name."""
    from pyspark.sql import functions as F

    return indexed(spark, sf_dir, "orders", "o_totalprice", F.floor(F.col("o_orderkey") / 2000), "by order")


def visits_and_pages(spark: SparkSession, sf_dir: str, n_splits: int = 8) -> CoLayout:
    """``lineitem`` clustered by ship date inside its splits, and ``orders``, on the order key."""
    both = lambda: {"lineitem": (table(spark, sf_dir, "lineitem"), "l_orderkey"), "orders": (table(spark, sf_dir, "orders"), "o_orderkey")}
    return once(spark, sf_dir, f"co indexed {n_splits}", lambda: colocate.build(both(), n_splits, {"lineitem": "l_shipdate"}))


def plain_pair(spark: SparkSession, sf_dir: str) -> CoLayout:
    """The two tables and a per-order count of lines, side by side on the order key."""
    from pyspark.sql import functions as F

    def make() -> CoLayout:
        lines = table(spark, sf_dir, "lineitem")
        counts = lines.groupBy(F.col("l_orderkey").alias("c_orderkey")).agg(F.count("*").alias("n_lines"))
        return colocate.build({"lineitem": (lines, "l_orderkey"), "orders": (table(spark, sf_dir, "orders"), "o_orderkey"), "counts": (counts, "c_orderkey")})

    return once(spark, sf_dir, "co plain", make)


def interleaved_pair(spark: SparkSession, sf_dir: str) -> CoLayout:
    tables = lambda: {"orders": (table(spark, sf_dir, "orders"), "o_orderkey"), "lineitem": (table(spark, sf_dir, "lineitem"), "l_orderkey")}
    return once(spark, sf_dir, "co interleaved", lambda: colocate.build_interleaved(tables()))


