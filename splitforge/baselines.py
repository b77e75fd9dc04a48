"""What the stored layouts are measured against: the stock engine, and a database on each node."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.keys import order_key
from .functions.ranges import KeyRange
from .operators import colocate
from .session import force_plan, new_path, planned_with


def scan_select(df: DataFrame, predicate: Column, *columns: str) -> DataFrame:
    """Full scan and filter: nothing is pushed into the files."""
    with planned_with(df.sparkSession, spark__sql__parquet__filterPushdown="false"):
        return force_plan(df.where(predicate).select(*(columns or df.columns)))


def repartition_join(left: DataFrame, right: DataFrame, on: tuple[str, str], how: str = "inner") -> DataFrame:
    """Both sides are shuffled by the join key and merged, for every query again."""
    return left.hint("merge").join(right, left[on[0]] == right[on[1]], how)


def plain_load(df: DataFrame, path: str | None = None) -> DataFrame:
    """A copy, and nothing more."""
    path = path or new_path(df.sparkSession, "copy")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@dataclass(frozen=True)
class NodeDatabases:
    """Rows placed on nodes by hash, in chunks, each chunk sorted by the column its local index is on."""

    spark: SparkSession
    path: str
    columns: list[str]
    nodes: int
    chunks: int

    def select(self, r: KeyRange, *columns: str) -> DataFrame:
        """The same query on every node, and the union of the answers."""
        rows = self.spark.read.parquet(self.path)
        return rows.where(r.on(F.col("ikey"))).select(*(columns or self.columns))


def build_node_databases(df: DataFrame, part_key: str, index_key: str, nodes: int = 4, chunks: int = 1) -> NodeDatabases:
    """Emulates placement and access pattern only: hash placement, local index, optional chunks."""
    path = new_path(df.sparkSession, "nodes")
    ikey = order_key(F.col(index_key), df.schema[index_key].dataType)
    node = F.pmod(F.hash(F.col(part_key).cast("long")), F.lit(nodes))
    placed = df.withColumns({"ikey": ikey, "node": node, "chunk": F.pmod(F.xxhash64(*df.columns), F.lit(chunks))})
    placed = placed.repartition(nodes * chunks, "node", "chunk").sortWithinPartitions("node", "chunk", "ikey")
    placed.write.partitionBy("node", "chunk").options(**colocate.SMALL_PAGES).parquet(path)
    return NodeDatabases(df.sparkSession, path, list(df.columns), nodes, chunks)


def node_join(tables: dict[str, tuple[DataFrame, str]], nodes: int = 4) -> DataFrame:
    """Both tables placed alike: each node joins its own parts."""
    left, right = tables
    return colocate.join(colocate.build(tables, nodes), left, right, strategy="merge")


