"""Text to binary conversion, and other sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def to_binary(spark: SparkSession, path: str, schema: str, out: str, kind: str = "csv", **options: str) -> DataFrame:
    """Read text files with a declared schema and store them as Parquet."""
    reader = spark.read.schema(schema).options(**options)
    rows = {"csv": reader.csv, "json": reader.json}[kind](path)
    rows.write.parquet(out)
    return spark.read.schema(schema).parquet(out)


def to_orc(df: DataFrame, path: str) -> DataFrame:
    df.write.orc(path)
    return df.sparkSession.read.schema(df.schema).orc(path)


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """One row a line of text."""
    return spark.read.text(path)
