"""A training-corpus pipeline: five stages, each written as Parquet and reread by the next.

Every stage but the last returns the columns of ``documents``; the last returns the ids
and digests of what decoding them gives back.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from splitforge.llm import langid, mixing, ngram_join, secret_scan, sp_codec
from splitforge.llm.common import materialise, scratch_scope
from splitforge.llm.queries import table, tokenizer_file


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter go, and those too far from the language predicted, if any was learned."""
    # Further columns get names that nothing else has, and their own back in the end.
    plain = docs.toDF(*[c if c in ("doc_id", "text", "lang") else f"column_{k}" for k, c in enumerate(docs.columns)])
    kept = langid.predict(plain, *langid.learn_bars(plain)).where("of_language")
    return kept.select(*plain.columns).toDF(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one of the least id stays; null ids stay."""
    groups = ngram_join.components(docs.select("doc_id", "text"))
    gone = groups.where(F.col("component_id") != F.col("doc_id")).select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced; every document stays. n_chars follows its text."""
    out = secret_scan.redact(docs)
    return out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: once for each epoch and draw; those it doesn't draw go.

    Rows of equal id, source and size are taken alike.
    """
    key = ("doc_id", "source", "size")
    taken = mixing.mix(docs.select("doc_id", "source", "text")).withColumn("times", F.col("epochs") + F.col("drawn").cast("int"))
    taken = taken.where("times > 0").groupBy(*key).agg(F.max("times").alias("times"))
    taken = taken.select(*[F.col(c).alias(f"taken_{c}") for c in key], "times")
    # The row stays whole in one column, so that no name of its own meets another.
    rows = docs.select(F.col("doc_id").alias("own_doc_id"), F.col("source").alias("own_source"), mixing.word_count(F.col("text")).alias("own_size"), F.struct("*").alias("row"))
    same = [F.col(f"own_{c}").eqNullSafe(F.col(f"taken_{c}")) for c in key]
    rows = rows.join(taken, same[0] & same[1] & same[2])
    return rows.select("row", F.explode(F.sequence(F.lit(1), F.col("times")))).select("row.*")


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, the ids and their digests, and the digest of what decoding them gives back."""
    return sp_codec.round_trip_digests(docs, tokenizer_file("piece_bpe_32k.model"), keep=("lang", "source"), with_ids=True)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", language_id),
    ("ngram_jaccard_join", near_duplicates),
    ("secret_scan", secrets),
    ("source_mix", source_mix),
    ("sentencepiece", encode),
]
#: The stages learn and join in ways SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    used: list[str] = []
    for name, stage in STAGES[:-1]:
        with scratch_scope(spark, *used) as used:  # a stage's input and its own scratch go once its output is written
            docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
