"""The thin queries over the given tables, one for each operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import ann, embed_dedup, langid, mixing, ngram_join, quality, secret_scan, sp_codec, substring_dedup, token_io

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _query(sql: str | None = None) -> Callable:
    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable:
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_file(name: str) -> str:
    from splitforge import _tokenizer_assets

    return _tokenizer_assets.path(name)


@_query()
def op1_token_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_io.token_table(table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"))


@_query(mixing.ORACLE)
def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


@_query()
def op10_sentencepiece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sp_codec.round_trip_digests(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


@_query()
def op2_quality_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


@_query()
def op4_language_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


@_query(ngram_join.ORACLE)
def op6_ngram_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.components(table(spark, sf_dir, "documents"))


@_query(substring_dedup.ORACLE)
def op8_reference_parse(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring_dedup.deduplicate(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "n_removed", "kept_sha256")


@_query()
def op3_curve_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(table(spark, sf_dir, "embeddings"))


@_query(embed_dedup.ORACLE)
def op7_binary_code_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embed_dedup.link(table(spark, sf_dir, "embeddings"))


@_query()
def op9_secret_findings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.findings(table(spark, sf_dir, "documents"))
