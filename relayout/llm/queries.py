"""The registered queries of this subpackage: thin contracts over its operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from relayout import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import byte_bpe, embedding_duplicates, language_id, language_model, licenses, media, mixing, near_duplicates, token_counts, toxicity
from .common import documents

PIECE_MODEL, BYTE_RANKS = "piece_bpe_32k.model", "byte_bpe_50k.tiktoken"


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(documents(spark, sf_dir), _tokenizer_assets.path(PIECE_MODEL))


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.round_trip(documents(spark, sf_dir), _tokenizer_assets.path(BYTE_RANKS), _tokenizer_assets.PATTERN)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op4_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.media_digests(documents(spark, sf_dir))


def op5_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(documents(spark, sf_dir))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates.near_duplicates(documents(spark, sf_dir))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.language_id(documents(spark, sf_dir))


def op8_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_model.language_model_scores(documents(spark, sf_dir))


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.license_scan(documents(spark, sf_dir))


def op10_embedding_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_duplicates.embedding_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline  # it takes its stages from this subpackage

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_token_counts, op2_byte_bpe, op3_toxicity, op4_media_columns, op5_source_mixing, op6_near_duplicates, op7_language_id, op8_language_model, op9_license_scan, op10_embedding_duplicates, pipeline)}


def oracle_sql() -> dict[str, str]:
    return {"op5_source_mixing": mixing.SQL, "op6_near_duplicates": near_duplicates.SQL, "op10_embedding_duplicates": embedding_duplicates.SQL}
