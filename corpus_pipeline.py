"""The corpus pipeline: language, toxicity, near duplicates, source mixing, encoding; every stage takes all that the one before kept.

Every stage takes nulls in any column, empty and very long texts, repeated rows, empty tables and further columns; what it does with them is
said at the stage. All but the last give the columns of ``documents``, in their order, whatever their names.
"""

from __future__ import annotations

from relayout import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from relayout.llm import byte_bpe, language_id, mixing, near_duplicates, toxicity
from relayout.llm.common import stored
from relayout.llm.queries import BYTE_RANKS


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is found; the labels of the input's own rows are learned from.

    Null texts and texts without a letter go, as does all if no row has a language. Rows are judged one by one, so repeated rows share their fate.
    """
    return language_id.keep_identified(docs, language_id.fit(docs))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under 0.7.

    Null and empty texts have no match and stay; so does all if the labels show only one class. Labels of null ids or null marks do not count.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return toxicity.keep_clean(docs, toxicity.fit(docs, labels, modulus=None))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: that of the smallest id, null last, then of the least text digest.

    Null and empty texts are no one's duplicates; of rows equal in id and text one stays.
    """
    return near_duplicates.keep_one_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated to their sources' targets; a null source is a source of its own.

    Null and empty texts have no words: they are written as often as their source's whole repetitions. Rows that agree in id, source and size
    are treated alike.
    """
    return mixing.mix(docs)


def encode_bytes(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each document, repeats included; null and empty texts have no ids."""
    return byte_bpe.round_trip(docs, _tokenizer_assets.path(BYTE_RANKS), _tokenizer_assets.PATTERN)


STAGES = [
    ("language", identify_language),
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("mixing", mix_sources),
    ("encoding", encode_bytes),
]

#: The learned stages have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; each result but the last is written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name=name)
    return STAGES[-1][1](spark, docs, sf_dir)
