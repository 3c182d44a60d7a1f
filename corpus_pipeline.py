"""The corpus pipeline: documents in a language, once each, without near duplicates, mixed to target
weights, encoded. Each stage reads all that its predecessor kept; run() cuts the lineage between stages."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from trisift.llm import exact_dedup, language, merge_dropout, mixing, near_join
from trisift.llm.common import written


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text is in a language: those without a letter, and those less likely under their own
    mixture of languages than under a background, go."""
    return language.in_a_language(docs)


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the document of the largest id."""
    return exact_dedup.deduplicated(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates."""
    return near_join.one_of_each(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix of sources: documents as often as it takes them."""
    return mixing.mixed(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of each document: doc_id, n_tokens, ids, lossless."""
    return merge_dropout.encode_documents(docs)


STAGES = [("language_id", language_id), ("exact_dedup", exact_copies), ("ngram_join", near_copies), ("mixing", mix), ("sentencepiece", encode)]

#: SQL can express neither the language model nor the join by MinHash nor the encoding.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """STAGES one after another on the documents of sf_dir."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{name}")
    return docs
