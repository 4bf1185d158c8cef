"""A corpus pipeline: quality rules, language ID, near copies, personal data, packing."""

from __future__ import annotations

from conceptframe import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from conceptframe.functions.runtime import materialize
from conceptframe.llm import jaccard_join, language_id, packing, pii, quality_rules


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the adaptive quality rules reject."""
    return quality_rules.keep(docs)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents whose language isn't recognised."""
    return language_id.keep(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies, of at least five-word shingles and 0.8."""
    return jaccard_join.keep(docs, width=5, percent=80)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data in the texts by its kind."""
    return pii.mask(docs)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs the documents into sequences of token ids."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [("quality rules", quality), ("language ID", language), ("near copies", near_copies), ("personal data", personal_data), ("packing", sequences)]
#: No SQL can express naive Bayes, discovered patterns or tokenizing; the tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
