"""Registered queries of this package: each applies an operator to its whole table."""

from __future__ import annotations

from conceptframe import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conceptframe.llm import byte_bpe, chat_format, html_extraction, jaccard_join, language_id, packing, pii, quality_classifier, quality_rules, topk_search
from conceptframe.llm.common import table
from conceptframe.llm.oracles import ORACLES

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(table(spark, sf_dir, "documents"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), RANKS, _tokenizer_assets.PATTERN, keep_ids=False).drop("ids")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.verdicts(table(spark, sf_dir, "documents")).drop("n_lines")


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.components(table(spark, sf_dir, "documents"), width=3, percent=90).drop("class_id")


def op6_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_format.digest(chat_format.with_showcase(table(spark, sf_dir, "conversations")))


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extraction.main_text(table(spark, sf_dir, "pages"))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.digest(table(spark, sf_dir, "documents"), RANKS, _tokenizer_assets.PATTERN)


def op10_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk_search.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, k=5)


def queries() -> dict:
    from corpus_pipeline import ORACLE_SQL, run  # noqa: F401

    own = [op1_pii, op2_packing, op3_quality_rules, op4_language_id, op5_jaccard_join, op6_chat_format, op7_quality_classifier, op8_html_extraction, op9_byte_bpe, op10_topk_search]
    return {f.__name__: f for f in own} | {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
