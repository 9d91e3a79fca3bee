"""One query per operator over its whole table, and DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from deferview.llm import adaptive_rules, audio_tensors, group_join, length_histogram, piece_dropout, quality_em, secret_forest, source_mix, tag_paths, toxicity_crf
from deferview.llm.common import table
from deferview.llm.sql import ORACLES


def op1_quality_em(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_em.classify(table(spark, sf_dir, "documents"))


def op2_toxicity_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_crf.detect(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return audio_tensors.digests(table(spark, sf_dir, "documents"))


def op4_piece_dropout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_dropout.encode(table(spark, sf_dir, "documents"))


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class and number of links of every document."""
    return group_join.jaccard_links(table(spark, sf_dir, "documents"))


def op6_length_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return length_histogram.length_histogram(table(spark, sf_dir, "documents"))


def op7_tag_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tag_paths.extract(table(spark, sf_dir, "pages"))


def op8_secret_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_forest.findings(table(spark, sf_dir, "documents"))


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.taken_words(table(spark, sf_dir, "documents"))


def op10_adaptive_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive_rules.adaptive_filter(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
