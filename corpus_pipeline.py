"""A corpus pipeline of five stages, from raw documents to encoded training rows.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept.
Between stages rows are written as Parquet to the shared folder and read back.

Every stage takes null ids, texts, languages and sources, repeated rows and ids, texts of
any length and further columns, whatever their names; all but the last pass every column
on.  An empty table gives no rows.  What each does with the odd cases stands at it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deferview.llm import group_join, piece_dropout, quality_em, secret_forest, source_mix
from deferview.llm.common import materialise, release, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts; null and empty texts are not, equal texts fare alike."""
    return quality_em.keep_good(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of the n-gram Jaccard join, that of the least id (rows without an id last, then the least text).

    Rows without words are in no class and all stay.
    """
    release(spark)
    return group_join.one_row_per_class(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with secrets replaced by a mark; a null text stays null."""
    release(spark)
    return secret_forest.redact(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix of sources: a document as often as the schedule takes its words, to the nearest whole.

    A null source is one of its own; a text without words is not taken.
    """
    release(spark)
    return source_mix.mixed_documents(docs)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids with merge-dropout, from which the texts can be decoded; a null or empty text has none."""
    release(spark)
    return piece_dropout.encode(docs).withColumn("lossless", F.coalesce("lossless", F.lit(False)))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("secret scans", secrets),
    ("mixing sources to target weights", mix),
    ("SentencePiece encoding and decoding", encoding),
]

#: SQL can neither train the classifier and the forest nor encode pieces.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialise(docs, f"stage-{k}")
    return docs
