from __future__ import annotations

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, node long, kept string, score double, x string"


@pytest.fixture(scope="session")
def odd(spark):
    """Rows that operators must not trip over: nulls, empty and long texts, ties, repeats, clashing columns."""
    long = "one two three four five six seven eight nine ten. " * 6000
    prose = "The quick brown fox jumps over the lazy dog, and then it sleeps. It wakes at noon and eats."
    texts = [None, "", " \t\n ", "word", "a b c d", "a b c d", prose, prose, prose + " Once more.", long, "ein zwei\ndrei\n\nvier Ünïcödé ▁ \0 end", 'token = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"']
    rows = [(i, t, None if i % 4 == 0 else "en", [None, "b", "a", "b"][i % 4], i, 5, 7, "?", 0.5, "x") for i, t in enumerate(texts)]
    rows += [rows[6], rows[9], (None, "no id here, but some text is", "en", "a", 1, 1, 1, "?", 0.1, "x")]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")
