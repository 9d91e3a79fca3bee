"""Quality rules with thresholds that follow each language and source.

``measure`` reads every whole text once and returns exact counts.  ``sketch``
turns three of them into mergeable quantile sketches: counts per value bucket,
kept per (lang, source), added up to (lang) and to the whole corpus.  Adding two
sketches adds their counts, so the result depends neither on partitions nor on
order.  ``thresholds`` reads an upper fence from each sketch, and ``judge`` joins
the fences to the measures.  No fence has a fixed part: where a group's values spread,
it follows the quartiles, where most of them are equal (repeated lines), the sketch's
far tail.

Null or empty text: all counts 0, fails the base rule.  Null lang or source: a
group of its own.  Columns other than doc_id, text, lang, source are ignored.
Repeated rows are measured and judged one by one.  A value equal to its fence is kept.
Long texts are read whole.  An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deferview.llm import textkit as tk
from deferview.llm.common import discard, lean, materialise

SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True
WINDOW = 5
#: ASCII punctuation.
MARKS = np.zeros(256, bool)
MARKS[[*range(0x21, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x7F)]] = True
MEASURES = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_marks long"
#: Values of the rules, whole numbers, larger is worse.
RULES = {
    "mark_pm": "CASE WHEN word_chars > 0 THEN (1000 * n_marks) DIV word_chars ELSE 0 END",
    "dup_line_pm": "CASE WHEN n_lines > 0 THEN (1000 * n_dup_lines) DIV n_lines ELSE 0 END",
    "word_len_pc": "CASE WHEN n_words > 0 THEN (100 * word_chars) DIV n_words ELSE 0 END",
}
#: Buckets of a sketch for each doubling, as a power of two.
FINE = 6


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n, cols = batch.num_rows, [[] for _ in range(7)]
        for b in tk.blocks(batch.column("text")):
            rows = len(b.offs) - 1
            inside = ~tk.SPACE[b.data]
            s, e, row = tk.spans(b.data, b.offs, inside)
            words = np.bincount(row, minlength=rows)
            win = tk.chain(tk.span_hash(b.data, s, e), WINDOW)
            at = np.flatnonzero(row[: len(win)] == row[WINDOW - 1 :]) if len(win) else np.zeros(0, np.int64)
            many, _ = tk.first_seen(row[at], win[at], rows)
            hit, step = at[many > 1], np.zeros(len(s) + 1, np.int64)
            np.add.at(step, hit, 1)
            np.add.at(step, hit + WINDOW, -1)
            covered = np.cumsum(step[:-1]) > 0
            ls, le, lrow = tk.spans(b.data, b.offs, b.data != 10)
            has_word = np.searchsorted(s, le, "left") > np.searchsorted(s, ls, "left")
            ls, le, lrow = ls[has_word], le[has_word], lrow[has_word]
            _, first = tk.first_seen(lrow, tk.span_hash(b.data, ls, le), rows)
            found = (
                words,
                tk.counts(inside & ((b.data & 0xC0) != 0x80), b.offs),
                tk.counts(SYMBOLS[b.data], b.offs),
                np.bincount(lrow[~first], minlength=rows),
                np.bincount(row[covered], minlength=rows),
                np.bincount(lrow, minlength=rows),
                tk.counts(MARKS[b.data], b.offs),
            )
            for c, x in zip(cols, found, strict=True):
                c.append(x)
        keep = [batch.column(i) for i, f in enumerate(batch.schema) if f.name != "text"]
        names = [f.name for f in batch.schema if f.name != "text"]
        new = [pa.array(np.concatenate(c) if c else np.zeros(n, np.int64), pa.int64()) for c in cols]
        yield pa.RecordBatch.from_arrays(keep + new, names=names + [x.split()[0] for x in MEASURES.split(", ")])


def measure(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source and the exact counts of every row's whole text."""
    kept = docs.select("doc_id", "lang", "source", "text")
    types = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in kept.schema if f.name != "text")
    return kept.mapInArrow(lean(_measure), f"{types}, {MEASURES}")


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def with_rules(m: DataFrame) -> DataFrame:
    """The rules' values: marks and repeated lines per mille, word length in hundredths."""
    return m.withColumns({r: F.expr(x) for r, x in RULES.items()})


def bucket(value: str) -> Column:
    """Values under 2**(FINE + 1) keep their own bucket; above, 2**FINE buckets for each doubling."""
    shift = f"(length(bin({value})) - {FINE + 1})"
    return F.expr(f"CASE WHEN {value} < {2 << FINE} THEN {value} ELSE shiftleft(shiftright({value}, {shift}), {shift}) END")


def sketch(m: DataFrame) -> DataFrame:
    """(lang, source, level, rule, bucket, n): level 0 per lang and source, 1 per lang, 2 for all."""
    long = m.where(~base_failed()).select("lang", "source", F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), bucket(r).alias("bucket")) for r in RULES])).alias("x"))
    fine = long.groupBy("lang", "source", "x.rule", "x.bucket").agg(F.count(F.lit(1)).alias("n"))
    level = F.explode(F.array(*map(F.lit, (0, 1, 2)))).alias("level")
    up = fine.select("*", level).withColumns({"lang": F.when(F.col("level") < 2, F.col("lang")), "source": F.when(F.col("level") < 1, F.col("source"))})
    return up.groupBy("level", "lang", "source", "rule", "bucket").agg(F.sum("n").alias("n"))


def thresholds(sk: DataFrame, spread: int = 4, tail_pm: int = 995, min_docs: int = 30) -> DataFrame:
    """lang, source and the fence of each rule: the third quartile plus ``spread`` quartile
    ranges; where both quartiles fall into one bucket, the ``tail_pm``-th thousandth.

    Quantile q of a sketch: the least bucket whose running count reaches q of all.
    A group with fewer than ``min_docs`` sketched texts uses its language's fences,
    a language with fewer those of the whole corpus.
    """
    keys = "level, lang, source, rule"
    at = lambda q: f"min(CASE WHEN 1000 * upto >= {q} * total THEN bucket END)"
    wide = ", ".join(f"max(CASE WHEN rule = '{r}' THEN fence END) AS {r}" for r in RULES)
    pick = ", ".join(f"CASE WHEN a.total >= {min_docs} THEN a.{r} WHEN b.total >= {min_docs} THEN b.{r} ELSE c.{r} END AS {r}_max" for r in RULES)
    sql = f"""
        WITH run AS (SELECT *, sum(n) OVER (PARTITION BY {keys} ORDER BY bucket) AS upto, sum(n) OVER (PARTITION BY {keys}) AS total FROM {{sk}}),
             quart AS (SELECT {keys}, max(total) AS total, {at(250)} AS q1, {at(750)} AS q3, {at(tail_pm)} AS tail FROM run GROUP BY {keys}),
             fenced AS (SELECT *, CASE WHEN q3 > q1 THEN q3 + {spread} * (q3 - q1) ELSE tail END AS fence FROM quart)
        SELECT level, lang, source, max(total) AS total, {wide} FROM fenced GROUP BY level, lang, source"""
    fences = materialise(sk.sparkSession.sql(sql, sk=sk), "fences")
    choose = f"""
        SELECT a.lang, a.source, {pick} FROM {{fences}} a
        JOIN (SELECT * FROM {{fences}} WHERE level = 1) b ON a.lang <=> b.lang
        JOIN (SELECT * FROM {{fences}} WHERE level = 2) c ON a.level + 2 = c.level
        WHERE a.level = 0"""
    return sk.sparkSession.sql(choose, fences=fences)


def judge(m: DataFrame, limits: DataFrame) -> DataFrame:
    """kept: not failed by the base rule and within every fence of its lang and source."""
    lim = limits.withColumnsRenamed({"lang": "__lang", "source": "__source"})
    out = m.join(lim, F.col("lang").eqNullSafe(F.col("__lang")) & F.col("source").eqNullSafe(F.col("__source")), "left")
    ok = ~base_failed()
    for r in RULES:
        ok = ok & F.coalesce(F.col(r) <= F.col(f"{r}_max"), F.lit(True))
    return out.withColumns({"base_failed": base_failed(), "kept": ok}).drop("__lang", "__source")


def adaptive_filter(docs: DataFrame, spread: int = 4, tail_pm: int = 995, min_docs: int = 30) -> DataFrame:
    """Measures and verdict of every row; the texts are read once."""
    m = with_rules(materialise(measure(docs), "measures"))
    sk = materialise(sketch(m), "sketch")
    limits = thresholds(sk, spread, tail_pm, min_docs)
    discard(sk)
    return judge(m, limits)
