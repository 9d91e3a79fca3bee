"""Exact histogram of encoded lengths and what its suffix sums answer.

Each whole text is encoded once; documents are counted by length.  With the suffix
sums of counts and of tokens, every context limit's questions are answered from the
histogram alone: documents that reach it, tokens they hold, tokens left after
truncation, and the share of documents at or below it (so, any quantile).

Lengths can be many, so suffix sums run inside ranges of ``SPAN`` lengths and add the
sums of the later ranges.

Null or empty text: length 0.  Rows are counted one by one, repeated or not.  Columns
other than text are ignored.  An empty table gives no rows.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deferview.llm.common import lean, materialise, texts

SPAN = 1024


def load_ranks(ranks_file: str | None = None) -> tuple[str, dict[bytes, int]]:
    from deferview import _tokenizer_assets

    with open(ranks_file or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        return _tokenizer_assets.PATTERN, {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def lengths(docs: DataFrame, ranks_file: str | None = None) -> DataFrame:
    """doc_id, n_tokens of every row; the vocabulary is read on the driver and broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast(load_ranks(ranks_file))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import tiktoken

        pattern, ranks = shared.value
        enc = tiktoken.Encoding("given", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        for b in batches:
            got = [len(enc.encode_ordinary(t.as_py())) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(got, pa.int64())], names=["doc_id", "n_tokens"])

    return texts(docs).mapInArrow(lean(run), "doc_id long, n_tokens long")


def histogram(counted: DataFrame) -> DataFrame:
    """n_tokens, n_docs."""
    return counted.groupBy("n_tokens").agg(F.count(F.lit(1)).alias("n_docs"))


def suffix_sums(hist: DataFrame) -> DataFrame:
    """n_tokens, n_docs, docs_ge, tokens_ge, truncated_total, docs_le, total_docs, total_tokens.

    truncated_total: tokens of all documents cut to ``n_tokens`` each.
    """
    sql = f"""
        WITH h AS (SELECT *, n_tokens DIV {SPAN} AS span FROM {{hist}}),
             s AS (SELECT span, sum(n_docs) AS d, sum(n_docs * n_tokens) AS t FROM h GROUP BY span),
             later AS (SELECT span AS s2, (sum(d) OVER w) - d AS d_later, (sum(t) OVER w) - t AS t_later, sum(d) OVER () AS total_docs, sum(t) OVER () AS total_tokens
                       FROM s WINDOW w AS (ORDER BY span DESC)),
             here AS (SELECT *, sum(n_docs) OVER v AS d_here, sum(n_docs * n_tokens) OVER v AS t_here FROM h WINDOW v AS (PARTITION BY span ORDER BY n_tokens DESC)),
             j AS (SELECT n_tokens, n_docs, d_here + d_later AS docs_ge, t_here + t_later AS tokens_ge, total_docs, total_tokens FROM here JOIN later ON span = s2)
        SELECT n_tokens, n_docs, docs_ge, tokens_ge, total_tokens - tokens_ge + n_tokens * docs_ge AS truncated_total,
               total_docs - docs_ge + n_docs AS docs_le, total_docs, total_tokens FROM j"""
    return hist.sparkSession.sql(sql, hist=hist)


def truncated_totals(sums: DataFrame, limits: list[int]) -> DataFrame:
    """limit, truncated_total for any context limits, from the suffix sums.

    The least length at or above a limit has all that reach it; none: nothing is cut.
    """
    want = sums.sparkSession.createDataFrame([(int(x),) for x in limits], "limit long")
    total = sums.agg(F.max("total_tokens")).head()[0] or 0
    near = want.join(F.broadcast(want.withColumnRenamed("limit", "__l")).join(sums, F.col("n_tokens") >= F.col("__l")).groupBy("__l").agg(F.min_by(F.struct("docs_ge", "tokens_ge"), "n_tokens").alias("x")), F.col("limit") == F.col("__l"), "left")
    return near.select("limit", F.coalesce(F.lit(total) - F.col("x.tokens_ge") + F.col("limit") * F.col("x.docs_ge"), F.lit(total)).alias("truncated_total"))


def quantile(sums: DataFrame, q: float) -> int | None:
    """Least length that a share ``q`` of the documents does not exceed."""
    return sums.where(F.col("docs_le") >= F.lit(q) * F.col("total_docs")).agg(F.min("n_tokens")).head()[0]


def length_histogram(docs: DataFrame, ranks_file: str | None = None) -> DataFrame:
    return suffix_sums(materialise(histogram(lengths(docs, ranks_file)), "lengths"))
