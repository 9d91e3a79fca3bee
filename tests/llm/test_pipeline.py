from __future__ import annotations

from collections import Counter

import pyarrow as pa

import corpus_pipeline
from deferview.llm import common, group_join, piece_dropout, queries, quality_em


def test_stages_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = docs
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        out = corpus_pipeline.materialise(stage(spark, kept, sf), f"t{k}")
        assert out.columns == docs.columns
        if k == 0:
            good = {r.doc_id for r in quality_em.classify(kept).collect() if r.kept}
            assert {r.doc_id for r in out.collect()} == good
        if k == 1:
            ids = {r.doc_id for r in group_join.jaccard_components(kept).collect() if r.doc_id == r.component_id}
            assert {r.doc_id for r in out.collect()} == ids
        if k == 2:
            assert out.count() == kept.count() and not out.where("text RLIKE '(?i)token = \"[0-9a-f]{40}\"'").count()
        if k == 3:
            assert max(Counter(r.doc_id for r in out.collect()).values()) <= 2
        kept = out
    last = corpus_pipeline.encoding(spark, kept, sf).collect()
    assert len(last) == kept.count() and all(r.lossless for r in last)


def test_rows_without_or_with_repeated_ids_are_kept_once(spark, odd):
    got = Counter((r.doc_id, r.text) for r in corpus_pipeline.near_duplicates(spark, odd, "").collect())
    want = {(r.doc_id, r.text) for r in odd.collect() if r.doc_id not in (5, 7, 8)}
    assert set(got) == want and set(got.values()) == {1}
    rows = [(1, "alpha beta gamma delta", "a"), (1, "other words with one id", "a"), (None, "no id and unique words here", "a"), (None, "ALPHA beta gamma delta", "b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    assert sorted(map(str, corpus_pipeline.near_duplicates(spark, docs, "").collect())) == sorted(map(str, docs.collect()[:3]))
    mixed = Counter((r.doc_id, r.text) for r in corpus_pipeline.mix(spark, docs, "").collect())
    assert {(None, rows[2][1]), (None, rows[3][1])} <= set(mixed)


def test_odd_and_no_rows_pass_every_stage(spark, odd, none):
    for docs in (odd, none):
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            out = corpus_pipeline.materialise(stage(spark, docs, ""), f"odd{k}")
            assert out.columns == docs.columns if k < 4 else "ids" in out.columns
            assert docs is not none or out.count() == 0
        good = {r.text for r in odd.collect()}
        assert all(r.lossless for r in out.collect())
    assert corpus_pipeline.secrets(spark, odd, "").count() == odd.count()
    mixed = corpus_pipeline.mix(spark, odd, "").collect()
    assert mixed and {r.text for r in mixed} <= good and not any(r.text in (None, "", " \t\n ") for r in mixed)


def test_ten_queries_are_registered():
    names = queries.queries()
    assert sorted({int(n[2:].split("_")[0]) for n in names}) == list(range(1, 11)) and set(queries.oracle_sql()) <= set(names)


def test_workers_get_bounded_batches(spark):
    docs = spark.range(3000).selectExpr("id AS doc_id", "repeat('word ', 1000) AS text").coalesce(1)

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], names=["n", "size"])

    got = common.texts(docs).mapInArrow(common.lean(run), "n long, size long").collect()
    assert sum(r.n for r in got) == 3000 and max(r.size for r in got) < common.BATCH_BYTES + 10_000


def test_first_stage_starts_the_workers_of_all_stages(spark, docs):
    spark.sparkContext.environment.pop("PYTHONPATH", None)
    quality_em.vote_patterns(docs)
    first = dict(spark.sparkContext.environment)
    common.texts(docs)
    assert spark.sparkContext.environment == first


def test_worker_lets_go_of_other_kernels_caches():
    def run(batches):
        yield from batches

    kept = piece_dropout._encoders
    for module, left in ((piece_dropout.__name__, 1), (quality_em.__name__, 0)):
        kept["any"], run.__module__ = piece_dropout.Encoder(None, 0.1, 1), module
        assert list(common.lean(run)(iter([1, 2]))) == [1, 2] and len(kept) == left
