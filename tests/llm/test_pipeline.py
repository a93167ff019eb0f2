"""The corpus pipeline against its operators and brute force."""

import corpus_pipeline
from learned_postings.llm.common import stored


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    cols, n = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES:
        before = {r.doc_id: r.text for r in docs.collect()}
        docs = stored(stage(spark, docs, sf), name)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert docs.columns == cols
            after = {r.doc_id for r in docs.collect()}
            assert after <= set(before) and len(after) > 0.6 * len(before)
    assert {r.doc_id for r in docs.collect()} == set(before) and len(before) < n
    assert docs.where("length > 1024 or length < 1").count() == 0


def test_run(spark, sf):
    got = corpus_pipeline.run(spark, sf)
    assert got.count() > 0 and {"doc_id", "start", "length", "sequence_id", "offset"} <= set(got.columns)
    assert corpus_pipeline.ORACLE_SQL is None


def test_queries_are_registered():
    from learned_postings.llm.oracles import ORACLES
    from learned_postings.llm.queries import QUERIES

    assert "pipeline" in QUERIES and set(ORACLES) <= set(QUERIES)
    assert {int(q[2:].split("_")[0]) for q in QUERIES if q.startswith("op")} == set(range(1, 11))
