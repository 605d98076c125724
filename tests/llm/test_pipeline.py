"""The pipeline's stages on a small table, each judged on its own input."""

import collections

import corpus_pipeline

from formharvest.llm import near_duplicates, quality_rules


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    state, cols = docs, docs.columns
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = state
        state = stage(spark, state, sf)
        if k < 4:
            assert state.columns == cols and state.schema == docs.schema, name
        if name == "quality rules":
            keep = {r.doc_id for r in quality_rules.op4(before).filter("kept").collect()}
            assert {r.doc_id for r in state.collect()} == keep
        if name == "near duplicates":
            keep = {r.class_id for r in near_duplicates.op6(before).collect()}
            assert sorted(r.doc_id for r in state.collect()) == sorted(keep)
        if name == "secret scan":
            assert state.count() == before.count()
        if name == "source mix":
            n = collections.Counter(r.doc_id for r in state.collect())
            assert set(n) <= {r.doc_id for r in before.collect()} and max(n.values()) <= 3
    assert state.count() >= before.count()


def test_run(spark, sf):
    assert {"doc_id", "sequence_id", "offset"} <= set(corpus_pipeline.run(spark, sf).columns)
