"""The pipeline on the small table: each stage takes what the one before kept, and its decisions take effect."""

from __future__ import annotations

import corpus_pipeline
from veilgrid.llm import common


def test_stages(spark, sf):
    docs = common.read(spark, sf, "documents")
    before = docs
    counts = {}
    for name, stage in corpus_pipeline.STAGES:
        after, _ = common.stored(spark, stage(spark, before, sf), name)
        counts[name] = (before.count(), after.count())
        if name != "packing":
            assert after.columns == docs.columns
            assert after.select("doc_id").subtract(before.select("doc_id")).count() == 0
        before = after
    assert 0 < counts["quality"][1] < counts["quality"][0]
    assert counts["near_duplicates"][1] < counts["near_duplicates"][0]
    assert before.count() > 0 and {"doc_id", "bucket", "batch", "slot"} <= set(before.columns)


def test_empty_input(spark, sf):
    docs = common.read(spark, sf, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        assert docs.count() == 0
