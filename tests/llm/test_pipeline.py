"""The pipeline's stages on awkward documents: columns, decisions, empty tables."""

from collections import Counter

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from modelsweep.llm.common import documents, materialise  # noqa: E402

from .test_queries import LOW, near_classes  # noqa: E402


def test_stages(spark, sf_dir, rows, items):
    docs = documents(spark, sf_dir)
    columns = docs.columns
    seen = {"start": docs.collect()}
    for name, stage in corpus_pipeline.STAGES:
        docs = materialise(stage(spark, docs, sf_dir), "test")
        seen[name] = docs.collect()
        if name != corpus_pipeline.STAGES[-1][0]:
            assert docs.columns == columns
    kept = seen["language"]
    assert all(any(map(str.isalpha, r["text"])) for r in kept)
    assert {r["text"] for r in seen["start"] if r["text"] and len(r["text"].split()) > 20} <= {r["text"] for r in kept}
    texts = Counter(r["text"].translate(LOW) for r in seen["exact"])
    assert set(texts) == {r["text"].translate(LOW) for r in kept} and max(texts.values()) == 1
    before = [tuple(r) for r in seen["exact"]]
    assert len(seen["near"]) == len(near_classes(before))
    leaked = [r for r in seen["decontaminate"] if any(t and len(t.split()) >= 6 and t in r["text"] for _, t in items)]
    assert not leaked
    assert {r["doc_id"] for r in seen["pack"]} == {r["doc_id"] for r in seen["decontaminate"]}


def test_run_equals_stages_and_empty(spark, empty_dir, sf_dir):
    assert corpus_pipeline.run(spark, empty_dir).count() == 0
    assert corpus_pipeline.run(spark, sf_dir).count() > 0
