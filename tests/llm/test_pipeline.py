"""The pipeline stage by stage, each against a plain version on its own input."""

import pytest

import corpus_pipeline
from flatjoin.llm import contamination, langid, secrets
from flatjoin.llm.common import written

from .test_jaccard import brute, pairs, shingles


def test_stages_in_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "jaccard_join", "decontamination", "secret_scan", "length_packing"]


def test_each_stage(spark, small, documents):
    docs, inputs = documents, []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        inputs.append(docs)
        docs = written(stage(spark, docs, small), name)
        if k < 4:
            assert docs.columns == documents.columns
    language, near, clean, masked = inputs[1:5]
    rejected = {r["doc_id"] for r in langid.identify(documents, langid.train(documents)).where("rejected").collect()}
    assert {r["doc_id"] for r in language.collect()} == {r["doc_id"] for r in documents.collect()} - rejected
    rows = pairs(language)
    heads = {c for (_, c, _), _ in brute([r for r in rows if shingles(r[1])]).items()}
    assert {r["doc_id"] for r in near.collect()} == heads | {r[0] for r in rows if not shingles(r[1])}
    items = [r["text"] for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    held = {r[0] for r in pairs(near) if any(n and s / n >= 0.8 for s, n in (contamination.exact_containment(r[1], i) for i in items))}
    assert {r["doc_id"] for r in clean.collect()} == {r[0] for r in pairs(near)} - held
    assert dict(pairs(masked)) == {i: secrets.redacted(t) for i, t in pairs(clean)}
    assert all(r["n_chars"] == len(r["text"]) for r in masked.collect())
    assert sorted(r["doc_id"] for r in docs.collect()) == sorted(r["doc_id"] for r in masked.collect())
    whole = corpus_pipeline.run(spark, small)
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, docs.collect()))


@pytest.mark.parametrize("k", range(5))
def test_messy_and_empty(k, spark, small, messy, empty):
    _, stage = corpus_pipeline.STAGES[k]
    assert stage(spark, empty, small).collect() == []
    out = stage(spark, messy, small)
    assert out.count() <= messy.count()
    if k < 4:
        assert out.columns == messy.columns
