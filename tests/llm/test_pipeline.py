from __future__ import annotations

from collections import Counter

import corpus_pipeline
from vecfloat.llm._stage import documents, stage

SF = "/root/testdata/sf0.001"


def test_stages_one_by_one(spark):
    docs = documents(spark, SF)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "exact_dedup", "near_dedup", "mixing", "tokens"]
    before = {r.doc_id: r.text for r in docs.collect()}
    seen = {}
    for name, function in corpus_pipeline.STAGES:
        columns = docs.columns
        docs = stage(function(spark, docs, SF), name)
        seen[name] = docs
        if name != "tokens":
            assert docs.columns == columns
    ids = {n: Counter(r.doc_id for r in d.select("doc_id").collect()) for n, d in seen.items()}
    assert set(ids["language"]) == {i for i, t in before.items() if t and any(c.isalpha() for c in t)}
    texts = {}
    for i in ids["language"]:
        texts[before[i]] = max(i, texts.get(before[i], -1))
    assert set(ids["exact_dedup"]) == set(texts.values())
    assert set(ids["near_dedup"]) <= set(ids["exact_dedup"])
    assert set(ids["mixing"]) <= set(ids["near_dedup"]) and max(ids["mixing"].values()) <= 2
    assert ids["tokens"] == ids["mixing"]


def test_odd_rows_pass(spark, odd_docs, no_docs):
    for docs in (odd_docs, no_docs):
        for name, function in corpus_pipeline.STAGES:
            docs = stage(function(spark, docs, SF), name)
        assert docs.count() >= 0
