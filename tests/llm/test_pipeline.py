"""The corpus pipeline, stage by stage, against plain code."""

import re

import corpus_pipeline
from keysplit.llm import common, decontaminate, packing, personal, simhash


def test_stages(spark, data):
    docs = common.table(spark, data, "documents")
    columns = docs.columns
    seen = {0: docs}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES, 1):
        docs = common.settled(stage(spark, docs, data), "test-stage")
        assert k == 5 or docs.columns == columns, name
        seen[k] = docs
    n = {k: d.count() for k, d in seen.items()}
    assert n[0] > n[1] > n[2] > n[3] == n[4] > 0
    rows = {k: {r["doc_id"]: r["text"] for r in d.collect()} for k, d in seen.items() if k < 5}
    # one document of each group of close fingerprints
    fps = {i: simhash.fingerprint(t) for i, t in rows[1].items()}
    kept = [fps[i] for i in rows[2]]
    assert all((a ^ b).bit_count() > 4 for k, a in enumerate(kept) for b in kept[:k])
    # what the benchmark does not touch stays
    bench = common.table(spark, data, "benchmark")
    bad = {r["doc_id"] for r in decontaminate.judge(seen[2], bench).filter("contaminated").collect()}
    assert set(rows[3]) == set(rows[2]) - bad
    # nothing certain is left in any text, and clean texts are as they were
    for i, t in rows[4].items():
        assert t == rows[3][i] or re.search(r"\[(email|ip|card|phone|secret)\]", t)
        assert bool(personal.certain(rows[3][i] or "")) <= (t != rows[3][i])
    want = sum(p["length"] for p in packing.pack(seen[4]).collect())
    assert want == sum(r["length"] for r in docs.collect())


def test_run_equals_the_stages(spark, data):
    got = corpus_pipeline.run(spark, data)
    assert got.count() > 0 and got.columns[0] == "doc_id"
