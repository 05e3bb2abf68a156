"""The pipeline against plain versions of its stages."""

import re

import numpy as np
import pytest
import xxhash

import corpus_pipeline as P
from sensorspark.llm import cotrain, mixing, queries, secret_scan

SF = "/root/testdata/sf0.001"


def shingles(text):
    w = (text or "").encode().lower().split()
    return frozenset(xxhash.xxh64_intdigest(b" ".join(w[i : i + 5]), 42) for i in range(max(1, len(w) - 4))) if w else frozenset()


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    docs, out = queries.load(spark, SF, "documents"), {}
    folder = tmp_path_factory.mktemp("stages")
    for name, stage in P.STAGES:
        before = docs
        stage(spark, docs, SF).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        out[name] = (before, docs)
    return out


def test_columns(stages):
    want = queries.load
    assert [n for n, _ in P.STAGES] == ["quality", "near_duplicates", "secrets", "mixture", "packing"] and want
    for name in ("quality", "near_duplicates", "secrets", "mixture"):
        assert stages[name][1].columns == stages[name][0].columns


def test_quality_keeps_what_the_classifier_keeps(spark, stages):
    before, after = stages["quality"]
    model = cotrain.fit(before, queries.load(spark, SF, "labels"))
    kept = {r["id"] for r in cotrain.classify(before, model).where("kept").collect()}
    assert {r["doc_id"] for r in after.select("doc_id").collect()} == kept


def test_near_duplicates(stages):
    """Kept documents are not near copies of each other, and every dropped one is near a document of its group."""
    before, after = stages["near_duplicates"]
    texts = {r["doc_id"]: r["text"] for r in before.collect()}
    kept = {r["doc_id"] for r in after.collect()}
    sets = {k: shingles(t) for k, t in texts.items()}
    jac = lambda a, b: len(sets[a] & sets[b]) / len(sets[a] | sets[b]) if sets[a] | sets[b] else 1.0
    ids = sorted(texts)
    for d in set(ids) - kept:
        assert any(jac(d, o) >= 0.8 for o in ids if o != d)
    near = [(a, b) for k, a in enumerate(sorted(kept)) for b in sorted(kept)[k + 1 :] if jac(a, b) >= 0.8]
    pairs = [(a, b) for k, a in enumerate(ids) for b in ids[k + 1 :] if jac(a, b) >= 0.8]
    assert len(near) <= 0.1 * len(pairs)
    assert len({re.sub(r"\s+", " ", texts[k].lower()).strip() for k in kept}) == len(kept)


def test_secrets_are_gone(stages):
    before, after = stages["secrets"]
    old = {r["doc_id"]: r["text"] for r in before.collect()}
    for r in after.collect():
        assert r["text"] == secret_scan.replace_spans(old[r["doc_id"]]) and r["n_chars"] == len(r["text"])
        assert not list(secret_scan.base_spans(r["text"]))


def test_mixture(stages):
    before, after = stages["mixture"]
    want = {r["id"]: r["copies"] for r in mixing.mix_sources(before).collect()}
    got: dict = {}
    for r in after.select("doc_id").collect():
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + 1
    assert got == {k: c for k, c in want.items() if c}


def test_packing_holds_every_copy(stages):
    before, after = stages["packing"]
    rows = after.collect()
    assert sum(r["start"] == 0 for r in rows) == before.count()
    used = {}
    for r in rows:
        used.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in used.values():
        offs = sorted(parts)
        assert np.all(np.array([o for o, _ in offs]) == np.cumsum([0] + [n for _, n in offs])[:-1]) and sum(n for _, n in offs) <= 4096


def test_run(spark, stages):
    rows = P.run(spark, SF)
    assert rows.count() == stages["packing"][1].count()
