"""The pipeline's stages in order against brute force on the smallest tables: what each keeps of what its predecessor kept."""

import numpy as np
from pairsieve import _tokenizer_assets
import pytest

import corpus_pipeline
from pairsieve.llm import language_id
from pairsieve.llm.bpe_text import library
from pairsieve.llm.common import scratch


@pytest.fixture(scope="module")
def stages(spark):
    """(name, rows in, rows out) of every stage."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    columns, out = docs.columns, []
    for name, f in corpus_pipeline.STAGES:
        before = docs.collect()
        path = scratch(spark, "test-stage")
        f(spark, docs, "").write.parquet(path)
        docs = spark.read.parquet(path)
        if name != "packing":
            assert docs.columns == columns, name
        out.append((name, before, docs.collect()))
    return {name: (a, b) for name, a, b in out}


def test_order(stages):
    assert list(stages) == ["language ID", "exact dedup", "near dedup", "repeated passages", "packing"]


def test_language(spark, stages):
    before, after = stages["language ID"]
    model = language_id.fit(spark.createDataFrame(before))
    own = language_id.Scores(model)
    kept = {d["doc_id"] for d in before if (lambda got: got[0] != "und" and got[1] >= 0.5)(language_id.label([d["text"] or ""], own, 12.0)[0])}
    assert {d["doc_id"] for d in after} == kept and len(kept) > 150  # most documents are clean


def test_exact(stages):
    before, after = stages["exact dedup"]
    last = {}
    for d in before:
        last[d["text"] or ""] = max(last.get(d["text"] or "", -1), d["doc_id"])
    assert sorted(d["doc_id"] for d in after) == sorted(last.values())
    assert {d["doc_id"]: d for d in after} == {d["doc_id"]: d for d in before if d["doc_id"] in set(last.values())}


def test_near(stages):
    before, after = stages["near dedup"]
    sets = {}
    for d in before:
        w = (d["text"] or "").encode().lower().split()
        sets[d["doc_id"]] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
    root = {i: i for i in sets}
    ids = sorted(sets)
    for i in ids:
        for j in ids[: ids.index(i)]:
            if sets[i] and min(len(sets[i]), len(sets[j])) >= 0.8 * max(len(sets[i]), len(sets[j])) and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((root[i], root[j]))
                root = {k: a if r == b else r for k, r in root.items()}
    assert sorted(d["doc_id"] for d in after) == sorted(i for i in ids if root[i] == i)


def test_passages(stages):
    before, after = stages["repeated passages"]
    own = {}
    for d in sorted(before, key=lambda d: d["doc_id"]):
        b = (d["text"] or "").encode()
        for s in range(len(b) - 49):
            own.setdefault(b[s : s + 50], d["doc_id"])
    got = {d["doc_id"]: d for d in after}
    assert got.keys() == {d["doc_id"] for d in before}
    for d in before:
        b = (d["text"] or "").encode()
        gone = np.zeros(len(b), bool)
        for s in range(len(b) - 49):
            if own[b[s : s + 50]] < d["doc_id"]:
                gone[s : s + 50] = True
        text = bytes(c for c, g in zip(b, gone) if not g).decode("utf-8", "ignore") if gone.any() else d["text"]
        assert got[d["doc_id"]]["text"] == text
        assert got[d["doc_id"]]["n_chars"] == (None if text is None else len(text))


def test_packing(stages):
    before, after = stages["packing"]
    lib = library(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = {d["doc_id"]: len(lib.encode(d["text"] or "", add_special_tokens=False).ids) + 1 for d in before}
    have, fill = {}, {}
    for r in after:
        have[r["doc_id"]] = have.get(r["doc_id"], 0) + r["length"]
        fill.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert have == want
    for pieces in fill.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 2048
