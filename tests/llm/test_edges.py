"""Repeated rows, clashing column names, texts in other scripts, ties and empty tables, for every corpus operator."""

import zlib

import numpy as np
from pairsieve import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from pairsieve.llm import bpe_automaton, exact_dedup, huffman_ids, language_id, near_dedup, packing, repeated_passages, token_counts, vector_search, warc
from pairsieve.llm.bpe_text import byte_ids, library
from pairsieve.llm.common import scratch
from pairsieve.llm.links import components

BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
PASSAGE = "this passage stands in more than one of the documents here and is long enough to go, "
TEXTS = [
    "Ein kurzer Text auf Deutsch über das Wetter und die Leute von nebenan.",
    None, "", PASSAGE + "then the first goes on", "other words before. " + PASSAGE,
    "Привет, мир! Как дела? Ёлка и ещё раз ЁЛКА", "你好世界,今天天气很好。再见", "مرحبا بالعالم، كيف الحال؟", "한국어 문장입니다. テスト です", "ΣΊΣΥΦΟΣ ΑΣ ς",
    "é ẹ́ Å ngström Å ẛ̣", "a\x1cb c\xa0d e　f\x85g", "x\x0by\x0cz  \t\n w", "naïve ½ ² Ⅷ 𝒳𝒴 😀👍🏽", "<|startoftext|>a<|endoftext|> b<|endoftext|>",
]


@pytest.fixture(scope="module")
def once(spark):
    return spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")


@pytest.fixture(scope="module")
def twice(spark, once):
    path = scratch(spark, "test-twice")
    once.unionByName(once).repartition(3).write.parquet(path)
    return spark.read.parquet(path)


def by_id(df):
    out = {}
    for r in df.collect():
        out.setdefault(r["doc_id"], []).append(r.asDict())
    return out


@pytest.mark.parametrize("name, run", [("op2", near_dedup.near_components), ("op3", repeated_passages.report), ("op7", bpe_automaton.encode_decode), ("op9", token_counts.count_tokens)])
def test_repeated_rows_repeat_results(once, twice, name, run):
    single, double = by_id(run(once)), by_id(run(twice))
    assert set(single) == set(double) == set(range(len(TEXTS)))
    for i, rows in double.items():
        assert rows == single[i] * 2


def test_repeated_rows_exact(twice):
    rows = by_id(exact_dedup.decide(twice).drop("at"))
    for i, both in rows.items():
        n = 2 * sum((t or "") == (TEXTS[i] or "") for t in TEXTS)
        last = max(k for k, t in enumerate(TEXTS) if (t or "") == (TEXTS[i] or ""))
        assert [r["group_size"] for r in both] == [n, n] and [r["keep_id"] for r in both] == [last] * 2
        assert sum(r["kept"] for r in both) == (1 if i == last else 0)
    assert exact_dedup.keep_one(twice).count() == len({t or "" for t in TEXTS})


def test_repeated_rows_packing(twice):
    rows = packing.pack(twice).toPandas()
    assert rows.groupby("doc_id").length.sum().tolist() == [2 * (len(byte_ids(BYTE).ids(t)) // 4 + 1) for t in TEXTS]
    for _, g in rows.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert g.offset.tolist() == [0, *g.length.cumsum().tolist()[:-1]]


def test_repeated_rows_huffman(spark, twice):
    target = scratch(spark, "test-huffman-twice")
    huffman_ids.write_ids(twice, target)
    rows = huffman_ids.read_ids(spark, target).orderBy("start").collect()
    assert [r["doc_id"] for r in rows] == sorted([*range(len(TEXTS))] * 2)
    at = 0
    for r in rows:
        ids = byte_ids(BYTE).ids(TEXTS[r["doc_id"]]) + np.array([2], "<u4").tobytes()
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (at, len(ids) // 4, zlib.crc32(ids))
        at += len(ids) // 4


def test_repeated_rows_warc(spark):
    pages = spark.createDataFrame([(1, "u", "x"), (1, "u", "x"), (2, "u", None)], "page_id long, url string, html string")
    rows = warc.round_trip(pages).collect()
    assert sorted(r["page_id"] for r in rows) == [1, 1, 2] and {r["payload_bytes"] for r in rows} == {0, 1}


@pytest.mark.parametrize("i", range(len(TEXTS)))
def test_other_scripts(i):
    """Both vocabularies give the library's ids for texts of any script, blanks of any kind and special strings."""
    t = TEXTS[i] or ""
    assert np.frombuffer(byte_ids(BYTE).ids(t), "<u4").tolist() == library(BYTE).encode(t, add_special_tokens=False).ids
    codec, want = bpe_automaton.codec(WORD), library(WORD).encode(t, add_special_tokens=False).ids
    got = np.frombuffer(codec.encode([t])[0], "<u4")
    assert got.tolist() == want
    assert codec.machine.decode(got).decode() == library(WORD).decode(want, skip_special_tokens=False)


def test_counts_of_other_scripts(once):
    for r in token_counts.count_tokens(once).collect():
        t = TEXTS[r["doc_id"]] or ""
        assert (r["n_tokens"], r["n_bytes"]) == (len(library(WORD).encode(t, add_special_tokens=False).ids), len(t.encode()))


CLASHES = ["windows", "_doc", "doc", "gone", "_gone", "key", "_file", "_row", "file", "row", "_metadata", "n_key", "band", "rank"]


@pytest.mark.parametrize("stage", [exact_dedup.keep_one, near_dedup.keep_one, repeated_passages.without_repeats])
def test_clashing_columns(spark, stage):
    rows = [(i, t, *[f"{c}{i}" for c in CLASHES]) for i, t in enumerate(TEXTS)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, " + ", ".join(f"{c} string" for c in CLASHES))
    kept = stage(docs)
    assert kept.columns == docs.columns
    for r in kept.collect():
        assert [r[c] for c in CLASHES] == [f"{c}{r['doc_id']}" for c in CLASHES]


def test_language_edges(spark):
    docs = spark.createDataFrame([(1, "der die das und ich", "de"), (2, "the and of to in", "en"), (3, "der die das und ich", "de"), (3, "der die das und ich", "de")], "doc_id long, text string, lang string").withColumn("score", F.lit("clash"))
    model = language_id.fit(docs)
    odd = spark.createDataFrame([(1, "²"), (2, "Ⅷ ½"), (3, "²der"), (4, "qqqq"), (5, "x" * 50_000), (6, "der " * 20_000), (6, "der " * 20_000)], "doc_id long, text string")
    rows = [(r["doc_id"], r["lang_pred"]) for r in language_id.predict(odd, model).orderBy("doc_id").collect()]
    assert rows[:3] == [(1, "und"), (2, "und"), (3, "de")]
    assert rows[3] == (4, "de")  # unknown to both: the tie goes to the first in order
    assert rows[5:] == [(6, "de")] * 2
    assert language_id.predict(odd.filter("doc_id < 0"), model).count() == 0


def test_language_long_words_train(spark):
    """Runs of forty letters and more count, as in scripts without blanks."""
    docs = spark.createDataFrame([(1, "字" * 60 + "中文" * 30, "zh"), (2, "かな" * 40, "ja")], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.predict(docs, language_id.fit(docs)).collect()}
    assert got == {1: "zh", 2: "ja"}


def test_language_brute_force(spark):
    """Labels by a plain dynamic programme over the model's word scores."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(60)
    model = language_id.fit(docs)
    got = {r["doc_id"]: r for r in language_id.predict(docs, model).collect()}
    for d in docs.collect():
        words = language_id.WORD.findall((d["text"] or "").lower())
        if not words:
            assert got[d["doc_id"]]["lang_pred"] == "und"
            continue
        best, back = None, []
        for w in words:
            own = model.score(w)
            if best is None:
                best = own
                continue
            top = max(range(len(best)), key=lambda k: best[k])
            came = [k if best[k] >= best[top] - 12.0 else top for k in range(len(best))]
            back.append(came)
            best = [max(best[k], best[top] - 12.0) + own[k] for k in range(len(best))]
        now = max(range(len(best)), key=lambda k: best[k])
        labels = [now]
        for came in reversed(back):
            now = came[now]
            labels.append(now)
        letters = np.zeros(len(model.langs))
        for w, k in zip(words, reversed(labels)):
            letters[k] += len(w)
        assert got[d["doc_id"]]["lang_pred"] == model.langs[int(letters.argmax())]
        assert got[d["doc_id"]]["score"] == pytest.approx(letters.max() / letters.sum())


@pytest.mark.parametrize("sf", ["0.01", "0.1"])
def test_vector_recall(spark, sf):
    """Recall at the default parameters against brute force, and exact scores and order of what is found."""
    df = spark.read.parquet(f"/root/testdata/sf{sf}/embeddings.parquet")
    got = vector_search.search(df, df.filter("vec_id % 20 = 0")).toPandas()
    rows = df.filter("embedding is not null").orderBy("vec_id").collect()
    ids, x = np.array([r["vec_id"] for r in rows]), np.array([r["embedding"] for r in rows], dtype=np.float64)
    found = []
    for q, g in got.groupby("query_id"):
        s = x @ x[ids == q][0]
        s[ids == q] = -np.inf
        found.append(len(set(ids[np.argsort(-s)[:20]]) & set(g.vec_id)) / 20)
        g = g.sort_values("rank")
        assert g["rank"].tolist() == list(range(1, 21))
        assert g.score.to_numpy() == pytest.approx(s[np.searchsorted(ids, g.vec_id)])
        assert (np.diff(g.score) <= 0).all()
    assert len(found) == (ids % 20 == 0).sum() and np.mean(found) >= 0.9


def test_vector_edges(spark):
    rows = [(i, [float(i % 3 + 1), 1.0]) for i in range(6)] + [(i, [1.0, float(i), 2.0]) for i in range(20, 24)] + [(0, [1.0, 1.0]), (2, [9.0, 9.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("rank", F.lit("clash"))
    got = vector_search.search(df, df.filter("vec_id % 20 = 0"), k=3).toPandas().sort_values(["query_id", "rank"])
    assert got[got.query_id == 0].vec_id.tolist() == [2, 5, 1]  # lengths never meet; id 2 counts with its nearest vector
    assert got[got.query_id == 20].vec_id.tolist() == [23, 22, 21]


def test_borrowed_registers():
    """Short texts that share one shingle share no band; equal sets share all; similar ones meet."""
    words = [f"w{i}" for i in range(400)]
    a = near_dedup.bands(near_dedup.registers(near_dedup.shingles("the same " + " ".join(words[:12]), 2)))
    b = near_dedup.bands(near_dedup.registers(near_dedup.shingles("the same " + " ".join(words[20:32]), 2)))
    c = near_dedup.bands(near_dedup.registers(near_dedup.shingles("the same " + " ".join(words[:12]), 2)))
    assert len(a) == near_dedup.BANDS and not (a == b).any() and (a == c).all()
    rng, met = np.random.default_rng(0), 0
    for _ in range(200):
        n = int(rng.integers(4, 300))
        base = rng.permutation(100_000)[:n]
        cut = n - int(np.ceil(0.8 * n))
        x, y = (near_dedup.bands(near_dedup.registers(np.sort(near_dedup._mix(s.astype(np.uint64))))) for s in (base, base[cut:]))
        met += bool((x == y).any())
    assert met == 200


def test_components_in_many_parts(spark, monkeypatch):
    from pairsieve.llm import links

    monkeypatch.setattr(links, "EDGES_PER_TASK", 20)
    rng = np.random.default_rng(3)
    edges = {(int(max(a, b)), int(min(a, b))) for a, b in rng.integers(0, 150, (140, 2)) if a != b} | {(i + 1, i) for i in range(200, 240)}
    root = list(range(300))
    for a, b in sorted(edges):
        x, y = sorted((root[a], root[b]))
        root = [x if r == y else r for r in root]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(sorted(edges), "a long, b long")).collect()}
    assert got == {n: root[n] for e in edges for n in e}


@pytest.mark.parametrize("part", [1, 3, 1000])
def test_passages_in_parts(spark, monkeypatch, part):
    """A hot passage with other surroundings in each document, and hot copies, dealt out in small parts, against brute force."""
    monkeypatch.setattr(repeated_passages, "PART_ROWS", part)
    rng = np.random.default_rng(9)
    word = lambda n: "".join(rng.choice(list("abcdefghij "), n))
    hot, copy = word(120), word(400)
    texts = [word(40) + hot + word(40) if i % 3 else copy + word(i % 2) for i in range(40)]
    monkeypatch.setattr(repeated_passages, "SHARE_BYTES", 1500)
    monkeypatch.setattr(repeated_passages, "UNIT_BYTES", 700)
    own = {}
    for i, t in enumerate(texts):
        for s in range(len(t) - 49):
            own.setdefault(t[s : s + 50], i)
    rows = {r["doc_id"]: r["n_removed"] for r in repeated_passages.report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)).collect()}
    for i, t in enumerate(texts):
        gone = np.zeros(len(t), bool)
        for s in range(len(t) - 49):
            if own[t[s : s + 50]] < i:
                gone[s : s + 50] = True
        assert rows[i] == int(gone.sum())
