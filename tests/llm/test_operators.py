"""The corpus operators against brute force, with nulls, empty and long texts, ties, repeated rows, empty tables and extra columns."""

import base64
import hashlib
import zlib

import numpy as np
from pairsieve import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from pairsieve.llm import bpe_automaton, exact_dedup, huffman_ids, language_id, near_dedup, packing, repeated_passages, token_counts, vector_search, warc
from pairsieve.llm.bpe_text import byte_ids, library
from pairsieve.llm.common import scratch

BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
LINE = "a passage of some length that several documents hold word for word, "
TEXTS = [
    "The quick brown fox jumps over the lazy dog. It's 12 o'clock!",
    "The quick brown fox jumps over the lazy dog. It's 12 o'clock!",
    None, "", " ", "  two  blanks\n\n and\tlines \n", "<|endoftext|> inside <|startoftext|>", "é́ ² 五 İstanbul ΑΣ",
    LINE + "one end", LINE + "another end entirely", "x" + LINE + "one end", "aaaa" * 60, "aaaa" * 61, "word " * 5000, "Ünïcode ßtraße naïve",
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", "src0", 0, "clash") for i, t in enumerate(TEXTS)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, digest string")
    path = scratch(spark, "test-docs")
    df.repartition(2).write.parquet(path)
    return spark.read.parquet(path)


@pytest.fixture(scope="module")
def none(docs):
    return docs.filter("doc_id < 0")


def byte_rows(i):
    return library(BYTE).encode(TEXTS[i] or "", add_special_tokens=False).ids


def test_byte_ids():
    for t in TEXTS:
        assert np.frombuffer(byte_ids(BYTE).ids(t), "<u4").tolist() == library(BYTE).encode(t or "", add_special_tokens=False).ids


def test_packing(docs, none):
    rows = packing.pack(docs).toPandas()
    for i, g in rows.groupby("doc_id"):
        ids, at = np.array([*byte_rows(i), 1], "<u4"), 0
        for x in g.sort_values("start").itertuples():
            assert (x.start, x.doc_tokens, x.ids_crc32) == (at, len(ids), zlib.crc32(ids[at : at + x.length].tobytes()))
            at += x.length
        assert at == len(ids)
    for _, g in rows.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert g.offset.tolist() == [0, *g.length.cumsum().tolist()[:-1]] and g.length.sum() <= 2048
    assert len(rows.doc_id.unique()) == len(TEXTS) and packing.pack(none).count() == 0


def test_shortest_pack_first():
    rng = np.random.default_rng(0)
    counts = {int(n): int(c) for n, c in zip(rng.integers(1, 65, 30), rng.integers(1, 40, 30))}
    patterns = packing.shortest_pack_first(counts, 64)
    used = {}
    for p, n in patterns:
        assert sum(p) <= 64
        for x in p:
            used[x] = used.get(x, 0) + n
    assert used == counts
    least = max(sum(k * c for k, c in counts.items()) / 64, sum(c for k, c in counts.items() if k > 32))
    assert sum(n for _, n in patterns) <= 1.25 * least + 1  # the known bound of this rule


def test_huffman(docs, none, spark):
    target = scratch(spark, "test-huffman")
    huffman_ids.write_ids(docs, target)
    rows, at = huffman_ids.read_ids(spark, target, with_ids=True).orderBy("doc_id").collect(), 0
    for r in rows:
        ids = np.array([*byte_rows(r["doc_id"]), 2], "<u4")
        assert bytes(r["ids"]) == ids.tobytes() and (r["start"], r["n_tokens"]) == (at, len(ids))
        at += len(ids)
    assert len(rows) == len(TEXTS)
    target = scratch(spark, "test-huffman")
    huffman_ids.write_ids(none, target)
    assert huffman_ids.read_ids(spark, target).count() == 0


@pytest.mark.parametrize("seed", range(4))
def test_huffman_codes(seed):
    rng = np.random.default_rng(seed)
    counts = np.floor(np.exp(rng.uniform(0, 18, 300))).astype(np.int64) * (rng.random(300) < 0.8)
    lengths = huffman_ids.code_lengths(counts)
    used = lengths[counts > 0].astype(float)
    assert lengths.max() <= 16 and (2.0**-used).sum() == pytest.approx(1)
    ids = rng.choice(np.nonzero(counts)[0], 5000)
    marks, bits = huffman_ids.encode(ids, huffman_ids.canonical(lengths), lengths)
    assert (huffman_ids.decode(marks, bits, len(ids), *huffman_ids.decoding_table(lengths)) == ids).all()


def test_automaton(docs, none):
    rows = {r["doc_id"]: r for r in bpe_automaton.encode_decode(docs, with_data=True).collect()}
    for i, t in enumerate(TEXTS):
        ids = library(WORD).encode(t or "", add_special_tokens=False).ids
        assert np.frombuffer(rows[i]["ids"], "<u4").tolist() == ids
        assert rows[i]["decoded"] == library(WORD).decode(ids, skip_special_tokens=False)
        assert rows[i]["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
    assert bpe_automaton.encode_decode(none).count() == 0


def test_automaton_on_random_words():
    rng = np.random.default_rng(2)
    words = sorted({bytes(rng.choice(list(b"abeinrst"), rng.integers(1, 14)).tolist()) for _ in range(3000)})
    words += [c * n for c in (b"a", b"-", b"ab", b"=-") for n in range(1, 60)]
    machine = bpe_automaton.Automaton(WORD)
    want = library(WORD).encode_batch([w.decode() for w in words], add_special_tokens=False)
    assert [np.frombuffer(g, "<u4").tolist() for g in machine.encode(words)] == [e.ids for e in want]
    assert machine.lengths(words).tolist() == [len(e.ids) for e in want]


def test_token_counts(docs, none):
    rows = {r["doc_id"]: r for r in token_counts.count_tokens(docs).collect()}
    for i, t in enumerate(TEXTS):
        n = len(library(WORD).encode(t or "", add_special_tokens=False).ids)
        assert (rows[i]["n_bytes"], rows[i]["n_tokens"], rows[i]["over_limit"]) == (len((t or "").encode()), n, n > 2048)
    assert token_counts.count_tokens(none).count() == 0


@pytest.mark.parametrize("weak", [False, True])
def test_exact_dedup(docs, weak):
    digest = F.substring(F.md5("text"), 1, 1) if weak else None
    rows = {r["doc_id"]: r for r in exact_dedup.decide(docs, digest).collect()}
    for i, t in enumerate(TEXTS):
        same = [k for k, x in enumerate(TEXTS) if (x or "") == (t or "")]
        assert (rows[i]["keep_id"], rows[i]["group_size"], rows[i]["kept"]) == (max(same), len(same), i == max(same))
        assert rows[i]["text_sha256"] == hashlib.sha256((t or "").encode()).hexdigest()


def test_exact_dedup_keeps_columns(docs, none):
    kept = exact_dedup.keep_one(docs)
    assert kept.columns == docs.columns and kept.count() == len({t or "" for t in TEXTS})
    assert exact_dedup.decide(none).count() == 0


def shingle_sets(k):
    out = []
    for t in TEXTS:
        w = (t or "").encode().lower().split()
        out.append(frozenset(zip(*[w[i:] for i in range(k)])) if len(w) >= k else frozenset([tuple(w)] if w else []))
    return out


@pytest.mark.parametrize("k", [2, 5])
def test_near_dedup(docs, none, k):
    sets = shingle_sets(k)
    root = list(range(len(sets)))
    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    rows = {r["doc_id"]: r for r in near_dedup.near_components(docs, k).collect()}
    for i in range(len(sets)):
        assert (rows[i]["n_shingles"], rows[i]["component_id"], rows[i]["kept"]) == (len(sets[i]), root[i], root[i] == i)
    if k == 2:
        assert near_dedup.near_components(none, k).count() == 0


def test_near_dedup_across_blocks(spark, monkeypatch):
    """A large group of near copies, links at and under the threshold, against all pairs; blocks so small that bands are cut."""
    monkeypatch.setattr(near_dedup, "BLOCK", 5)
    rng = np.random.default_rng(4)
    base = [f"w{i}" for i in range(60)]
    texts = []
    for i in range(60):
        w = list(base)
        for p in rng.choice(60, int(rng.integers(0, 9)), replace=False):
            w[p] = f"z{rng.integers(1000)}"
        texts.append(" ".join(w))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sets = [frozenset(zip(t.split(), t.split()[1:])) for t in texts]
    root = list(range(60))
    for i in range(60):
        for j in range(i):
            if 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_components(df, 2).collect()}
    assert [got[i] for i in range(60)] == root


def test_repeated_passages(docs, none):
    own = {}
    for i, t in enumerate(TEXTS):
        b = (t or "").encode()
        for s in range(len(b) - 49):
            own.setdefault(b[s : s + 50], i)
    rows = {r["doc_id"]: r for r in repeated_passages.report(docs).collect()}
    for i, t in enumerate(TEXTS):
        b = (t or "").encode()
        gone = np.zeros(len(b) + 1, bool)
        for s in range(len(b) - 49):
            if own[b[s : s + 50]] < i:
                gone[s : s + 50] = True
        kept = bytes(c for c, g in zip(b, gone) if not g)
        n = int((gone[:-1] & ~np.concatenate([[False], gone[:-2]])[: len(b)]).sum()) if len(b) else 0
        r = rows[i]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == (len(b), int(gone.sum()), n, hashlib.sha256(kept).hexdigest())
    cut = repeated_passages.without_repeats(docs)
    assert cut.columns == docs.columns and cut.count() == len(TEXTS)
    assert repeated_passages.report(none).count() == 0


@pytest.mark.parametrize("kind", ["periodic", "one passage", "random"])
def test_repeats_inside_a_document(spark, kind):
    """Runs that a later document holds several times, against brute force."""
    rng = np.random.default_rng(5)
    word = lambda n: "".join(rng.choice(list("abcdefghij"), n))
    passage, left, right = word(90), word(70), word(70)
    texts = {
        "periodic": ["-" * 100, "-" * 1000, "ab" * 40, "ab" * 300 + "-" * 200],
        "one passage": [word(60) + passage + word(60), (left + passage + right) * 3, word(20) + passage, (right + passage + left) * 2],
        "random": ["".join(("xy" * 30, "z" * 70, passage, left + right, left)[k] for k in rng.integers(0, 5, 8)) for _ in range(30)],
    }[kind]
    own = {}
    for i, t in enumerate(texts):
        for s in range(len(t) - 49):
            own.setdefault(t[s : s + 50], i)
    rows = {r["doc_id"]: r for r in repeated_passages.report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(2)).collect()}
    for i, t in enumerate(texts):
        gone = np.zeros(len(t), bool)
        for s in range(len(t) - 49):
            if own[t[s : s + 50]] < i:
                gone[s : s + 50] = True
        kept = "".join(c for c, g in zip(t, gone) if not g)
        assert (rows[i]["n_removed"], rows[i]["kept_sha256"]) == (int(gone.sum()), hashlib.sha256(kept.encode()).hexdigest())


def test_suffix_sort():
    rng = np.random.default_rng(0)
    data = rng.integers(0, 2, 3000).astype(np.uint8)
    at = rng.permutation(2900)[:1500]
    got = repeated_passages.suffix_sort(data, at, 50)
    raw = data.tobytes()
    assert [raw[i : i + 50] for i in got] == sorted(raw[i : i + 50] for i in at)


def test_vector_search(spark):
    rng = np.random.default_rng(1)
    x = rng.standard_normal((400, 8))
    x[50:80] = x[50]  # a hot vector
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(400, None), (401, [0.0] * 8), (402, [float("nan")] * 8), (403, [None] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("score", F.lit("clash"))
    got = vector_search.search(df, df.filter("vec_id % 20 = 0"), visit=10_000).toPandas()
    for q, g in got.groupby("query_id"):
        s = x @ x[q]
        order = [i for i in np.lexsort((np.arange(400), -np.round(s, 12))) if i != q][:20]
        g = g.sort_values("rank")
        assert g["rank"].tolist() == list(range(1, 21)) and g.vec_id.tolist() == order
    assert set(got.query_id) == set(range(0, 400, 20))
    few = df.filter("vec_id in (0, 20, 3)")
    assert vector_search.search(few, few.filter("vec_id % 20 = 0")).count() == 4
    assert vector_search.search(df.filter("vec_id < 0"), df).count() == 0


def test_warc(spark):
    html = ["<p>a</p>", "<p>b</p>", "<p>a</p>", None, "", "é" * 300_000, "<p>a</p>"]
    df = spark.createDataFrame([(i, f"http://x.org/{i} y" if i % 2 else None, h, 1) for i, h in enumerate(html)], "page_id long, url string, html string, refers_to int")
    first = {}
    for i, h in enumerate(html):
        first.setdefault(h or "", i)
    for r in warc.round_trip(df).collect():
        b = (html[r["page_id"]] or "").encode()
        lead = first[html[r["page_id"]] or ""]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(b), base64.b32encode(hashlib.sha1(b).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if lead == r["page_id"] else ("revisit", lead))
    assert warc.round_trip(df.filter("page_id < 0")).count() == 0


def test_warc_stream():
    data = [warc.record(i, None, bytes([65 + i]) * n, None) for i, n in enumerate((0, 10, 70_000))]
    packed = zlib.compressobj(9, zlib.DEFLATED, 31)
    whole = packed.compress(b"".join(data)) + packed.flush()
    feed = iter([whole[i : i + 97] for i in range(0, len(whole), 97)])
    assert list(warc.records(warc.inflate(lambda n: next(feed, b""), 50))) == data
    with pytest.raises(ValueError):
        list(warc.records(iter([data[0], data[1][:-3]])))


def test_language_id(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    model = language_id.fit(docs.filter("doc_id % 4 <> 2"))
    rows = language_id.predict(docs.filter("doc_id % 4 = 2"), model).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in rows) >= 0.95 * len(rows)
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "12 !!"), (4, "мир")], "doc_id long, text string")
    got = {r["doc_id"]: r for r in language_id.predict(odd, model, with_spans=True).collect()}
    assert [got[i]["lang_pred"] for i in (1, 2, 3)] == ["und"] * 3 and got[4]["lang_pred"] in model.langs
    assert language_id.predict(odd, language_id.fit(odd.withColumn("lang", F.lit(None).cast("string")))).filter("lang_pred <> 'und'").count() == 0


def test_viterbi_brute_force():
    from itertools import product

    rng = np.random.default_rng(0)
    sizes = np.array([3, 0, 5, 1])
    s = rng.uniform(-3, 0, (sizes.sum(), 3))
    got, at = language_id.viterbi(s, sizes, 1.0), 0
    for n in sizes:
        if n:
            best = max(product(range(3), repeat=int(n)), key=lambda p: sum(s[at + i, x] for i, x in enumerate(p)) - sum(a != b for a, b in zip(p, p[1:])))
            assert got[at : at + n].tolist() == list(best)
        at += n
