"""Worked examples and brute-force checks of the methods."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pairsieve.functions import text as T
from pairsieve.methods import align as A
from pairsieve.methods import frames as FR
from pairsieve.methods import lm as L
from pairsieve.methods import measure as M
from pairsieve.methods import overlap as O
from pairsieve.methods import prefilter as P
from pairsieve.methods import redundancy as N
from pairsieve.methods import select as S
from pairsieve.methods import sentvec as SV
from pairsieve.methods import vectors as V
from pairsieve.methods.combine import soft_threshold

VEC = {"a": (1.0, 0.0), "b": (0.0, 1.0), "c": (0.6, 0.8)}
IDF = {"a": 1.0, "b": 2.0, "c": 1.5}


def sides(e, f):
    e, f = e.split(), f.split()
    s = O.similarity(e, f, np.array([VEC[x] for x in e]), np.array([VEC[x] for x in f]))
    return s, np.array([IDF[x] for x in e]), np.array([IDF[x] for x in f])


@pytest.mark.parametrize("e,f,n,p,r", [("a b c", "a c b", 1, 1, 1), ("a b c", "a c b", 2, 0.830769, 0.85), ("a b", "c b", 1, 0.866667, 0.914286), ("a b", "c b", 2, 0.866667, 0.828571), ("a b c", "c c", 2, 0.815385, 0.9)])
def test_overlap_examples(e, f, n, p, r):
    assert O.overlap(*sides(e, f), n) == pytest.approx((p, r), abs=1e-6)


def test_overlap_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(30):
        e, f, n = rng.integers(1, 7), rng.integers(1, 7), int(rng.integers(1, 4))
        s, w = rng.uniform(-1, 1, (e, f)), rng.uniform(0.5, 3, e)
        k = min(n, e, f)
        top = bottom = 0.0
        for a in range(e - k + 1):
            weight = sum(w[a + i] for i in range(k))
            top += weight * max(sum(w[a + i] * s[a + i, b + i] for i in range(k)) / weight for b in range(f - k + 1))
            bottom += weight
        assert O.directional(s, w, n) == pytest.approx(top / bottom)
    assert O.directional(np.zeros((0, 3)), np.zeros(0), 2) == 0.0


FRAME = [((1, 2), {"ARG0": (0, 1), "ARG1": (2, 3)})]


def test_framed_examples():
    s, we, wf = sides("a b c", "a c b")
    assert FR.framed(s, we, wf, FRAME, FRAME) == pytest.approx((0.888889, 0.888889), abs=1e-6)
    short = [((1, 2), {"ARG0": (0, 1)})]
    assert FR.framed(s, we, wf, short, FRAME) == pytest.approx((0.96, 0.533333), abs=1e-6)
    assert FR.framed(s, we, wf, [], FRAME) == (0.0, 0.0)


def test_idf(spark):
    rows = spark.createDataFrame([(["x", "y", "z"],), (["x", "y"],), (["x", "x"],)], "tok array<string>")
    got = {r["token"]: r["idf"] for r in V.idf(rows).collect()}
    assert got["z"] == pytest.approx(1.693147, abs=1e-6) and got["y"] == pytest.approx(1.287682, abs=1e-6) and got["x"] == pytest.approx(1.0)
    assert V.unseen_idf(rows) == pytest.approx(2.386294, abs=1e-6)


def pairs(spark, rows):
    return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(rows)], "pair_id long, src string, tgt string")


def test_filter_examples(spark):
    ids = lambda df: sorted(r["pair_id"] for r in df.collect())
    assert ids(P.filter_numbers(pairs(spark, [("3 4 5", "3 4"), ("3 4", "3 9"), ("x", "7"), ("x", "y"), (None, "y")]))) == [0, 3]
    assert ids(P.dedup_masked(pairs(spark, [("mail x@a.org", "m"), ("mail y@b.org", "m")]))) == [0]
    assert ids(P.dedup_stripped(pairs(spark, [("page 12", "seite 12"), ("page 13", "seite 13")]))) == [0]
    assert ids(P.drop_identical_stripped(pairs(spark, [("12 - 13", "14"), ("a", "b")]))) == [1]
    assert ids(P.filter_length(pairs(spark, [("w " * 150, "x"), ("w " * 151, "x")]))) == [0]
    assert ids(P.initial_filter(pairs(spark, []))) == []


def test_dedups_share_one_exchange(spark):
    plan = P.initial_filter(pairs(spark, [("a", "b")])).toPandas  # noqa: F841
    text = P.initial_filter(spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet").selectExpr("item_id as pair_id", "text as src", "reverse(text) as tgt"))._jdf.queryExecution().executedPlan().toString()
    assert text.count("Exchange") == 1 and "CartesianProduct" not in text


def greedy(rows, n=2, least=1):
    seen, kept = set(), []
    for i, _, s in sorted(rows, key=lambda r: (-r[1], r[0])):
        w = s.split()
        g = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)}
        if len(g - seen) >= least:
            kept.append(i)
            seen |= g
    return sorted(kept)


def test_novelty(spark):
    rows = [(1, 0.9, "a b c"), (2, 0.9, "a b"), (3, 0.8, "b c a"), (4, 0.7, "c a b"), (5, 0.6, "d"), (6, 0.5, "b a")]
    df = spark.createDataFrame(rows, "pair_id long, score double, src string")
    assert sorted(r["pair_id"] for r in N.novelty_filter(df).collect()) == [1, 3, 6]
    rng = random.Random(5)
    many = [(i, rng.randrange(9) / 10, " ".join(rng.choice("abcdef") for _ in range(rng.randrange(1, 8)))) for i in range(60)]
    df = spark.createDataFrame(many, "pair_id long, score double, src string")
    for least in (1, 2):
        assert sorted(r["pair_id"] for r in N.novelty_filter(df, min_new=least).collect()) == greedy(many, 2, least)


def test_budget(spark):
    df = spark.createDataFrame([(1, 0.9, "a b c d"), (2, 0.8, "a b c d e"), (3, 0.7, "a b c"), (4, 0.6, "a")], "pair_id long, score double, tgt string")
    assert sorted(r["pair_id"] for r in S.by_budget(df, budget=10).collect()) == [1, 2]


def test_lexical_em(spark):
    p = spark.createDataFrame([(1, ["das", "haus"], ["the", "house"]), (2, ["das", "buch"], ["the", "book"])], "pair_id long, stok array<string>, ttok array<string>")
    one, two = ({(r["s"], r["t"]): r["p"] for r in A.fit_lexical(p, k, null=False).collect()} for k in (1, 2))
    assert one["das", "the"] == pytest.approx(0.5) and one["das", "book"] == pytest.approx(0.25)
    assert two["das", "the"] == pytest.approx(0.6) and two["haus", "house"] == pytest.approx(0.571429, abs=1e-6) and two["das", "book"] == pytest.approx(0.2)


def test_hmm_brute_force():
    rng = np.random.default_rng(1)
    jumps = A.Jumps(2, 0.3, np.array([0.1, 0.2, 0.4, 0.2, 0.1]))
    for lf, le in ((1, 2), (3, 2), (3, 3)):
        probs = rng.uniform(0.05, 1, (lf, le + 1))
        step, total = jumps.matrix(le), 0.0
        states = [(i, null) for i in range(le) for null in (False, True)]

        def walk(j, at, p):
            nonlocal total
            if j == lf:
                total += p
                return
            for i, null in states:
                move = ((jumps.p_null if null else 1 - jumps.p_null) / le) if j == 0 else (jumps.p_null * (i == at) if null else step[at, i])
                if move:
                    walk(j + 1, i, p * move * probs[j, le if null else i])

        walk(0, None, 1.0)
        assert A.forward_backward(probs, jumps)[0] == pytest.approx(math.log(total))


def test_language_model_sums_to_one(spark):
    s = spark.createDataFrame([(i, t.split()) for i, t in enumerate(["a b a c", "b a b", "c c a", "a b c"])], "id long, tok array<string>")
    m = L.fit(s, "tok", 2)
    d1 = {r["w"]: r["d"] for r in m.grams[0].collect()}
    assert sum(d1.values()) + m.unknown == pytest.approx(1)
    g = {r["ctx"]: r["g"] for r in m.contexts[0].collect()}
    d2 = {(r["ctx"], r["w"]): r["d"] for r in m.grams[1].collect()}
    for ctx in g:
        assert sum(d2.get((ctx, w), 0) + g[ctx] * d1[w] for w in d1) + g[ctx] * m.unknown == pytest.approx(1)


def test_small_measures(spark):
    long = spark.createDataFrame([(i, "f", 1 - i / 10, t) for i, t in enumerate([True, False, True, True, False])], "pair_id long, feature string, score double, is_parallel boolean")
    assert M.precision_at_k(long).first()["precision"] == pytest.approx(0.666667)
    row = spark.createDataFrame([("the cat sat on the mat".split(), "the cat is on the mat".split())], "h array<string>, r array<string>")
    assert M.bleu(row, [], "h", "r", 2).first()["bleu"] == pytest.approx(70.7107, abs=1e-3)
    assert M.bleu(row, [], "h", "r", 4).first()["bleu"] == 0
    p = spark.createDataFrame([(20.0, 50.0)], "a double, b double")
    assert p.select(L.ratio("a", "b")).first()[0] == pytest.approx(0.4)
    z = SV.mahalanobis(spark.createDataFrame([([2.0, 3.0],)], "z array<double>"), "z", (np.zeros(2), np.diag([0.5, 1 / 3])))
    assert z.first()["distance"] == pytest.approx(1.414214, abs=1e-6)
    assert soft_threshold(np.array([0.8, -0.8, 0.1]), 0.3) == pytest.approx([0.5, -0.5, 0])


def test_published_averages(spark):
    from pairsieve import published
    from pairsieve.methods import measure as M

    official = spark.createDataFrame(published.official_rows(), "system string, mt string, budget string, test_set string, split string, bleu double")
    got = {(r["system"], r["mt"], r["budget"]): r["average"] for r in M.averages(official).collect()}
    want = {("O+N", "smt", "10M"): 23.89, ("O+N", "smt", "100M"): 26.40, ("O+N", "nmt", "10M"): 27.41, ("O+N", "nmt", "100M"): 31.88, ("O+N", None, "10M"): 25.65, ("O+N", None, "100M"): 29.14, ("O+N", None, None): 27.39, ("O", None, None): 27.04}
    for k, v in want.items():
        assert got[k] == pytest.approx(v, abs=0.011)
    internal = spark.createDataFrame(published.internal_rows(), "system string, mt string, budget string, split string, bleu double")
    gains = spark.createDataFrame([("H", "H+N"), ("O", "O+N")], "first string, second string")
    gain = {(r["mt"], r["budget"]): r["difference"] for r in M.mean_difference(internal, gains).collect()}
    assert gain["smt", "10M"] == pytest.approx(1.6125) and gain["nmt", "10M"] == pytest.approx(2.44)


def test_tokens(spark):
    r = spark.createDataFrame([("Ab, cd12 é!",)], "x string").select(T.tokenize("x").alias("t"), F.size(T.ngrams(T.tokenize("x"), 9)).alias("n")).first()
    assert r["t"] == ["ab", ",", "cd", "12", "é", "!"] and r["n"] == 0


def test_passages_of_any_length_and_over_line_breaks(spark, tmp_path):
    from pairsieve import queries_score as Q

    d, rows = str(tmp_path), spark.read.parquet("/root/testdata/sf0.001/documents.parquet").filter("lang in ('de', 'en')").select("doc_id", "text", "lang", "source")
    one, two = "violet harbour lanterns", "amber mountain\nsilver gardens"
    texts = ["word " * 200 + one + " more" * 100, "first line\nan " + two + " end\nlast", "violet harbour lantern\nlanterns", "amber mountain silver gardens"]
    more = spark.createDataFrame([(10**6 + i, t, "fr", "s1") for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string")
    rows.unionByName(more).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(1, one), (2, two)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    base = 10**6 * 10**6
    got = {r["pair_id"] for r in Q._passages(spark, d, 2).filter("is_parallel").collect()}
    assert got == {10**12 + base, 2 * 10**12 + base + 10**6 + 1}
    top = Q.QUERIES["overlap_passages"](spark, d).first()
    assert (top["k"], top["precision"]) == (2, 1.0)


def test_both_proxies_and_all_systems(spark, monkeypatch):
    from inspect import signature

    from pairsieve import workloads as W

    asked, real = [], signature(W.cube)

    def cube(*a, **k):
        b = real.bind(*a, **k)
        b.apply_defaults()
        asked.append((set(b.arguments["names"]), set(b.arguments["kinds"])))

    monkeypatch.setattr(W, "cube", cube)
    monkeypatch.setattr(W.M, "ranks", lambda *a: None)
    for name in ("wl_mt_quality", "wl_official"):
        W.QUERIES[name](spark, "/root/testdata/sf0.001")
    assert asked == [({"Z", "H", "H+N", "O", "O+N", "R+N"}, {"lexical", "phrase"}), (set(W.SYSTEMS), {"lexical", "phrase"})]


def test_cube_of_both_proxies(spark, monkeypatch):
    from pairsieve import workloads as W

    d = "/root/testdata/sf0.001"
    few = W.Q.clean(spark, d).orderBy("pair_id").limit(12).withColumn("src", F.array_join("stok", " ")).withColumn("tgt", F.array_join("ttok", " "))
    monkeypatch.setattr(W, "system_scores", lambda s, d: few.withColumn("random", F.lit(0.5)))
    tests = few.select("pair_id", "stok", "ttok", F.lit("dev").alias("test_set"), F.lit("dev").alias("split"))
    got = {(r["mt"], r["budget"]): r["bleu"] for r in W.cube(spark, d, tests, ("Z",)).collect()}
    assert got.keys() == {(m, b) for m in ("lexical", "phrase") for b in W.BUDGETS} and None not in got.values()


def test_mixture_is_held_out_and_whole(spark, tmp_path, monkeypatch):
    from pairsieve import queries_score as Q

    texts = ["\n".join(f"line {i} {j} of some words here" for j in range(12)) for i in range(8)] + ["two words\n" + "long " * 90, "line 1 1 of some words here"]
    sources = [*(f"src{i}" for i in range(7)), None, "web", "src3"]
    spark.createDataFrame([(i, t, "en", x) for i, (t, x) in enumerate(zip(texts, sources))], "doc_id long, text string, lang string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    trained, dev = [], []
    monkeypatch.setattr(Q.L, "fit", lambda c, tok, order: trained.append((order, {(r["line_id"], tuple(r["tok"])) for r in c.collect()})))
    monkeypatch.setattr(Q.L, "mixture", lambda models, c, *a: dev.extend((r["line_id"], tuple(r["tok"])) for r in c.collect()) or [0.25] * 4)
    assert Q.QUERIES["lm_mixture"](spark, str(tmp_path)).count() == 4
    train = set().union(*(t for _, t in trained))
    assert [o for o, _ in trained] == [5] * 4 and sum(len(t) for _, t in trained) + len(dev) == 8 * 12 + 3
    assert dev and not {t for _, t in train} & {t for _, t in dev}
    assert {x for x, _ in train} | {x for x, _ in dev} == {i * 10**6 + j for i, t in enumerate(texts) for j in range(len(t.split("\n")))}


def test_synthetic_queries_are_not_sampled(spark, monkeypatch):
    from pairsieve import queries_score as Q

    few = spark.createDataFrame([(i, [f"a{i}", "b", "c", "d"], [f"x{i}", "y", "z", "v"]) for i in range(4_000)], "pair_id long, stok array<string>, ttok array<string>")
    made = few.select("pair_id", F.col("ttok").alias("translation"))
    pool = Q.pool(spark, "/root/testdata/sf0.001")
    monkeypatch.setattr(Q, "clean", lambda *a: few)
    monkeypatch.setattr(Q, "pool", lambda s, d: pool)
    monkeypatch.setattr(Q.A, "translate_lexical", lambda *a: made)
    monkeypatch.setattr(Q, "t_table", lambda *a: None)
    assert Q.QUERIES["synth_system_outputs"](spark, "uncut").count() == 2 * 4_000
    assert Q.QUERIES["synth_dev"](spark, "uncut").select("pair_id").distinct().count() == 4_000
    assert Q.QUERIES["synth_dev"](spark, "uncut").count() > 11_000 == Q.dev_set(spark, "uncut").count()
