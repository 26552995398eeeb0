"""What the third round's findings asked for."""

from pyspark.sql import functions as F


def test_combination_is_fitted_on_the_whole_development_set(spark, monkeypatch):
    """Folds' errors and weights come from all rows (before: from 11,000 of them)."""
    from pairsieve import queries_score as Q

    rows = spark.range(12_000).select(
        F.col("id").alias("pair_id"), F.array(F.lit("a")).alias("stok"), F.array(F.lit("b")).alias("ttok"), F.lit("none").alias("error_type"), F.lit("t").alias("side"),
        (F.col("id") % 10).cast("int").alias("fold"), (F.col("id") % 7 / 7).alias("target"),
    )
    seen = []
    columns = lambda s, d, r: seen.append(r.count()) or r.withColumns({c: F.hash("pair_id", F.lit(c)) / 2.0**31 for c in Q.FEATURES})
    monkeypatch.setattr(Q, "memo", lambda s, key, build: build())
    monkeypatch.setattr(Q, "_dev_set", lambda s, d: rows)
    monkeypatch.setattr(Q, "features", columns)
    got = {r["penalty"]: r["mse"] for r in Q.QUERIES["combine_cv"](spark, "any").collect()}
    assert seen == [12_000] and len(got) == 4
    assert len(Q.QUERIES["combine_l1"](spark, "any").collect()) == len(Q.FEATURES) + 1 and seen == [12_000] * 2


def test_pairs_of_all_lengths_side_by_side():
    """Groups of pairs give what each gives by itself, equal paths included (before: Python went through each target word of each pair)."""
    import numpy as np

    from pairsieve.methods import align as A

    rng = np.random.default_rng(5)
    probs = []
    for k in range(150):
        p = (rng.random((rng.integers(1, 20), rng.integers(2, 25))) ** 6).astype(np.float32)
        probs.append(np.where(rng.random(p.shape) < (0.5 if k % 5 else 1), 0, p).astype(np.float32))
    w = rng.random(11)
    for jumps in (A.Jumps(), A.Jumps(5, 0.2, w / w.sum())):
        total, want, seen = np.zeros(11), np.zeros(11), set()
        for group in A.groups(((k, ["s"] * (p.shape[1] - 1), ["t"] * len(p), p) for k, p in enumerate(probs)), held=20_000, most=4_000):
            some = [x[3] for x in group]
            ll, post, moved = A.forward_backward_all(some, jumps)
            found = A.viterbi_all(some, jumps)
            total += moved
            for at, (k, _, _, p) in enumerate(group):
                seen.add(k)
                one, each, own = A.forward_backward(p.astype(float), jumps)
                want += own
                held = post[: len(p), at]
                assert abs(one - ll[at]) < 1e-9 * max(1, abs(one)) and found[at] == A.viterbi(p.astype(float), jumps)
                assert np.allclose(each[:, :-1], held[:, : p.shape[1] - 1], atol=1e-9) and np.allclose(each[:, -1], held[:, -1], atol=1e-9)
        assert seen == set(range(150)) and np.allclose(total, want)


def test_hmm_from_packed_counts(spark, monkeypatch):
    """A model trained from blocks equals one trained from a table of rows, and makes no such table itself (before: counts and tables were rows of words)."""
    import pytest

    from pairsieve.methods import align as A
    from tests.test_lexical import sentences

    df = spark.createDataFrame(sentences(), "pair_id long, stok array<string>, ttok array<string>").repartition(3).cache()
    table, jumps = A.fit_hmm(df, A.fit_lexical(df, 3, prune=1e-4), 2)
    monkeypatch.setattr(A.Lexical, "table", lambda self: pytest.fail("a row a cell"))
    model, moved = A.train_hmm(df, A.Lexical(df, 3, prune=1e-4, ids=True), 2)
    assert moved.w == pytest.approx(jumps.w)
    want = {(r["s"], r["t"]): r["p"] for r in table.collect()}
    assert {(r["s"], r["t"]): r["p"] for r in model.table().collect()} == pytest.approx(want)
    one, two = ({r["pair_id"]: r["score"] for r in A.score_hmm(df, m, moved).collect()} for m in (table, model))
    assert one == pytest.approx(two) and one
    one, two = ({r["pair_id"]: r["links"] for r in A.links(p, m, moved).collect()} for p, m in ((df, table), (None, model)))
    assert one == two and one


def test_links_grow_and_phrases_in_one_go():
    """The same links and phrases as by trying all of them at each step (before: quadratic time and worse)."""
    import random

    from pairsieve.methods import align as A

    def slow(a, b):
        now, union = a & b, a | b
        near = [(x, y) for x in (-1, 0, 1) for y in (-1, 0, 1) if x or y]
        while True:
            rows, cols = {i for i, _ in now}, {j for _, j in now}
            more = {(i, j) for i, j in {(i + x, j + y) for i, j in now for x, y in near} & (union - now) if i not in rows or j not in cols}
            if not more:
                break
            now.add(min(more))
        for pool in (a, b):
            for i, j in sorted(pool - now):
                if i not in {x for x, _ in now} and j not in {y for _, y in now}:
                    now.add((i, j))
        return now

    def every(src, tgt, found, most):
        for a in range(len(src)):
            for b in range(a, min(a + most, len(src))):
                hit = [j for i, j in found if a <= i <= b]
                if hit and max(hit) - min(hit) < most and all(a <= i <= b for i, j in found if min(hit) <= j <= max(hit)):
                    yield " ".join(src[a : b + 1]), " ".join(tgt[min(hit) : max(hit) + 1])

    rng = random.Random(3)
    for _ in range(400):
        n, m = rng.randrange(1, 12), rng.randrange(1, 12)
        a, b = ({(rng.randrange(n), rng.randrange(m)) for _ in range(rng.randrange(0, 15))} for _ in "ab")
        assert A.grow(set(a), set(b)) == slow(set(a), set(b))
        src, tgt = [f"s{i}" for i in range(n)], [f"t{i}" for i in range(m)]
        assert A.phrases_of(src, tgt, a, 4) == list(every(src, tgt, a, 4))


def test_phrases_are_counted_in_one_exchange(spark):
    """Counts and their sums by source phrase share an exchange (before: a staged table and a join)."""
    from pairsieve.methods import align as A

    df = spark.createDataFrame([(1, ["a", "b"], ["x", "y"], [(0, 0), (1, 1)]), (2, ["a"], ["z"], [(0, 0)]), (3, ["a"], ["x"], [(0, 0)])], "pair_id long, stok array<string>, ttok array<string>, links array<struct<i:int,j:int>>")
    got = A.extract_phrases(df.drop("links"), df.select("pair_id", "links"))
    assert {(r["s"], r["t"]): (r["n"], round(r["p"], 6)) for r in got.collect()} == {("a", "x"): (2, 0.666667), ("a", "z"): (1, 0.333333), ("b", "y"): (1, 1.0), ("a b", "x y"): (1, 1.0)}
    plan = got._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1]
    assert plan.count("hashpartitioning(s#") == 1


def test_languages_are_found_without_an_exchange(spark, monkeypatch):
    """Rows are looked up where they lie, as joins would (before: trigrams of all lines and the pairs themselves went through exchanges)."""
    from pairsieve.methods import langid as LI

    lines = spark.createDataFrame([("der Hund läuft", "de"), ("the dog runs", "en"), ("", "en"), ("3!", "de"), ("le chien 𐐀𐐁 court", None), (None, "de")], "line string, lang string").repartition(2)
    model = LI.train(lines)
    n = {(r["gram"], r["lang"]) for r in model.collect()}
    assert ("  ", "en") in n and ("   ", "de") in n and ("der", "de") in n
    pairs = spark.createDataFrame([(1, "der Hund", "the dog"), (2, "the dog runs", "the dog"), (3, "", None), (4, "xyzq", "der Hund läuft"), (5, "7", "dog")], "pair_id long, src string, tgt string")
    flags, found = LI.with_language(pairs, model), LI.detect(pairs, "pair_id", "src", model)
    assert "Exchange" not in flags._jdf.queryExecution().executedPlan().toString()
    one = sorted(map(tuple, flags.collect()), key=str), sorted(map(tuple, found.collect()))
    monkeypatch.setattr(LI, "MOST_SENT", 0)
    assert one == (sorted(map(tuple, LI.with_language(pairs, model).collect()), key=str), sorted(map(tuple, LI.detect(pairs, "pair_id", "src", model).collect())))
    assert [x[-1] for x in one[0]] == [True, False, False, False, True]


def test_vectors_of_one_context_take_a_bit_a_number(spark):
    """300 numbers of 1 or -1 are 39 bytes (before: 301, and 2,400 in the staged table), and means are the same."""
    import numpy as np

    from pairsieve.methods import sentvec as SV

    rng = np.random.default_rng(1)
    vecs = {"one": rng.choice([-1.0, 1.0], 300), "two": rng.choice([-2.0, 0.0, 2.0], 300), "many": rng.integers(-900, 900, 300).astype(float), "half": rng.random(300)}
    df = spark.createDataFrame([(k, "s", v.tolist()) for k, v in vecs.items()], "token string, lang string, vec array<double>")
    held = SV.packed(df, "lang")
    assert {r["token"]: (r["lang"], len(r["vec"])) for r in held.collect()} == {"one": ("s", 39), "two": ("s", 301), "many": ("s", 601), "half": ("s", 2401)}
    rows = spark.createDataFrame([(1, ["one", "two", "none"]), (2, ["many", "half", "one", "one"]), (3, ["none"])], "pair_id long, stok array<string>")
    got = {r["pair_id"]: r["vec"] for r in SV.embed(rows, "pair_id", "stok", held, 300).collect()}
    assert np.allclose(got[1], (vecs["one"] + vecs["two"]) / 2) and np.allclose(got[2], (vecs["many"] + vecs["half"] + 2 * vecs["one"]) / 4) and got[3] is None
