"""What the second round's findings asked for."""

import pytest

from pairsieve import registry
from tests.conftest import SF
from tests.harness import compare

MEASURES = ("measure_averages", "measure_ranks", "measure_novelty_gain", "measure_regression_loss")


@pytest.mark.parametrize("name", MEASURES)
def test_measures_read_a_given_table(spark, con, name):
    """Before, their cubes were printed values that no task read."""
    df = registry.QUERIES[name](spark, SF)
    assert any(f.endswith("orders.parquet") for f in df.inputFiles()) and df.count() > 0
    assert compare(df, con, registry.SQL[name]) == ""


def test_ngrams_evaluate_their_tokens_once_a_row(spark):
    """Before, a line was cut into tokens anew for each of its n-grams: long lines took quadratic time."""
    from pyspark.sql import functions as F

    from pairsieve.functions.text import ngrams

    rows = spark.createDataFrame([("a b c d",), ("a",), ("",), (None,)], "x string")
    plan = rows.select(ngrams(F.split("x", " "), 2).alias("g"))
    assert [r["g"] for r in plan.collect()] == [["a b", "b c", "c d"], [], [], []]
    assert plan._jdf.queryExecution().analyzed().toString().count("split(") == 1


def test_novelty_in_order_of_arrival(spark, monkeypatch):
    """In one batch the first pair of each bigram by pair_id passes (before: Python state by buckets, in whatever order rows lay there)."""
    from pyspark.sql import functions as F

    from pairsieve.functions.text import ngrams, tokenize
    from pairsieve.sources import corpora as C
    from pairsieve.streaming import pairs as ST

    whole = ST.as_stream
    pairs = C.lag_pairs(spark, SF)
    rows = {r["pair_id"]: set(r["g"]) for r in pairs.select("pair_id", ngrams(tokenize("src"), 2).alias("g")).collect()}
    first, every = {}, set().union(*rows.values())
    for i in sorted(rows):
        for g in rows[i]:
            first.setdefault(g, i)
    monkeypatch.setattr(ST, "as_stream", lambda df, files=4: whole(df.coalesce(1).sortWithinPartitions(F.desc("pair_id")), 1))
    assert sorted(r["pair_id"] for r in ST.stream_novelty_arrival(spark, SF).collect()) == sorted(set(first.values()))
    monkeypatch.undo()
    got = [r["pair_id"] for r in ST.stream_novelty_arrival(spark, SF).collect()]  # two batches
    assert len(got) == len(set(got)) and set().union(*(rows[i] for i in got)) == every


def test_wide_sentence_vectors_travel_as_bytes(spark, monkeypatch):
    """Means of 100 dimensions equal those of plain columns, and no row of 100 doubles goes through an exchange (before: one per unit and pair)."""
    from pairsieve.methods import sentvec as SV
    from pairsieve.methods import vectors as V

    rows = [(i, [f"w{(i * k) % 7}" for k in range(1, 6)], [f"v{(i + k) % 5}" for k in range(4)]) for i in range(300)] + [(900, ["none"], [])]
    df = spark.createDataFrame(rows[:-1], "pair_id long, stok array<string>, ttok array<string>")
    new = spark.createDataFrame(rows, df.schema)
    vecs = V.random_index_cross(df, 100).filter("lang = 's'").cache()
    wide = SV.embed(new, "pair_id", "stok", vecs, 100)
    plan = wide._jdf.queryExecution().executedPlan().toString()
    assert "m99" not in plan
    got = {r["pair_id"]: r["vec"] for r in wide.collect()}
    monkeypatch.setattr(SV, "WIDE", 1000)
    want = {r["pair_id"]: r["vec"] for r in SV.embed(new, "pair_id", "stok", vecs, 100).collect()}
    assert got.keys() == want.keys() and got[900] is None and want[900] is None
    assert all(max(abs(x - y) for x, y in zip(got[k], want[k])) < 1e-9 for k in got if k != 900)


def test_regression_takes_one_pass(spark):
    """Cross-validation reads its rows twice (least values, moments), and errors are those of fits fold by fold (before: some hundred jobs)."""
    import numpy as np

    from pairsieve.methods import combine as R

    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 3)) * [1, 5, 0.1] + [0, -8, 2]
    x = np.column_stack([x, np.full(400, 3.0)])
    y = x[:, 0] - 0.3 * x[:, 1] + rng.normal(size=400)
    df = spark.createDataFrame([(*map(float, r), float(t), i % 10) for i, (r, t) in enumerate(zip(x, y))], "a double, b double, c double, d double, target double, fold int").repartition(3)
    spark.sparkContext.setJobGroup("regression", "")
    got = R.cross_validate(df, list("abcd"), (0.0, 0.1))
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup("regression")) <= 8
    spark.sparkContext.setJobGroup("other", "")
    errors = []
    for k in range(10):
        held = np.arange(400) % 10 == k
        z = np.column_stack([np.ones(400), x[:, :3]])
        w = np.linalg.lstsq(z[~held], y[~held], rcond=None)[0]
        errors.append(np.mean((y[held] - z[held] @ w) ** 2))
    assert got[0] == (0.0, pytest.approx(np.mean(errors))) and got[1][0] == 0.1
    w = R.fit_l1(df, list("abcd"), 0.1)
    z = (x[:, :3] - x[:, :3].mean(axis=0)) / x[:, :3].std(axis=0)
    b = np.array([w[c] for c in "abc"]) * x[:, :3].std(axis=0)
    slope = z.T @ (z @ b - (y - y.mean())) / 400  # at the least, -0.1 times the sign of a weight, or within 0.1 at 0
    assert w["d"] == 0 and all(abs(s + 0.1 * np.sign(v)) < 1e-8 if v else abs(s) <= 0.1 for s, v in zip(slope, b))
    assert R.refit_subset(df, list("abcd"), 0.1).keys() <= w.keys()


def test_models_of_the_features_are_made_once(spark, monkeypatch):
    """One lexical table serves four, three and one rounds (before: a table for each), and system outputs alone build no development set."""
    from pairsieve import queries_score as Q

    made = []
    init = Q.A.Lexical.__init__
    monkeypatch.setattr(Q.A.Lexical, "__init__", lambda self, pairs, rounds, *a: made.append(rounds) or init(self, pairs, rounds, *a))
    monkeypatch.setattr(Q.Y, "build_dev", lambda *a, **k: pytest.fail("the whole development set"))
    held = {}
    monkeypatch.setattr(Q, "memo", lambda s, key, build: held[key] if key in held else held.setdefault(key, build()))
    assert Q.QUERIES["synth_system_outputs"](spark, SF).count() > 0
    rows = Q.clean(spark, SF, "dev").limit(20)
    first, own = {r["pair_id"]: r["score"] for r in Q.lexical(spark, SF).score(rows, rounds=3).collect()}, made[:]
    assert own == [4]
    again = {r["pair_id"]: r["score"] for r in Q.A.Lexical(Q.clean(spark, SF), 3).score(rows).collect()}
    assert first == pytest.approx(again)


def test_word_tables_become_arrays(spark):
    """Words without a weight or a vector are kept (before: the driver held an object for each word and vector)."""
    import numpy as np

    from pairsieve.methods import overlap as O

    rows = spark.createDataFrame([("a", 1.5, [1.0, 2.0]), ("b", None, [3.0, 4.0]), ("c", 2.0, None)], "token string, idf double, vec array<double>").repartition(2)
    lexicon = O.Lexicon(rows.toArrow())
    tokens, w, v = lexicon.side(["c", "x", "a", "b"], 9.0)
    assert tokens == ["c", "x", "a", "b"] and w.tolist() == [2.0, 9.0, 1.5, 9.0] and np.array_equal(v, [[0, 0], [0, 0], [1, 2], [3, 4]])
    assert O.Lexicon(rows.filter("vec is null").toArrow()).vec.shape == (2, 1)


@pytest.mark.parametrize("few", (0, 25, 2_000_000))
def test_several_new_ngrams_in_few_rounds(spark, monkeypatch, few):
    """Pairs that hang on one another in a chain are settled by one task (before: a round of joins for each link); rounds give the same."""
    import random

    from pairsieve.methods import redundancy as N
    from tests.test_methods import greedy

    monkeypatch.setattr(N, "FEW", few)
    rng = random.Random(7)
    many = [(i, rng.randrange(40) / 40, " ".join(rng.choice("abcdefgh") for _ in range(rng.randrange(0, 12)))) for i in range(120)]
    df = spark.createDataFrame(many, "pair_id long, score double, src string")
    assert sorted(r["pair_id"] for r in N.novelty_filter(df, min_new=3).collect()) == greedy(many, 2, 3)
    if few < 100:
        return
    word = lambda i: f"{chr(97 + i)}x {chr(97 + i)}y"
    chain = [(i, -float(i), f"{word(i)} {word(i + 1)}") for i in range(24)]  # every other one stays
    staged, stage = [], N.stage
    monkeypatch.setattr(N, "stage", lambda df, label="": staged.append(label) or stage(df, label))
    df = spark.createDataFrame(chain, "pair_id long, score double, src string")
    assert sorted(r["pair_id"] for r in N.novelty_filter(df, min_new=3).collect()) == greedy(chain, 2, 3) == list(range(0, 24, 2))
    assert len(staged) <= 5


def test_scale_sweep_filters_once_a_share(spark, monkeypatch):
    """Its initial filter ran twice a share, once for the measure and once for the methods after it."""
    from pairsieve import workloads as W

    runs, P = [], W.P.initial_filter
    stage = W.stage
    monkeypatch.setattr(W, "stage", lambda df, label="stage": runs.append((label, df.count())) or stage(df, label))
    counted = []
    monkeypatch.setattr(W.P, "initial_filter", lambda *a, **k: counted.append(1) or P(*a, **k))
    got = {(r["share"], r["method"]): (r["pairs"], r["kept"]) for r in W.QUERIES["wl_scale_sweep"](spark, SF).collect()}
    assert len(got) == 9 and len(counted) == 3
    assert [x for x, _ in runs] == ["pairs", "part", "scored", "part", "scored", "scored"]
    assert [n for x, n in runs if x == "scored"] == [got[s, "initial filter"][1] for s in (25, 50, 100)]
    assert got[100, "novelty filter"][1] == W.N.novelty_filter(W.S.random_score(P(W.C.lag_pairs(spark, SF), copies="many"))).count()


def test_mixture_holds_one_model_at_a_time(spark, tmp_path, monkeypatch):
    """Tables go when they have been used (before: counts, models and contexts of all orders and components stayed on disk), with the same weights."""
    import uuid

    import numpy as np

    from pairsieve.methods import lm as L
    from pairsieve.plans import staging

    lines = [[(i, [f"w{(i * j * (m + 2)) % (5 + m)}" for j in range(i % 6 + 1)]) for i in range(30)] for m in range(2)]
    dfs = [spark.createDataFrame(x, "line_id long, tok array<string>") for x in lines]
    dev = spark.createDataFrame([(100 + i, [f"w{(i * j) % 7}" for j in range(i % 5)] + ["new"] * (i % 2)) for i in range(20)], "line_id long, tok array<string>")
    p = np.array([[r["p"] for r in L.token_probabilities(dev, "line_id", "tok", L.fit(x, "tok", 4)).orderBy("id", "i").collect()] for x in dfs])
    want = np.array([0.5, 0.5])
    for _ in range(20):
        want = (want[:, None] * p / (want @ p)).mean(axis=1)
    monkeypatch.setattr(staging, "scratch", lambda s, label: f"{tmp_path}/kept/pairsieve-{label}-{uuid.uuid4().hex}")
    assert L.mixture([L.fit(x, "tok", 4) for x in dfs], dev, "line_id", "tok") == pytest.approx(want.tolist())
    assert len(list((tmp_path / "kept").iterdir())) == 1
