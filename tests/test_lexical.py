"""Lexical EM by blocks: against plain sums, in pieces of any size, and without a table of cells on disk."""

import random
from collections import defaultdict

import pyarrow as pa
import pytest

from pairsieve.methods import align as A
from pairsieve.methods import lexical as LX


def sentences(n=60):
    r = random.Random(3)
    words = [f"w{min(int(r.expovariate(0.15)), 40)}" for _ in range(n * 9)]
    return [(i, words[9 * i : 9 * i + r.randint(1, 9)], [w.upper() for w in words[9 * i : 9 * i + r.randint(1, 9)]]) for i in range(n)]


def plain(rows, rounds, prune=0.0):
    p = None
    for _ in range(rounds):
        c, n = defaultdict(float), defaultdict(float)
        for _, s, t in rows:
            s = [*s, A.NULL]
            for y in t:
                z = sum(1.0 if p is None else p.get((x, y), 0.0) for x in s)
                for x in s:
                    w = 1.0 if p is None else p.get((x, y), 0.0)
                    if w:
                        c[x, y] += w / z
        for (x, _), v in c.items():
            n[x] += v
        p = {k: v / n[k[0]] for k, v in c.items() if v / n[k[0]] >= prune}
    return p


@pytest.mark.parametrize("prune", [0.0, 0.02])
def test_table_equals_plain_sums(spark, prune):
    rows = sentences()
    df = spark.createDataFrame(rows, "pair_id long, stok array<string>, ttok array<string>").repartition(3)
    for rounds in (1, 3):
        want = plain(rows, rounds, prune)
        got = {(r["s"], r["t"]): r["p"] for r in A.fit_lexical(df, rounds, prune=prune).collect()}
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)


@pytest.mark.parametrize("piece", [1, 40, 10**6])
def test_pieces_of_any_size(monkeypatch, piece):
    """Words that fill more than a piece go through in parts, with the same counts."""
    monkeypatch.setattr(LX, "PIECE", piece)
    rows = sentences()
    batch = pa.RecordBatch.from_pylist([{"pair_id": i, "stok": s, "ttok": t} for i, s, t in rows])

    class Frame:
        filter = select = lambda self, *a: self
        mapInArrow = lambda self, run, kind: list(run(iter([batch])))

    s, t = LX.Words(), LX.Words()
    block = LX.Block([b["blob"][0].as_py() for b in LX.pack(Frame(), 1)], s, t)
    sw, tw = list(s.at), list(t.at)
    import numpy as np

    norm = np.zeros(len(sw))
    for _, _, key, c in LX.estimates(block, [], len(sw), len(tw), 1, 0.0):
        np.add.at(norm, key // len(tw), c)
    second = {(sw[k // len(tw)], tw[k % len(tw)]): v for _, _, key, c in LX.estimates(block, [norm], len(sw), len(tw), 2, 0.0) for k, v in zip(key, c)}
    total = defaultdict(float)
    for (x, _), v in second.items():
        total[x] += v
    want = plain(rows, 2)
    assert second.keys() == want.keys() and all(abs(v / total[k[0]] - want[k]) < 1e-9 for k, v in second.items())


def test_score_and_translation_equal_those_from_the_table(spark):
    rows = sentences()
    df = spark.createDataFrame(rows, "pair_id long, stok array<string>, ttok array<string>").cache()
    other = spark.createDataFrame([(1, ["w0", "new"], ["W0", "W1", "NEW"]), (2, [], ["W2"]), (3, ["w1"], [])], "pair_id long, stok array<string>, ttok array<string>")
    model, table = A.Lexical(df, 2), A.fit_lexical(df, 2).cache()
    for pairs in (df, other):
        a, b = ({r["pair_id"]: r["score"] for r in x.collect()} for x in (model.score(pairs), A.score_lexical(pairs, table)))
        assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)
        x, y = ({r["pair_id"]: r["mt"] for r in A.translate_lexical(pairs, "pair_id", "stok", t, "mt").collect()} for t in (model.likeliest(), table.selectExpr("s", "t", "round(p, 12) AS p")))
        assert x == y


def test_cells_stay_off_the_disk(spark, monkeypatch):
    """What is written between rounds are packed sentences, a row a block and batch (before: a row a cell and round)."""
    from pairsieve.plans import staging

    staged = []

    def noted(df, label="stage"):
        staged.append(staging.stage(df, label))
        return staged[-1]

    monkeypatch.setattr(A, "stage", noted)
    monkeypatch.setattr(LX, "stage", noted)
    rows = sentences(200)
    A.fit_lexical(spark.createDataFrame(rows, "pair_id long, stok array<string>, ttok array<string>"), 3).count()
    assert 0 < sum(x.count() for x in staged) < len(rows)


def test_hmm_looks_cells_up_by_blocks(spark, monkeypatch):
    """Scores and links equal those over plain matrices; a row a target word meets in the pairs, not a row a cell (before: all cells were joined)."""
    import numpy as np

    rows = sentences()
    df = spark.createDataFrame(rows, "pair_id long, stok array<string>, ttok array<string>").repartition(3).cache()
    table, jumps = A.fit_hmm(df, A.fit_lexical(df, 2, prune=1e-4), 2)
    p = {(r["s"], r["t"]): r["p"] for r in table.collect()}
    grid = {i: np.array([[np.float32(p.get((x, y), 0.0)) for x in [*s, A.NULL]] for y in t], dtype=float) for i, s, t in rows}
    scores = {r["pair_id"]: r["score"] for r in A.score_hmm(df, table, jumps).collect()}
    links = {r["pair_id"]: [(x["i"], x["j"]) for x in r["links"]] for r in A.links(df, table, jumps).collect()}
    assert scores.keys() == links.keys() == {i for i, s, t in rows if s and t}
    for i in scores:
        assert abs(scores[i] - A.forward_backward(grid[i], jumps)[0] / len(grid[i])) < 1e-9
        assert links[i] == A.viterbi(grid[i], jumps)
    total = {}
    for (x, _), v in p.items():
        total[x] = total.get(x, 0.0) + v
    assert all(abs(v - 1) < 1e-9 for v in total.values())
    from pairsieve.methods.lexical import cells

    assert cells(df, table).count() == sum(len(set(t)) for _, s, t in rows)
