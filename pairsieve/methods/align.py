"""Word alignment: lexical EM as joins, an HMM by forward-backward in Arrow batches, links, symmetrising, phrases.

Pairs are (pair_id, stok, ttok). A table t holds (s, t, p): p of the target token given the source token, NULL being a source
token of its own. The HMM sees, per pair, the lexical probabilities that blocks of target words have looked up; no table is broadcast.
"""

from __future__ import annotations

import heapq
import pickle
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.methods.lexical import FLOOR, NULL, Lexical, Words, block_count, dealt, pack, pack_table, packed_cells, sent
from pairsieve.plans.staging import discard, stage


def swap(pairs: DataFrame) -> DataFrame:
    return pairs.select("pair_id", F.col("ttok").alias("stok"), F.col("stok").alias("ttok"))


def cooccurring(pairs: DataFrame, null: bool = True) -> DataFrame:
    """pair_id, s, cs, t, ct: types of both sides of each pair with their counts."""
    src = F.concat("stok", F.array(F.lit(NULL))) if null else F.col("stok")
    counted = lambda c, x, n: pairs.select("pair_id", F.explode(c).alias(x)).groupBy("pair_id", x).agg(F.count(F.lit(1)).alias(n))
    return counted(src, "s", "cs").join(counted(F.col("ttok"), "t", "ct"), "pair_id")


def fit_lexical(pairs: DataFrame, iters: int = 5, null: bool = True, prune: float = 0.0) -> DataFrame:
    """The table of lexical EM from a uniform start, made when it is read; who needs scores or likeliest words only takes them from ``Lexical``."""
    return Lexical(pairs, iters, null, prune).table()


def log_likelihood(pairs: DataFrame, table: DataFrame, null: bool = True) -> float:
    return score_lexical(pairs, table, null, mean=False).agg(F.sum("score")).first()[0] or 0.0


def score_lexical(pairs: DataFrame, table: DataFrame, null: bool = True, mean: bool = True) -> DataFrame:
    """pair_id, score: (mean) log-probability of target tokens, each given a source token drawn at random."""
    met = cooccurring(pairs, null).join(table, ["s", "t"], "left")
    size = F.size("stok") + int(null)
    per = met.groupBy("pair_id", "t").agg(F.sum(F.col("cs") * F.coalesce("p", F.lit(0.0))).alias("q"), F.max("ct").alias("ct"))
    per = per.join(pairs.select("pair_id", size.alias("le")), "pair_id").withColumn("l", F.col("ct") * F.log(F.greatest(F.col("q") / F.col("le"), F.lit(FLOOR))))
    got = F.sum("l") / F.sum("ct") if mean else F.sum("l")
    return per.groupBy("pair_id").agg(got.alias("score"))


def translate_lexical(sents: DataFrame, id_: str, tok: str, table: DataFrame, out: str = "translation") -> DataFrame:
    """``sents`` with ``out``: each token's likeliest partner (ties: the first by spelling), itself if it has none."""
    best = table.filter(F.col("s") != NULL).groupBy("s").agg(F.min(F.struct((-F.col("p")).alias("q"), F.col("t"))).alias("b")).select("s", F.col("b.t").alias("best"))
    each = sents.select(id_, F.posexplode(tok).alias("i", "s")).join(best, "s", "left")
    made = each.groupBy(id_).agg(F.transform(F.array_sort(F.collect_list(F.struct("i", F.coalesce("best", "s").alias("t")))), lambda x: x["t"]).alias(out))
    return sents.join(made, id_, "left")


def matrices(pairs: DataFrame, cells: DataFrame) -> DataFrame:
    """Rows of each pair one after another: its tokens first, then the rows of ``cells`` by the spelling of their target words; ``grids`` lays them out."""
    whole = pairs.filter("size(stok) > 0 and size(ttok) > 0")
    words = whole.select("pair_id", F.lit(None).cast("string").alias("t"), *[F.lit(None).cast("binary").alias(c) for c in ("held", "p")], "stok", "ttok")
    rows = cells.select("pair_id", "t", "held", "p", *[F.lit(None).cast("array<string>").alias(c) for c in ("stok", "ttok")])
    return words.unionByName(rows).repartition("pair_id").sortWithinPartitions("pair_id", "t")


def _bytes(col: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and bytes of a binary column."""
    col = col.combine_chunks()
    col = col.chunk(0) if isinstance(col, pa.ChunkedArray) else col
    _, ends, data = col.buffers()
    return np.frombuffer(ends, np.int32)[col.offset : col.offset + len(col) + 1], np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8)


Pair = tuple[int, list[str], list[str], np.ndarray]


def _grids(rows: pa.Table) -> Iterator[Pair]:
    ids = rows["pair_id"].to_numpy()
    starts = np.nonzero(np.r_[True, ids[1:] != ids[:-1]])[0]
    named = rows["t"].is_null().to_numpy()[starts]  # cells of pairs that lack a side have no such row
    (hold, bits), (at, prob) = _bytes(rows["held"]), _bytes(rows["p"])
    src, tgt = (rows[c].take(pa.array(starts)).to_pylist() for c in ("stok", "ttok"))
    for a, e, known, s, t in zip(starts, np.append(starts[1:], len(ids)), named, src, tgt):
        if not known:
            continue
        i, j = ({w: k for k, w in enumerate(sorted(v))} for v in ({*s, NULL}, set(t)))
        if len(j) != e - a - 1:
            raise ValueError(f"pair {ids[a]}: {e - a - 1} target words instead of {len(j)}")
        has = np.unpackbits(bits[hold[a + 1] : hold[e]].reshape(len(j), -1), axis=1, count=len(i)).astype(bool)
        grid = np.zeros(has.shape, np.float32)
        grid[has] = np.frombuffer(prob[at[a + 1] : at[e]].tobytes(), np.float32)
        yield int(ids[a]), s, t, grid[[j[w] for w in t]][:, [*(i[w] for w in s), i[NULL]]]


def grids(batches: Iterator[pa.RecordBatch]) -> Iterator[Pair]:
    """pair_id, source, target, and 32-bit probabilities by target position and source position (NULL last) of each pair of ``matrices``."""
    held = None
    for b in batches:
        if not b.num_rows:
            continue
        held = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
        ids = held["pair_id"].to_numpy()
        last = int(np.searchsorted(ids, ids[-1]))
        if last:
            yield from _grids(held.slice(0, last))
            held = held.slice(last)
    if held is not None:
        yield from _grids(held)


def groups(pairs: Iterator[Pair], held: int = 8_000_000, most: int = 400_000) -> Iterator[list[Pair]]:
    """Pairs of about the same lengths, the longest target first: ``held`` cells are sorted at once, a group has about ``most`` with its padding."""

    def cut(some: list[Pair]) -> Iterator[list[Pair]]:
        some.sort(key=lambda x: (-(x[3].shape[1] // 4), -len(x[3])))
        out: list[Pair] = []
        for x in some:
            wide = max((y[3].shape[1] for y in out[:1]), default=0) + 4
            if out and max(wide, x[3].shape[1]) * max(len(out[0][3]), len(x[3])) * (len(out) + 1) > most:
                yield sorted(out, key=lambda y: -len(y[3]))
                out = []
            out.append(x)
        if out:
            yield sorted(out, key=lambda y: -len(y[3]))

    some, n = [], 0
    for x in pairs:
        some.append(x)
        n += x[3].size
        if n > held:
            yield from cut(some)
            some, n = [], 0
    yield from cut(some)


class Jumps:
    """Jump widths -``most``..``most`` (longer ones share the ends), and the chance of NULL."""

    def __init__(self, most: int = 5, p_null: float = 0.2, weights: np.ndarray | None = None):
        self.most, self.p_null = most, p_null
        self.w = np.full(2 * most + 1, 1 / (2 * most + 1)) if weights is None else weights

    def matrix(self, le: int) -> np.ndarray:
        at = np.clip(np.arange(le)[None] - np.arange(le)[:, None], -self.most, self.most) + self.most
        m = self.w[at]
        return (1 - self.p_null) * m / m.sum(axis=1, keepdims=True)


def forward_backward(probs: np.ndarray, jumps: Jumps) -> tuple[float, np.ndarray, np.ndarray]:
    """Log-likelihood, posteriors (target x source, NULL last), and expected jumps. NULL keeps the last position.

    States are real positions and for each its NULL twin; both move on alike, so their sum is all that the next step needs.
    """
    lf, le = probs.shape[0], probs.shape[1] - 1
    step = jumps.matrix(le)
    emit = np.maximum(probs, FLOOR)
    real, null = emit[:, :le], emit[:, le] * jumps.p_null
    a, b, scale = np.empty((lf, le)), np.empty((lf, le)), np.empty(lf)
    for j in range(lf):
        if j:
            both = a[j - 1] + b[j - 1]
            x, y = (both @ step) * real[j], both * null[j]
        else:
            x, y = (1 - jumps.p_null) / le * real[0], np.full(le, null[0] / le)
        scale[j] = x.sum() + y.sum()
        a[j], b[j] = x / scale[j], y / scale[j]
    beta_a, beta_b, ahead = np.ones((lf, le)), np.ones((lf, le)), np.zeros((lf, le))
    for j in range(lf - 2, -1, -1):
        ahead[j] = real[j + 1] * beta_a[j + 1] / scale[j + 1]
        beta_a[j] = beta_b[j] = step @ ahead[j] + null[j + 1] / scale[j + 1] * beta_b[j + 1]
    hops = ((a + b).T @ ahead) * step
    post = np.concatenate([a * beta_a, (b * beta_b).sum(axis=1, keepdims=True)], axis=1)
    post /= post.sum(axis=1, keepdims=True)
    at = np.clip(np.arange(le)[None] - np.arange(le)[:, None], -jumps.most, jumps.most) + jumps.most
    moved = np.bincount(at.ravel(), weights=hops.ravel(), minlength=2 * jumps.most + 1)
    return float(np.log(scale).sum()), post, moved


def _padded(probs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Emissions by (target, pair, source), those of NULL by (target, pair), lengths of both sides, and how many pairs are that long."""
    lf, le = np.array([len(p) for p in probs]), np.array([p.shape[1] - 1 for p in probs])
    real, null = np.zeros((lf[0], len(probs), le.max())), np.zeros((lf[0], len(probs)))
    for k, p in enumerate(probs):
        p = np.maximum(p.astype(float), FLOOR)
        real[: lf[k], k, : le[k]], null[: lf[k], k] = p[:, :-1], p[:, -1]
    return real, null, lf, le, np.searchsorted(-lf, -np.arange(lf[0]), "left")


def forward_backward_all(probs: list[np.ndarray], jumps: Jumps) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``forward_backward`` of many pairs side by side, the longest target first: log-likelihoods, posteriors (target, pair, source, NULL last), sum of jumps.

    Jump widths are the same for all; only what a row of jumps adds up to depends on a pair's length, and that goes into the states.
    """
    real, null, lf, le, live = _padded(probs)
    null = null * jumps.p_null
    n_f, n, n_e = real.shape
    at = np.clip(np.arange(n_e)[None] - np.arange(n_e)[:, None], -jumps.most, jumps.most) + jumps.most
    step = jumps.w[at]
    share = np.zeros((n, n_e))
    for k in np.unique(le):
        share[le == k, :k] = (1 - jumps.p_null) / step[:k, :k].sum(axis=1)
    a, b, scale = np.zeros(real.shape), np.zeros(real.shape), np.ones((n_f, n))
    for j in range(n_f):
        m = live[j]
        if j:
            both = a[j - 1, :m] + b[j - 1, :m]
            x, y = ((both * share[:m]) @ step) * real[j, :m], both * null[j, :m, None]
        else:
            x, y = ((1 - jumps.p_null) / le)[:, None] * real[0], np.where(share > 0, (null[0] / le)[:, None], 0.0)
        scale[j, :m] = x.sum(axis=1) + y.sum(axis=1)
        a[j, :m], b[j, :m] = x / scale[j, :m, None], y / scale[j, :m, None]
    beta, ahead = np.ones(real.shape), np.zeros(real.shape)
    for j in range(n_f - 2, -1, -1):
        m = live[j + 1]
        ahead[j, :m] = real[j + 1, :m] * beta[j + 1, :m] / scale[j + 1, :m, None]
        beta[j, :m] = (ahead[j, :m] @ step.T) * share[:m] + (null[j + 1, :m] / scale[j + 1, :m])[:, None] * beta[j + 1, :m]
    hops = (((a + b) * share).reshape(-1, n_e).T @ ahead.reshape(-1, n_e)) * step
    post = np.concatenate([a * beta, (b * beta).sum(axis=2, keepdims=True)], axis=2)
    whole = post.sum(axis=2, keepdims=True)
    np.divide(post, whole, out=post, where=whole > 0)
    return np.log(scale).sum(axis=0), post, np.bincount(at.ravel(), weights=hops.ravel(), minlength=2 * jumps.most + 1)


def viterbi_all(probs: list[np.ndarray], jumps: Jumps) -> list[list[tuple[int, int]]]:
    """``viterbi`` of many pairs side by side, the longest target first, equal paths included.

    The best source of a long jump is a running maximum, so a step looks at each jump width once instead of at all pairs of states.
    """
    real, null, lf, le, live = _padded(probs)
    n_f, n, n_e = real.shape
    with np.errstate(divide="ignore"):
        real, null = np.log(real), np.log(null)
    most, here = jumps.most, np.arange(n_e)
    move = np.full((2 * most + 1, n, n_e), -np.inf)
    for size in np.unique(le):
        step = np.log(jumps.matrix(int(size)) + 1e-300)
        for d in range(-most, most + 1):
            i = np.arange(max(0, -d), min(size, size - d))
            move[d + most][np.ix_(le == size, i)] = step[i, i + d]
    stay = np.log(np.array([jumps.p_null]) + 1e-300)[0]
    first = lambda share: np.array([np.log(np.full(1, share / k))[0] for k in le])[:, None]
    now = np.stack([first(1 - jumps.p_null) + real[0], np.where(here < le[:, None], first(jumps.p_null) + null[0][:, None], -np.inf)])
    back = np.zeros((n_f, 2, n, n_e), np.int32)
    for j in range(1, n_f):
        m = live[j]
        s, mv = now[:, :m], move[:, :m]
        best, who = np.full(s.shape, -np.inf), np.zeros(s.shape, np.int32)
        if n_e > most:  # jumps of ``most`` and more from the left; the first of equal ones
            v = s[:, :, : n_e - most] + mv[2 * most][:, : n_e - most]
            top = np.maximum.accumulate(v, axis=2)
            new = np.concatenate([np.ones((*v.shape[:2], 1), bool), v[:, :, 1:] > top[:, :, :-1]], axis=2)
            best[:, :, most:], who[:, :, most:] = top, np.maximum.accumulate(np.where(new, here[: n_e - most], 0), axis=2)
        for d in range(most - 1, -most, -1):
            lo, hi = max(0, -d), min(n_e, n_e - d)
            if hi <= lo:
                continue
            v = s[:, :, lo:hi] + mv[d + most][:, lo:hi]
            wins = v > best[:, :, lo + d : hi + d]
            np.copyto(best[:, :, lo + d : hi + d], v, where=wins)
            np.copyto(who[:, :, lo + d : hi + d], here[lo:hi].astype(np.int32), where=wins)
        if n_e > most:
            v = (s[:, :, most:] + mv[0][:, most:])[:, :, ::-1]
            top = np.maximum.accumulate(v, axis=2)
            new = np.concatenate([np.ones((*v.shape[:2], 1), bool), v[:, :, 1:] >= top[:, :, :-1]], axis=2)
            i = np.minimum.accumulate(np.where(new, here[most:][::-1], n_e), axis=2)[:, :, ::-1]
            v = top[:, :, ::-1]
            wins = v > best[:, :, : n_e - most]
            np.copyto(best[:, :, : n_e - most], v, where=wins)
            np.copyto(who[:, :, : n_e - most], i.astype(np.int32), where=wins)
        other = best[1] > best[0]
        back[j, 0, :m] = np.where(other, who[1] + n_e, who[0])
        twin = s[1] + stay > s[0] + stay
        back[j, 1, :m] = np.where(twin, here + n_e, here)
        now[:, :m] = np.stack([np.where(other, best[1], best[0]) + real[j, :m], np.where(twin, s[1] + stay, s[0] + stay) + null[j, :m, None]])
    flat = now.transpose(1, 0, 2).reshape(n, 2 * n_e)
    at, each = flat.argmax(axis=1), np.arange(n)
    path = np.full((n_f, n), -1)
    for j in range(n_f - 1, -1, -1):
        m = live[j]
        path[j, :m] = np.where(at[:m] < n_e, at[:m], -1)
        if j:
            at[:m] = back[j, at[:m] // n_e, each[:m], at[:m] % n_e]
    return [[(int(i), j) for j, i in enumerate(path[: lf[k], k]) if i >= 0] for k in range(n)]


class Counted:
    """Expected links of a model's last round, packed by blocks of target words, with a norm a source word; and its packed training pairs."""

    def __init__(self, pairs: DataFrame, own: DataFrame, counts: DataFrame, blocks: int):
        self.pairs, self.own, self.blocks = pairs, own, blocks
        self.counts, self.norms = counts.filter("kind = 2").select("blk", "kind", "blob"), sent(counts.filter("kind = 3"), "c")

    def cells(self, pairs: DataFrame | None = None) -> DataFrame:
        """Cells of ``pairs``, or of the training pairs."""
        return packed_cells(self.own if pairs is None else pack(pairs, self.blocks, True, 1), self.counts, self.blocks, self.norms)

    def table(self) -> DataFrame:
        """s, t, p."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for x in b["blob"].to_pylist():
                    s, t, c, sw, tw = pickle.loads(pa.decompress(x[8:], int.from_bytes(x[:8], "little"), codec="zstd", asbytes=True))
                    yield pa.RecordBatch.from_arrays([pa.array(sw, pa.string()).take(pa.array(s)), pa.array(tw, pa.string()).take(pa.array(t)), pa.array(c)], names=["s", "t", "c"])

        real = self.counts.mapInArrow(run, "s string, t string, c double").groupBy("s", "t").agg(F.sum("c").alias("c"))
        real = stage(real, "hmm-counts")
        return real.join(real.groupBy("s").agg(F.sum("c").alias("n")), "s").select("s", "t", (F.col("c") / F.col("n")).alias("p"))


def fit_hmm(pairs: DataFrame, table: DataFrame, iters: int = 3, most: int = 5, p_null: float = 0.2) -> tuple[DataFrame, Jumps]:
    """The table (s, t, p) of ``train_hmm``, and its jumps."""
    model, jumps = train_hmm(pairs, table, iters, most, p_null)
    return stage(model.table(), "hmm-table"), jumps


def train_hmm(pairs: DataFrame, table: DataFrame | Lexical, iters: int = 3, most: int = 5, p_null: float = 0.2) -> tuple[Counted, Jumps]:
    """EM from a lexical table, or from a ``Lexical`` of the same pairs with their ids: the E-step in Arrow batches, whose expected links go
    packed to the blocks of their target words; the M-step is a sum in each block, norms, and 2 * most + 1 numbers of jumps."""
    pairs = stage(pairs.filter("size(stok) > 0 and size(ttok) > 0").select("pair_id", "stok", "ttok"), "hmm-pairs")
    jumps, model = Jumps(most, p_null), None
    if isinstance(table, Lexical):
        blocks, own, cells = table.blocks, table.packed, table.cells()
    else:
        blocks = block_count(pairs)
        own = stage(pack(pairs, blocks, True, 1), "packed")
        cells = packed_cells(own, pack_table(table, blocks), blocks)
    counts = None
    for _ in range(iters):
        now = jumps

        def run(batches: Iterator[pa.RecordBatch], now: Jumps = now) -> Iterator[pa.RecordBatch]:
            total, norms = np.zeros(2 * now.most + 1), Counter()
            names = ["blk", "kind", "blob", "s", "c"]

            def named(kind: int, s: list[str], c: np.ndarray) -> pa.RecordBatch:
                n = len(s)
                return pa.RecordBatch.from_arrays([pa.nulls(n, pa.int32()), pa.array([kind] * n, pa.int32()), pa.nulls(n, pa.binary()), pa.array(s, pa.string()), pa.array(c, pa.float64())], names=names)

            def summed(s: Words, t: Words, parts: list) -> Iterator[pa.RecordBatch]:
                key, at = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True)
                c = np.bincount(at, weights=np.concatenate([x for _, x in parts]))
                sid, tid, swords = key >> 32, key & 0xFFFFFFFF, list(s.at)
                for w, n in zip(swords, np.bincount(sid, weights=c, minlength=len(swords)).tolist()):
                    norms[w] += n
                for k, blob in dealt(sid, tid, c, swords, list(t.at), blocks):
                    yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([2], pa.int32()), pa.array([blob], pa.binary()), pa.nulls(1, pa.string()), pa.nulls(1, pa.float64())], names=names)

            s, t, parts, held = Words(), Words(), [], 0
            for group in groups(grids(batches)):
                _, post, moved = forward_backward_all([x[3] for x in group], now)
                total += moved
                n_f, n, n_e = post.shape
                sid, tid = np.zeros((n, n_e), np.int64), np.zeros((n, n_f), np.int64)
                for k, (_, src, tgt, _) in enumerate(group):
                    sid[k, : len(src)], sid[k, -1], tid[k, : len(tgt)] = s.add(src), s.add([NULL])[0], t.add(tgt)
                j, k, i = np.nonzero(post > 1e-6)
                on = j < np.array([len(x[2]) for x in group])[k]
                j, k, i = j[on], k[on], i[on]
                parts.append((sid[k, i] << 32 | tid[k, j], post[j, k, i]))
                held += len(i)
                if held > 4_000_000:
                    yield from summed(s, t, parts)
                    s, t, parts, held = Words(), Words(), [], 0
            if parts:
                yield from summed(s, t, parts)
            yield named(3, list(norms), np.array(list(norms.values()), dtype=float))
            yield named(4, [str(k - now.most) for k in range(len(total))], total)

        made = stage(matrices(pairs, cells).mapInArrow(run, "blk int, kind int, blob binary, s string, c double"), "hmm-counts")
        if counts is not None:
            discard(counts)
        counts = made
        w = np.full(2 * most + 1, 1e-3)
        for r in counts.filter("kind = 4").groupBy("s").agg(F.sum("c").alias("c")).collect():
            w[int(r["s"]) + most] += r["c"]
        jumps = Jumps(most, p_null, w / w.sum())
        model = Counted(pairs, own, counts, blocks)
        cells = model.cells()
    return model, jumps


def _cells_of(pairs: DataFrame | None, table: DataFrame | Counted) -> DataFrame:
    """``matrices`` of ``pairs``, or of the pairs that a model was trained on."""
    if isinstance(table, Counted):
        return matrices(table.pairs if pairs is None else pairs, table.cells(pairs))
    blocks = block_count(pairs)
    return matrices(pairs, packed_cells(pack(pairs, blocks, True, 1), pack_table(table, blocks), blocks))


def score_hmm(pairs: DataFrame, table: DataFrame | Counted, jumps: Jumps) -> DataFrame:
    """pair_id, score: log-probability of the target given the source, per target token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in groups(grids(batches)):
            got = forward_backward_all([x[3] for x in group], jumps)[0] / [len(x[2]) for x in group]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in group], pa.int64()), pa.array(got, pa.float64())], names=["pair_id", "score"])

    return _cells_of(pairs, table).mapInArrow(run, "pair_id long, score double")


def viterbi(probs: np.ndarray, jumps: Jumps) -> list[tuple[int, int]]:
    """Links (source, target) of the best path."""
    lf, le = probs.shape[0], probs.shape[1] - 1
    step = jumps.matrix(le)
    trans = np.log(np.block([[step, jumps.p_null * np.eye(le)], [step, jumps.p_null * np.eye(le)]]) + 1e-300)
    emit = np.log(np.maximum(np.concatenate([probs[:, :le], np.repeat(probs[:, le:], le, axis=1)], axis=1), FLOOR))
    best = np.log(np.concatenate([np.full(le, (1 - jumps.p_null) / le), np.full(le, jumps.p_null / le)])) + emit[0]
    back = []
    for j in range(1, lf):
        all_ = best[:, None] + trans
        back.append(all_.argmax(axis=0))
        best = all_.max(axis=0) + emit[j]
    at, out = int(best.argmax()), []
    for j in range(lf - 1, -1, -1):
        if at < le:
            out.append((at, j))
        if j:
            at = int(back[j - 1][at])
    return out[::-1]


def links(pairs: DataFrame | None, table: DataFrame | Counted, jumps: Jumps, turned: bool = False) -> DataFrame:
    """pair_id, links: array of (i, j), i in the source; of the training pairs without ``pairs``; ``turned`` for a model of the other direction (pairs were swapped)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("i", pa.int32()), ("j", pa.int32())]))
        for group in groups(grids(batches)):
            got = [[{"i": b if turned else a, "j": a if turned else b} for a, b in x] for x in viterbi_all([x[3] for x in group], jumps)]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in group], pa.int64()), pa.array(got, kind)], names=["pair_id", "links"])

    return _cells_of(pairs, table).mapInArrow(run, "pair_id long, links array<struct<i:int,j:int>>")


def grow(a: set, b: set) -> set:
    """Intersection, grown by union links next to it that bring a new word, then by any that bring a new word (of both sides first).

    A link next to the alignment stays so, and one without a new word never brings one: each is looked at once, the least first.
    """
    now, union = a & b, a | b
    rows, cols = {i for i, _ in now}, {j for _, j in now}
    near = [(x, y) for x in (-1, 0, 1) for y in (-1, 0, 1) if x or y]
    open_ = list({(i + x, j + y) for i, j in now for x, y in near} & (union - now))
    heapq.heapify(open_)
    seen = now | set(open_)
    while open_:
        i, j = heapq.heappop(open_)
        if i in rows and j in cols:
            continue
        now.add((i, j))
        rows.add(i)
        cols.add(j)
        for x, y in near:
            if (k := (i + x, j + y)) in union and k not in seen:
                seen.add(k)
                heapq.heappush(open_, k)
    for pool in (a, b):
        for i, j in sorted(pool - now):
            if i not in rows and j not in cols:
                now.add((i, j))
                rows.add(i)
                cols.add(j)
    return now


def symmetrize(a: DataFrame, b: DataFrame, method: str = "grow") -> DataFrame:
    """pair_id, links of both directions combined: intersection, union or grow (with its final steps)."""
    both = a.join(b.withColumnRenamed("links", "other"), "pair_id")
    if method == "intersection":
        return both.select("pair_id", F.array_sort(F.array_intersect("links", "other")).alias("links"))
    if method == "union":
        return both.select("pair_id", F.array_sort(F.array_union("links", "other")).alias("links"))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in frames:
            as_set = lambda v: {(l["i"], l["j"]) for l in v}  # noqa: E731, E741
            yield pd.DataFrame({"pair_id": x["pair_id"], "links": [[{"i": i, "j": j} for i, j in sorted(grow(as_set(p), as_set(q)))] for p, q in zip(x["links"], x["other"])]})

    return both.mapInPandas(run, "pair_id long, links array<struct<i:int,j:int>>")


def phrases_of(src: list[str], tgt: list[str], found: set, most: int) -> list[tuple[str, str]]:
    """Phrase pairs consistent with the links, at most ``most`` tokens on a side (unlinked target edges are not grown)."""
    own: dict[int, tuple[int, int]] = {}
    other: dict[int, tuple[int, int]] = {}
    for i, j in found:
        for at, x, y in ((own, i, j), (other, j, i)):
            lo, hi = at.get(x, (y, y))
            at[x] = (min(lo, y), max(hi, y))
    out = []
    for a in range(len(src)):
        first, last = len(tgt), -1
        for b in range(a, min(a + most, len(src))):
            lo, hi = own.get(b, (first, last))
            first, last = min(first, lo), max(last, hi)
            if last - first >= most:
                break
            if last >= 0 and all(a <= other[j][0] and other[j][1] <= b for j in range(first, last + 1) if j in other):
                out.append((" ".join(src[a : b + 1]), " ".join(tgt[first : last + 1])))
    return out


def extract_phrases(pairs: DataFrame, linked: DataFrame, most: int = 7) -> DataFrame:
    """s, t, n, p: phrase pairs with counts and relative frequencies given the source phrase; batches add up their own, then one exchange by s serves both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            got: Counter = Counter()
            for s, t, v in zip(*(x[c].to_pylist() for c in ("stok", "ttok", "links"))):
                got.update(phrases_of(s, t, {(l["i"], l["j"]) for l in v}, most))  # noqa: E741
            held = list(got)
            for k in range(0, len(held), 50_000):
                part = held[k : k + 50_000]
                yield pa.RecordBatch.from_arrays([pa.array([s for s, _ in part], pa.string()), pa.array([t for _, t in part], pa.string()), pa.array([got[p] for p in part], pa.int64())], names=["s", "t", "n"])

    made = pairs.join(linked, "pair_id").select("stok", "ttok", "links").mapInArrow(run, "s string, t string, n long")
    counts = made.repartition("s").groupBy("s", "t").agg(F.sum("n").alias("n"))
    return counts.select("s", "t", "n", (F.col("n") / F.sum("n").over(Window.partitionBy("s"))).alias("p"))
