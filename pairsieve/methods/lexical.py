"""Lexical EM without a table of co-occurrences: sentences travel, cells (source word, target word) do not.

Given the norms of all source words, an update of p(t | s) looks at one target word and the sentences that hold it. So target words
are dealt out into blocks by a hash; each block gets, packed, the sentences that hold one of its words, and runs all rounds from the
start in its task's memory. Between rounds only a norm a source word is added up over the blocks and sent to the tasks. Words that
fill many cells go through in pieces, so memory follows the packed sentences of a block, not their cells.
"""

from __future__ import annotations

import pickle
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.plans.staging import stage

NULL = "<null>"
FLOOR = 1e-9
#: Token pairs that a block aims at, and cells that are looked at together.
BLOCK, PIECE = 14_000_000, 1_500_000

Emit = Callable[["Block", dict], Iterator[pa.RecordBatch]]


def _ids(col: pa.Array) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Row and id of every token of a list column, and the words by id."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    rows = np.repeat(np.arange(len(col)), pc.list_value_length(col).fill_null(0).to_numpy(zero_copy_only=False))
    words = col.flatten().dictionary_encode()
    return rows, words.indices.to_numpy(zero_copy_only=False).astype(np.int64), words.dictionary.to_pylist()


def _counted(rows: np.ndarray, ids: np.ndarray, kinds: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (row, id) in order, with counts."""
    key, n = np.unique(rows * max(kinds, 1) + ids, return_counts=True)
    return key // max(kinds, 1), key % max(kinds, 1), n


def _distinct(key: np.ndarray, top: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys (below ``top``) in order, and the place of each key among them; short keys are sorted by their halves, which takes linear time."""
    if top > 1 << 32 or not len(key):
        return np.unique(key, return_inverse=True)
    k = key.astype(np.uint32)
    order = np.argsort(k.astype(np.uint16), kind="stable")
    if top > 1 << 16:
        order = order[np.argsort((k >> 16).astype(np.uint16)[order], kind="stable")]
    k = k[order]
    new = np.r_[True, k[1:] != k[:-1]]
    at = np.empty(len(k), dtype=np.int64)
    at[order] = np.cumsum(new) - 1
    return k[new].astype(np.int64), at


def _spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places of ranges that begin at ``starts``, one after another."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - sizes), sizes)


def _small(x: np.ndarray) -> np.ndarray:
    top = int(x.max()) if len(x) else 0
    return x.astype(np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.int64)


def pack(pairs: DataFrame, blocks: int, null: bool = True, kind: int = 0, ids: bool = False) -> DataFrame:
    """blk, kind, blob: of each batch of pairs and block, the pairs with a target word of the block and those words, with counts; ids only if asked for or of kind 1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            srow, sid, swords = _ids(b["stok"])
            if null:
                srow, sid = np.append(srow, np.arange(b.num_rows)), np.append(sid, np.full(b.num_rows, len(swords)))
                swords.append(NULL)
            le = np.bincount(srow, minlength=b.num_rows)
            srow, sid, sn = _counted(srow, sid, len(swords))
            trow, tid, twords = _ids(b["ttok"])
            trow, tid, tn = _counted(trow, tid, len(twords))
            at = np.searchsorted(srow, np.arange(b.num_rows + 1))
            home = np.array([zlib.crc32(w.encode()) % blocks for w in twords], dtype=np.int64)[tid]
            pair_id = b["pair_id"].to_numpy(zero_copy_only=False)
            order = np.argsort(home, kind="stable")
            ends = np.searchsorted(home[order], np.arange(blocks + 1))
            for k in np.nonzero(np.diff(ends))[0]:
                own = order[ends[k] : ends[k + 1]]
                rows, r = np.unique(trow[own], return_inverse=True)
                size = at[rows + 1] - at[rows]
                places = _spread(at[rows], size)
                sk, s = np.unique(sid[places], return_inverse=True)
                tk, t = np.unique(tid[own], return_inverse=True)
                parts = [_small(x) for x in (s, sn[places], size, le[rows], r, t, tn[own])]
                raw = pickle.dumps((parts, pair_id[rows] if kind or ids else None, [swords[i] for i in sk], [twords[i] for i in tk]), protocol=5)
                blob = len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)
                yield pa.RecordBatch.from_arrays([pa.array([int(k)], pa.int32()), pa.array([kind], pa.int32()), pa.array([blob], pa.binary())], names=["blk", "kind", "blob"])

    whole = pairs.filter("stok is not null and ttok is not null" + ("" if null else " and size(stok) > 0")).select("pair_id", "stok", "ttok")
    return whole.mapInArrow(run, "blk int, kind int, blob binary")


class Words:
    """Words by number, shared by what meets in a block."""

    def __init__(self) -> None:
        self.at: dict[str, int] = {}

    def add(self, words: list[str]) -> np.ndarray:
        at = self.at
        return np.array([at.setdefault(w, len(at)) for w in words], dtype=np.int64)


class Block:
    """Packed sentences of a block: source words with counts by row, and the entries (row, target word, count)."""

    def __init__(self, blobs: list[bytes], s_words: Words, t_words: Words):
        s, sn, size, le, row, t, tn, ids = ([] for _ in range(8))
        seen = 0
        for x in blobs:
            (a, b, c, d, e, f, g), pair_id, sw, tw = pickle.loads(pa.decompress(x[8:], int.from_bytes(x[:8], "little"), codec="zstd", asbytes=True))
            s.append(s_words.add(sw).astype(np.int32)[a])
            t.append(t_words.add(tw).astype(np.int32)[f])
            for to, v in ((sn, b), (size, c), (le, d), (tn, g)):
                to.append(v)
            row.append(e.astype(np.int64) + seen)
            ids.append(pair_id)
            seen += len(c)
        join = lambda v: np.concatenate(v) if v else np.zeros(0, np.int64)
        self.s, self.sn, self.size, self.le = join(s), join(sn), join(size).astype(np.int64), join(le).astype(np.float64)
        self.start = np.cumsum(self.size) - self.size
        self.pair_id = join(ids) if blobs and ids[0] is not None else None
        row, t, tn = join(row), join(t), join(tn)
        by = np.argsort(t, kind="stable")
        self.row, self.t, self.tn = row[by], t[by], tn[by].astype(np.float64)

    def cells(self, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Source word and count of the cells of the entries lo to hi; their starts and sizes by entry."""
        r = self.row[lo:hi]
        size = self.size[r]
        at = _spread(self.start[r], size)
        return self.s[at], self.sn[at].astype(np.float64), np.cumsum(size) - size, size

    def pieces(self) -> Iterator[tuple[int, int]]:
        """Ranges of entries that hold all of their target words and about PIECE cells, more only for a single word."""
        n = len(self.t)
        firsts = np.nonzero(np.r_[True, self.t[1:] != self.t[:-1]])[0] if n else np.zeros(0, np.int64)
        done = np.concatenate([[0], np.cumsum(self.size[self.row])])
        bounds = np.append(firsts, n)
        i = 0
        while i < len(firsts):
            j = max(int(np.searchsorted(done[bounds], done[bounds[i]] + PIECE, "right")) - 1, i + 1)
            yield int(bounds[i]), int(bounds[j])
            i = j


def _parts(block: Block, lo: int, hi: int, piece: int | None = None) -> list[tuple[int, int]]:
    """The entries lo to hi in ranges of about ``piece`` (PIECE) cells."""
    piece = piece or PIECE
    done = np.cumsum(block.size[block.row[lo:hi]])
    cuts = np.searchsorted(done, np.arange(piece, int(done[-1]) + piece, piece), "left") + 1
    edges = [lo, *[lo + int(min(c, hi - lo)) for c in cuts]]
    return [(a, b) for a, b in zip(edges, edges[1:]) if b > a]


def estimates(block: Block, norms: list[np.ndarray], n_words: int, n_targets: int, rounds: int, prune: float) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """lo, hi, keys (source word * n_targets + target word, in order) and counts of the last of ``rounds``, by pieces; ``norms`` of the rounds before it."""
    for lo, hi in block.pieces():
        single = block.t[lo] == block.t[hi - 1]
        parts, key = _parts(block, lo, hi), None
        whole = None
        if not single:
            s, sn, first, size = block.cells(lo, hi)
            low, span = int(block.t[lo]), int(block.t[hi - 1] - block.t[lo]) + 1  # target words are in order
            key, inverse = _distinct(s.astype(np.int64) * span + np.repeat(block.t[lo:hi] - low, size), n_words * span)
            key = key // span * n_targets + key % span + low
            parts, whole = [(lo, hi)], (inverse, sn, first, size)
        kinds = n_words if single else len(key)
        source = np.arange(n_words) if single else key // n_targets
        p = None
        for k in range(rounds):
            c = np.zeros(kinds)
            for a, b in parts:
                at, sn, first, size = whole or block.cells(a, b)
                ct = block.tn[a:b]
                if p is None:
                    c += np.bincount(at, weights=sn * np.repeat(ct / block.le[block.row[a:b]], size), minlength=kinds)
                else:
                    w = sn * p[at]
                    z = np.add.reduceat(w, first)
                    c += np.bincount(at, weights=w * np.repeat(np.divide(ct, z, out=np.zeros_like(z), where=z > 0), size), minlength=kinds)
            if k + 1 < rounds:
                p = np.divide(c, norms[k][source], out=np.zeros(kinds), where=c > 0)
                if prune:
                    p[p < prune] = 0.0
        held = np.nonzero(c)[0]
        yield lo, hi, (held * n_targets + block.t[lo] if single else key[held]), c[held]


class Lexical:
    """p(target word | source word) after ``rounds`` rounds from a uniform start, kept as packed sentences and the norms of each round.

    What asks for fewer rounds gets the table as it was after them.
    """

    def __init__(self, pairs: DataFrame, rounds: int, null: bool = True, prune: float = 0.0, ids: bool = False):
        self.null, self.rounds, self.prune = null, rounds, prune
        pairs = pairs.filter("stok is not null and ttok is not null")
        self.blocks = block_count(pairs)
        self.packed = stage(pack(pairs, self.blocks, null, ids=ids), "packed")
        source = F.concat("stok", F.array(F.lit(NULL))) if null else F.col("stok")
        each = pairs.select(F.explode(source).alias("s"), (F.size("ttok") / F.size(source)).alias("n"))
        self.norms = [sent(each)]
        for k in range(2, rounds + 1):
            self.norms.append(sent(self._run(_norms, "s string, n double", k)))

    def _run(self, emit: Emit, kind: str, rounds: int | None = None, more: DataFrame | None = None) -> DataFrame:
        rounds, prune = rounds or self.rounds, self.prune
        norms_sent = self.norms[:rounds]
        names = [x.strip().split(" ")[0] for x in kind.split(",")]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            blobs: dict[int, dict[int, list[bytes]]] = {}
            for b in batches:
                for k, which, x in zip(*(b[c].to_pylist() for c in ("blk", "kind", "blob"))):
                    blobs.setdefault(k, {}).setdefault(which, []).append(x)
            for got in [blobs.pop(k) for k in list(blobs)]:
                if 0 not in got and 1 not in got:
                    continue
                s, t = Words(), Words()
                block = Block(got.pop(0, []), s, t)
                other = Block(got.pop(1), s, t) if 1 in got else None
                n_words, n_targets = max(len(s.at), 1), max(len(t.at), 1)
                norms = [_norm(n, s) for n in norms_sent]
                made = estimates(block, norms, n_words, n_targets, rounds, prune)
                for out in emit(made, {"block": block, "other": other, "norms": norms, "s": list(s.at), "t": list(t.at), "n_words": n_words, "n_targets": n_targets, "rounds": rounds, "prune": prune}):
                    yield pa.RecordBatch.from_arrays(out, names=names)

        rows = self.packed if more is None else self.packed.unionByName(more)
        return rows.repartition(self.blocks, "blk").mapInArrow(run, kind)

    def table(self) -> DataFrame:
        """s, t, p."""
        return self._run(_table, "s string, t string, p double")

    def likeliest(self, rounds: int | None = None) -> DataFrame:
        """s, t, p (to 12 digits): of each source word and block the likeliest target word, the first by spelling of equal ones."""
        return self._run(_likeliest, "s string, t string, p double", rounds)

    def cells(self) -> DataFrame:
        """CELLS of the training pairs, without a table in between."""
        return self._run(_cells, CELLS)

    def score(self, pairs: DataFrame, mean: bool = True, rounds: int | None = None) -> DataFrame:
        """pair_id, score: (mean) log-probability of target tokens, each given a source token drawn at random."""
        parts = self._run(_scores, "pair_id long, l double, n long", rounds, more=pack(pairs, self.blocks, self.null, 1))
        return parts.groupBy("pair_id").agg((F.sum("l") / F.sum("n") if mean else F.sum("l")).alias("score"))


def _final(made, x: dict) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Keys and probabilities of each piece."""
    norm = x["norms"][x["rounds"] - 1]
    for lo, hi, key, c in made:
        p = c / norm[key // x["n_targets"]]
        keep = p >= x["prune"]
        yield lo, hi, key[keep], p[keep]


def _norms(made, x: dict) -> Iterator[list]:
    total = np.zeros(x["n_words"])
    for _, _, key, c in made:
        total += np.bincount(key // x["n_targets"], weights=c, minlength=x["n_words"])
    at = np.nonzero(total)[0]
    yield [pa.array(x["s"], pa.string()).take(pa.array(at)), pa.array(total[at])]


def _table(made, x: dict) -> Iterator[list]:
    s, t = pa.array(x["s"], pa.string()), pa.array(x["t"], pa.string())
    for _, _, key, p in _final(made, x):
        for i in range(0, len(key), 100_000):
            k = key[i : i + 100_000]
            yield [s.take(pa.array(k // x["n_targets"])), t.take(pa.array(k % x["n_targets"])), pa.array(p[i : i + 100_000])]


def _likeliest(made, x: dict) -> Iterator[list]:
    n, words = x["n_words"], np.array(x["t"], dtype=object)
    named = np.argsort(words)
    spelt = np.empty(len(words), dtype=np.int64)
    spelt[named] = np.arange(len(words))
    best, who = np.full(n, -1.0), np.zeros(n, dtype=np.int64)
    for _, _, key, p in _final(made, x):  # keys are in the order of their source words
        if not len(key):
            continue
        s, t, q = key // x["n_targets"], spelt[key % x["n_targets"]], np.floor(p * 1e12 + 0.5) / 1e12
        first = np.nonzero(np.r_[True, s[1:] != s[:-1]])[0]
        top = np.maximum.reduceat(q, first)
        t = np.minimum.reduceat(np.where(q == np.repeat(top, np.diff(np.append(first, len(s)))), t, len(words)), first)
        s = s[first]
        wins = (top > best[s]) | ((top == best[s]) & (t < who[s]))
        best[s[wins]], who[s[wins]] = top[wins], t[wins]
    at = np.nonzero(best >= 0)[0]
    yield [pa.array(x["s"], pa.string()).take(pa.array(at)), pa.array(words[named[who[at]]], pa.string()), pa.array(best[at])]


def _scores(made, x: dict) -> Iterator[list]:
    """Of the pairs to be scored, the sum over their entries in this block; target words that training has not seen have no probability."""
    b = x["other"]
    if b is None:
        return
    q = np.zeros(len(b.t))
    for _, _, key, p in _final(made, x):
        if not len(key):
            continue
        ts = np.unique(key % x["n_targets"])
        lo, hi = np.searchsorted(b.t, ts[0]), np.searchsorted(b.t, ts[-1], "right")
        for a, e in _parts(b, lo, hi) if hi > lo else []:
            s, sn, first, size = b.cells(a, e)
            want = s.astype(np.int64) * x["n_targets"] + np.repeat(b.t[a:e], size)
            at = np.minimum(np.searchsorted(key, want), len(key) - 1)
            q[a:e] += np.add.reduceat(np.where(key[at] == want, p[at], 0.0) * sn, first)
    l = b.tn * np.log(np.maximum(q / b.le[b.row], FLOOR))  # noqa: E741
    n = len(b.size)
    yield [pa.array(b.pair_id), pa.array(np.bincount(b.row, weights=l, minlength=n)), pa.array(np.bincount(b.row, weights=b.tn, minlength=n).astype(np.int64))]


def dealt(sid: np.ndarray, tid: np.ndarray, value: np.ndarray, swords: list[str], twords: list[str], blocks: int) -> Iterator[tuple[int, bytes]]:
    """Block and blob of rows (source word, target word, value), dealt out as ``pack`` deals out target words."""
    home = np.array([zlib.crc32(w.encode()) % blocks for w in twords], dtype=np.int64)[tid]
    order = np.argsort(home, kind="stable")
    ends = np.searchsorted(home[order], np.arange(blocks + 1))
    for k in np.nonzero(np.diff(ends))[0]:
        own = order[ends[k] : ends[k + 1]]
        sk, a = np.unique(sid[own], return_inverse=True)
        tk, b = np.unique(tid[own], return_inverse=True)
        raw = pickle.dumps((_small(a), _small(b), value[own], [swords[i] for i in sk], [twords[i] for i in tk]), protocol=5)
        yield int(k), len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def pack_table(table: DataFrame, blocks: int) -> DataFrame:
    """blk, kind (2), blob: rows of a table (s, t, p)."""

    def packed(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        s, t = (rows[c].combine_chunks().dictionary_encode() for c in "st")
        s, t = (x if isinstance(x, pa.DictionaryArray) else x.combine_chunks() for x in (s, t))
        for k, blob in dealt(s.indices.to_numpy(), t.indices.to_numpy(), rows["p"].to_numpy(), s.dictionary.to_pylist(), t.dictionary.to_pylist(), blocks):
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([2], pa.int32()), pa.array([blob], pa.binary())], names=["blk", "kind", "blob"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for b in batches:
            held.append(b)
            n += b.num_rows
            if n >= 200_000:
                yield from packed(pa.Table.from_batches(held))
                held, n = [], 0
        if n:
            yield from packed(pa.Table.from_batches(held))

    return table.select("s", "t", "p").mapInArrow(run, "blk int, kind int, blob binary")


CELLS = "pair_id long, t string, held binary, p binary"


def _spelt(words: list[str]) -> np.ndarray:
    """The place of each word in the order of their spelling."""
    out = np.empty(len(words), dtype=np.int64)
    out[np.argsort(np.array(words, dtype=object))] = np.arange(len(words))
    return out


def _looked_up(b: Block, lo: int, hi: int, key: np.ndarray, p: np.ndarray, n_targets: int, spelt: np.ndarray, names: pa.Array) -> Iterator[list]:
    """CELLS of the entries lo to hi: a bit for each source word, set where the table has a row, and the probabilities of those."""
    for lo, hi in _parts(b, lo, hi, 300_000) if hi > lo else []:
        s, _, first, size = b.cells(lo, hi)
        place = np.empty(len(spelt), dtype=np.int64)
        place[spelt] = np.arange(len(spelt))
        entry = np.repeat(np.arange(hi - lo), size)
        at = np.sort(entry * len(spelt) + spelt[s])
        s = place[at - entry * len(spelt)]
        want = s * n_targets + np.repeat(b.t[lo:hi], size)
        at = np.minimum(np.searchsorted(key, want), max(len(key) - 1, 0))
        found = (np.where(key[at] == want, p[at], 0.0) if len(key) else np.zeros(len(want))).astype(np.float32)
        has = found != 0
        wide = -(-size // 8)
        bits = np.zeros(int(wide.sum()) * 8, dtype=bool)
        bits[_spread((np.cumsum(wide) - wide) * 8, size)] = has
        ends = lambda n: np.concatenate([[0], np.cumsum(n)]).astype(np.int32).tobytes()
        packed = [(ends(wide), np.packbits(bits).tobytes()), (ends(np.add.reduceat(has.astype(np.int64), first) * 4), found[has].tobytes())]
        yield [pa.array(b.pair_id[b.row[lo:hi]]), names.take(pa.array(b.t[lo:hi])), *[pa.Array.from_buffers(pa.binary(), hi - lo, [None, pa.py_buffer(e), pa.py_buffer(v)]) for e, v in packed]]


def _cells(made, x: dict) -> Iterator[list]:
    """CELLS of the training pairs themselves (which were packed with their ids)."""
    spelt, names = _spelt(x["s"]), pa.array(x["t"], pa.string())
    for lo, hi, key, p in _final(made, x):
        yield from _looked_up(x["block"], lo, hi, key, p, x["n_targets"], spelt, names)


def block_count(pairs: DataFrame) -> int:
    n = pairs.agg(F.sum(F.size("stok").cast("long") * F.size("ttok"))).first()[0] or 0
    return max(-(-n // BLOCK), min(12, -(-n // 500_000)), 1)


def cells(pairs: DataFrame, table: DataFrame) -> DataFrame:
    """CELLS: for each target word of a pair the probabilities of ``table`` given its source words and NULL, in the order of their
    spelling, as 32-bit floats."""
    blocks = block_count(pairs)
    return packed_cells(pack(pairs, blocks, True, 1), pack_table(table, blocks), blocks)


def packed_cells(pairs: DataFrame, table: DataFrame, blocks: int, norms=None) -> DataFrame:
    """CELLS of packed pairs (kind 1) by a packed table (kind 2): probabilities, or counts that are added up and divided by a broadcast of norms."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: dict[int, dict[int, list[bytes]]] = {}
        for b in batches:
            for k, which, x in zip(*(b[c].to_pylist() for c in ("blk", "kind", "blob"))):
                got.setdefault(k, {}).setdefault(which, []).append(x)
        for own in [got.pop(k) for k in list(got)]:
            if 1 not in own:
                continue
            s_words, t_words, parts = Words(), Words(), []
            b = Block(own.pop(1), s_words, t_words)
            for x in own.pop(2, []):
                a, c, p, sw, tw = pickle.loads(pa.decompress(x[8:], int.from_bytes(x[:8], "little"), codec="zstd", asbytes=True))
                parts.append((s_words.add(sw)[a], t_words.add(tw)[c], p))
            n_targets = max(len(t_words.at), 1)
            key = np.concatenate([s * n_targets + t for s, t, _ in parts]) if parts else np.zeros(0, np.int64)
            p = np.concatenate([x for *_, x in parts]) if parts else np.zeros(0)
            del parts
            order = np.argsort(key, kind="stable")
            key, p = key[order], p[order]
            if norms is not None and len(key):
                first = np.nonzero(np.r_[True, key[1:] != key[:-1]])[0]
                key, p = key[first], np.add.reduceat(p, first)
                p = p / _norm(norms, s_words)[key // n_targets]
            spelt, names = _spelt(list(s_words.at)), pa.array(list(t_words.at), pa.string())
            for out in _looked_up(b, 0, len(b.t), key, p, n_targets, spelt, names):
                yield pa.RecordBatch.from_arrays(out, names=["pair_id", "t", "held", "p"])

    return pairs.select("blk", F.lit(1).alias("kind"), "blob").unionByName(table).repartition(blocks, "blk").mapInArrow(run, CELLS)


def _norm(sent, words: Words) -> np.ndarray:
    """Norms by number of word out of a broadcast."""
    own = np.ones(max(len(words.at), 1))
    names, n = sent.value
    at = np.array([words.at.get(w, -1) for w in names], dtype=np.int64)
    own[at[at >= 0]] = n[at >= 0]
    return own


def sent(parts: DataFrame, name: str = "n"):
    """A sum a source word (s), as a broadcast."""
    t = parts.groupBy("s").agg(F.sum(name).alias("n")).toArrow()
    return parts.sparkSession.sparkContext.broadcast((t["s"].to_pylist(), t["n"].to_numpy()))
