"""Near-duplicate classes by HyperMinHash: compressed registers, banding, corrected estimates, then full sets.

1. ``sketch``: a document's word shingles become 64-bit hashes, sorted and distinct. The top 8 bits choose one of 256 registers;
   of the least hash in each, the leading zeros and the next 10 bits are kept. Documents with equal sets form a class.
2. Six registers make a band (42 bands). For banding only, an empty register borrows from the full one that comes first in an order
   of its own, so each register still agrees with the probability of the similarity and short texts do not meet on one shingle.
   Two sets with similarity 0.8 share no band with a probability of about 3e-6. Classes that share a band are candidates.
3. Candidates meet the least class of their band first; estimates (collisions taken off, four standard deviations of slack, another
   6e-5 at the very threshold) choose what is verified on full sets. Then, within a band, classes of different components are compared,
   every promising pair once, block against block: a group emits the links that join components, never its pairs, and none is cut short.
4. Verified links give components; members get their class's component.

Null texts, empty ones and those without a word have no shingles and are linked with nothing. Fewer words than a shingle: the whole
sequence is the one shingle. Rows that repeat a doc_id and a text are one document; a doc_id that names different texts is not told
apart. Rows without a doc_id are linked with nothing, and stay. An empty table gives an empty result. Other columns play no part, and
are carried by ``keep_one``, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import arrow_batches, free_name, join_small, stage, table
from pairsieve.llm.links import components

REGISTER_BITS, MANTISSA_BITS, BAND = 8, 10, 6
REGISTERS = 1 << REGISTER_BITS
BANDS = REGISTERS // BAND
#: Fixed value: the expected share of chance collisions of two registers, from the published analysis of the sketch.
CHANCE = 0.1699194871597391
BLOCK = 1000


class WordHashes(dict):
    """Word (bytes) -> 64-bit hash, emptied at ``cap`` words."""

    def __init__(self, cap: int = 400_000):
        super().__init__()
        self.cap = cap

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.cap:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


@lru_cache(1)
def _hashes() -> WordHashes:
    return WordHashes()


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingles(text: str | None, k: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's ``k``-word shingles; words are lower-cased in A-Z and cut at blanks."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64)
    h = np.fromiter(map(_hashes().__getitem__, words), dtype=np.uint64, count=len(words))
    k = min(k, len(words))
    out = h[: len(h) - k + 1] + np.uint64(k)
    for i in range(1, k):
        out = _mix(out * np.uint64(0x9E3779B97F4A7C15) + h[i : len(h) - k + 1 + i])
    return np.unique(_mix(out))


_EDGES = np.arange(REGISTERS, dtype=np.uint64) << np.uint64(64 - REGISTER_BITS)


def registers(hashes: np.ndarray) -> np.ndarray:
    """The compressed registers of a sorted set: 0 if empty, else (leading zeros + 1) and mantissa."""
    at = np.append(np.searchsorted(hashes, _EDGES), len(hashes))
    full = at[1:] > at[:-1]
    rest = hashes[at[:-1][full]] << np.uint64(REGISTER_BITS)
    zeros = 53 - np.frexp((rest >> np.uint64(11)).astype(np.float64))[1]
    mantissa = (rest << (zeros + 1).astype(np.uint64)) >> np.uint64(64 - MANTISSA_BITS)
    out = np.zeros(REGISTERS, dtype=np.uint16)
    out[full] = ((zeros + 1) << MANTISSA_BITS) + mantissa.astype(np.int64)
    return out


#: For each register (row) the order in which it would borrow from the others; its own value comes first.
_BORROW = np.argsort(np.random.default_rng(11).random((REGISTERS, REGISTERS)), axis=1).astype(np.int16)
np.fill_diagonal(_BORROW, -1)


def bands(sketch: np.ndarray) -> np.ndarray:
    """Signed 64-bit keys of the bands; none for an empty sketch."""
    full = np.nonzero(sketch)[0]
    if not len(full):
        return np.zeros(0, dtype=np.int64)
    source = np.arange(REGISTERS)
    empty = np.nonzero(sketch == 0)[0]
    source[empty] = full[_BORROW[np.ix_(empty, full)].argmin(axis=1)]
    rows = ((source.astype(np.uint64) << np.uint64(16)) + sketch[source])[: BANDS * BAND].reshape(BANDS, BAND)
    key = np.arange(1, BANDS + 1, dtype=np.uint64)
    for c in rows.T:
        key = _mix(key * np.uint64(0x9E3779B97F4A7C15) + c)
    return key.view(np.int64)


def estimate(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Similarity of sketch rows with the expected chance collisions taken off, and the registers it rests on."""
    used = ((a > 0) | (b > 0)).sum(axis=1)
    same = ((a == b) & (a > 0)).sum(axis=1)
    chance = CHANCE * 2.0 ** (REGISTER_BITS - MANTISSA_BITS) * 4 * na * nb / np.maximum((na + nb) ** 2.0, 1)
    return (same - chance) / np.maximum(used, 1), used


def promising(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Which pairs may reach ``percent``: sizes allow it and the estimate is within four standard deviations; the estimates."""
    got, used = estimate(a, b, na, nb)
    t = percent / 100
    slack = 4 * np.sqrt(t * (1 - t) / np.maximum(used, 1)) + 2 / np.maximum(used, 1)
    return (100 * np.minimum(na, nb) >= percent * np.maximum(na, nb)) & (got >= t - slack), got


def sketch(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, n (set size), set_id (128-bit digest of the whole set), registers, bands."""
    arrow_batches(docs.sparkSession, 500)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                sets = [shingles(t, k) for t in b["text"].to_pylist()]
                sketches = [registers(s) for s in sets]
                own = [bands(x) for x in sketches]
                ends = pa.array(np.cumsum([0, *map(len, own)]).astype(np.int32))
                yield pa.RecordBatch.from_arrays(
                    [b["doc_id"], pa.array([len(s) for s in sets], pa.int64()), pa.array([xxhash.xxh3_128_digest(s.tobytes()) for s in sets], pa.binary()), pa.array([x.tobytes() for x in sketches], pa.binary()), pa.ListArray.from_arrays(ends, pa.array(np.concatenate(own)))],
                    names=["doc_id", "n", "set_id", "registers", "bands"],
                )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n long, set_id binary, registers binary, bands array<long>")


def _rows(column: pa.Array, kind: type = np.uint16) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=kind).reshape(len(column), -1)


def _with_sides(pairs: DataFrame, wide: DataFrame) -> DataFrame:
    """Pairs (a, b) with the columns of ``wide`` (class_id and others) for either side, suffixed. A hot ``a`` meets one wide row, so its
    pairs can be split over tasks by adaptive execution, and one task would stream them otherwise."""
    side = lambda x: wide.select(F.col("class_id").alias(x), *[F.col(c).alias(f"{c}_{x}") for c in wide.columns if c != "class_id"])
    return pairs.join(side("a").hint("merge"), "a").join(side("b").hint("merge"), "b")


def _estimated(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) that the sketches leave open."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                ok, _ = promising(_rows(b["registers_a"]), _rows(b["registers_b"]), b["n_a"].to_numpy(), b["n_b"].to_numpy(), percent)
                yield pa.RecordBatch.from_arrays([b["a"].filter(pa.array(ok)), b["b"].filter(pa.array(ok))], names=["a", "b"])

    both = _with_sides(pairs, classes.select("class_id", "n", "registers"))
    return both.select("a", "b", "n_a", "n_b", "registers_a", "registers_b").mapInArrow(run, "a long, b long")


def _sets(needed: DataFrame, docs: DataFrame, k: int) -> DataFrame:
    """class_id, hashes: the full shingle sets of the documents ``needed`` (class_id) asks for (staged)."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["class_id"], pa.array([shingles(t, k).tobytes() for t in b["text"].to_pylist()], pa.binary())], names=["class_id", "hashes"])

    needed = stage(needed.distinct(), "needed")
    texts = join_small(docs.select(F.col("doc_id").cast("long").alias("class_id"), "text"), needed, ["class_id"], "left_semi")
    found = texts.mapInArrow(sets, "class_id long, hashes binary")
    return stage(found.groupBy("class_id").agg(F.min("hashes").alias("hashes")), "sets", "uncompressed")


def _verified(pairs: DataFrame, docs: DataFrame, k: int, percent: int) -> DataFrame:
    """Pairs (a, b) of class representatives whose full shingle sets reach the similarity (staged)."""
    held = _sets(pairs.select(F.explode(F.array("a", "b")).alias("class_id")), docs, k)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ok = []
            for x, y in zip(b["hashes_a"].to_pylist(), b["hashes_b"].to_pylist()):
                x, y = np.frombuffer(x, dtype=np.uint64), np.frombuffer(y, dtype=np.uint64)
                if len(x) > len(y):
                    x, y = y, x
                shared = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
                ok.append(100 * shared >= percent * (len(x) + len(y) - shared))
            yield pa.RecordBatch.from_arrays([b["a"].filter(pa.array(ok, pa.bool_())), b["b"].filter(pa.array(ok, pa.bool_()))], names=["a", "b"])

    return stage(_with_sides(pairs, held).select("a", "b", "hashes_a", "hashes_b").mapInArrow(run, "a long, b long"), "links")


def _groups(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...]) -> Iterator[pa.Table]:
    """Runs of equal keys of sorted batches, one table each."""
    held: pa.Table | None = None
    for b in batches:
        t = pa.Table.from_batches([b])
        t = t if held is None else pa.concat_tables([held, t]).combine_chunks()
        if not len(t):
            continue
        cols = [t[k].to_numpy() for k in keys]
        new = np.nonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0))[0] + 1
        edges = [0, *new.tolist()]
        yield from (t.slice(x, y - x) for x, y in zip(edges, edges[1:]))
        held = t.slice(edges[-1])
    if held is not None and len(held):
        yield held


def _sides(t: pa.Table, percent: int) -> tuple[pa.Table, pa.Table, Iterator[tuple[int, np.ndarray]]]:
    """Both sides of a group, and for each row of the second the rows of the first that it may be linked to.

    Left out are pairs of one component, pairs that the other order covers, and pairs that an earlier band holds as well.
    """
    f = t["foreign"].to_numpy(zero_copy_only=False)
    a, b = t.filter(pa.array(~f)), t.filter(pa.array(f))

    def found() -> Iterator[tuple[int, np.ndarray]]:
        if not len(a) or not len(b):
            return
        ra, rb = _rows(a["registers"].combine_chunks()), _rows(b["registers"].combine_chunks())
        ba, bb = (np.stack(x["bands"].combine_chunks().to_numpy(zero_copy_only=False)) for x in (a, b))
        (ia, ca, na), (ib, cb, nb) = ((x["class_id"].to_numpy(), x["component"].to_numpy(), x["n"].to_numpy()) for x in (a, b))
        big, number = a["largest"][0].as_py(), a["number"].to_numpy()
        for j in range(len(b)):
            who = np.nonzero((ca != cb[j]) & ((ca == big) | (ia > ib[j])) & (100 * np.minimum(na, nb[j]) >= percent * np.maximum(na, nb[j])))[0]
            if not len(who):
                continue
            ok, _ = promising(ra[who], rb[j][None], na[who], np.full(len(who), nb[j]), percent)
            who = who[ok]
            if len(who):
                same = ba[who] == bb[j]
                who = who[same.argmax(axis=1) == number[who]]
            if len(who):
                yield j, who

    return a, b, found()


def _shared_rows(x: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of sorted sets ``x`` with ``y``."""
    flat = np.concatenate(x)
    hit = y[np.minimum(np.searchsorted(y, flat), len(y) - 1)] == flat
    return np.add.reduceat(hit.astype(np.int64), np.cumsum([0, *map(len, x[:-1])]))


def _across(shared: DataFrame, classes: DataFrame, labels: DataFrame, docs: DataFrame, k: int, percent: int) -> DataFrame | None:
    """Links (a, b) between different components within a band, as many as join them (staged); None where no band holds two.

    Pairs with a band's leader are known. Its other classes are cut into blocks: all of them on one side, those outside their largest
    component on the other; every pair across components has one of the latter. Sketches find the classes with a promising partner;
    their full sets then meet in the same blocks, where each promising pair is verified unless links found before it have already
    joined it.
    """
    spark = shared.sparkSession
    rest = shared.filter("size > 2 and class_id <> leader").select("band", "number", "class_id")
    marked = stage(rest.join(labels.withColumnRenamed("node", "class_id").hint("merge"), "class_id", "left").withColumn("component", F.coalesce("component", "class_id")), "marked")
    parts = marked.groupBy("band", "component").agg(F.count(F.lit(1)).alias("n"))
    # the largest component of a band, ties to the smaller one, from one number
    best = F.max(F.struct("n", (-F.col("component")).alias("c"))).alias("best")
    mixed = parts.groupBy("band").agg(F.sum("n").alias("all"), F.count(F.lit(1)).alias("components"), best).filter("components > 1")
    mixed = stage(mixed.select("band", "all", F.col("best.n").alias("most"), (-F.col("best.c")).alias("largest")), "mixed")
    if mixed.isEmpty():
        return None
    wide = classes.select("class_id", "n", "registers", "bands")
    own = stage(marked.join(mixed.hint("merge"), "band").join(wide.hint("merge"), "class_id"), "across")
    n_left, n_right = F.ceil(F.col("all") / BLOCK).cast("int"), F.ceil((F.col("all") - F.col("most")) / BLOCK).cast("int")
    keys = ("band", "i", "j")

    def dealt(rows: DataFrame) -> DataFrame:
        left = rows.withColumn("i", F.pmod(F.xxhash64("class_id"), n_left).cast("int")).withColumn("j", F.explode(F.sequence(F.lit(0), n_right - 1))).withColumn("foreign", F.lit(False))
        right = rows.filter("component <> largest").withColumn("j", F.pmod(F.xxhash64("class_id"), n_right).cast("int")).withColumn("i", F.explode(F.sequence(F.lit(0), n_left - 1))).withColumn("foreign", F.lit(True))
        return left.unionByName(right).drop("all", "most").repartition(*keys).sortWithinPartitions(*keys)

    def promise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _groups(batches, keys):
            a, b, found = _sides(t, percent)
            left, right = np.zeros(len(a), dtype=bool), np.zeros(len(b), dtype=bool)
            for j, who in found:
                left[who] = right[j] = True
            if left.any():
                yield pa.RecordBatch.from_arrays([pa.array(np.full(int(left.sum() + right.sum()), t["band"][0].as_py())), pa.array(np.concatenate([a["class_id"].to_numpy()[left], b["class_id"].to_numpy()[right]]))], names=["band", "class_id"])

    open_ = stage(dealt(own).mapInArrow(promise, "band long, class_id long").distinct(), "open")
    sets = _sets(open_.select("class_id"), docs, k)
    held = own.join(open_.hint("merge"), ["band", "class_id"], "left_semi").join(sets.hint("merge"), "class_id")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _groups(batches, keys):
            a, b, found = _sides(t, percent)
            root: dict[int, int] = {}

            def top(x: int) -> int:
                while root.setdefault(x, x) != x:
                    root[x] = x = root[root[x]]
                return x

            ca, cb, ia, ib = a["component"].to_pylist(), b["component"].to_pylist(), a["class_id"].to_numpy(), b["class_id"].to_numpy()
            x = [np.frombuffer(h, dtype=np.uint64) for h in a["hashes"].to_pylist()]
            out: list[tuple[int, int]] = []
            for j, who in found:
                y = np.frombuffer(b["hashes"][j].as_py(), dtype=np.uint64)
                who = np.array([i for i in who.tolist() if top(ca[i]) != top(cb[j])], dtype=np.int64)
                for lo in range(0, len(who), 256):
                    some = who[lo : lo + 256]
                    both = _shared_rows([x[i] for i in some], y)
                    for i in some[100 * both >= percent * (np.array([len(x[i]) for i in some]) + len(y) - both)].tolist():
                        if top(ca[i]) != top(cb[j]):
                            root[top(ca[i])] = top(cb[j])
                            out.append((int(min(ia[i], ib[j])), int(max(ia[i], ib[j]))))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int64()), pa.array([o[1] for o in out], pa.int64())], names=["a", "b"])

    arrow_batches(spark, 500)
    return stage(dealt(held).mapInArrow(verify, "a long, b long").distinct(), "joined")


def near_components(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row; ``k``-word shingles, similarity of at least ``percent`` / 100."""
    sketched = stage(sketch(docs, k), "sketch")
    least = F.min(F.struct("doc_id", "n", "registers", "bands")).alias("c")
    classes = sketched.filter("n > 0 and doc_id is not null").groupBy("set_id").agg(least)
    classes = stage(classes.select("set_id", F.col("c.doc_id").alias("class_id"), "c.n", "c.registers", "c.bands"), "classes")
    rows = classes.select("class_id", F.posexplode("bands").alias("number", "band"))
    led = stage(rows.groupBy("band").agg(F.min("class_id").alias("leader"), F.count(F.lit(1)).alias("size")).filter("size > 1"), "leaders")
    # a band meets one narrow row: adaptive execution splits a hot band's rows over tasks, and the merge itself streams them
    shared = stage(rows.join(led.hint("merge"), "band"), "shared")
    pairs = shared.filter("class_id <> leader").select(F.col("leader").alias("a"), F.col("class_id").alias("b")).distinct()
    links = _verified(stage(_estimated(pairs, classes, percent), "likely"), docs, k, percent)
    labels = stage(components(links), "labels")
    more = _across(shared, classes, labels, docs, k, percent)
    if more is not None:
        labels = stage(components(links.unionByName(more)), "labels")
    by_class = classes.select("set_id", "class_id").join(labels.withColumnRenamed("node", "class_id"), "class_id", "left").select("set_id", F.coalesce("component", "class_id").alias("component_id"))
    # sets that thousands of copies share: adaptive execution splits them, each part meets one narrow row
    known = sketched.select("doc_id", F.col("n").alias("n_shingles"), "set_id").join(stage(by_class, "by-class").hint("merge"), "set_id", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return known.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with all its columns, one document of each group."""
    key, name = free_name(docs, "key"), free_name(docs, "gone")
    gone = stage(near_components(docs, k, percent).filter(~F.col("kept")).select(F.col("doc_id").alias(name)).distinct(), "gone")
    keyed = docs.withColumn(key, F.col("doc_id").cast("long"))
    return join_small(keyed, gone, [], "left_anti", keyed[key] == gone[name]).drop(key)


def op2_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_components(table(spark, sf_dir, "documents"), k=2)


QUERIES = {"op2_near_dedup": op2_near_dedup}
SQL: dict[str, str] = {}
