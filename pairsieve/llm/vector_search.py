"""Approximate nearest neighbours: a forest of random-projection trees, one shared priority queue, exact reranking.

``Forest`` is fitted on a bounded sample (``sample``, about 16,384 vectors by default). Each of its ``trees`` trees splits the sample at
medians; a node's direction joins two random members after a few rounds of two-means. The depth follows the number of vectors N: leaves hold about
sqrt(N) of them, at most ``MOST_LEAVES`` a tree. Every vector is then put in its leaf of every tree. A query ranks the leaves of all
trees in one queue, by the sum of the squared margins it would have to cross (a best-first search pops them in just this order), and
takes leaves until they hold ``reach`` times N rows. ``reach`` is measured, not set: sample members search the sample, and
the least reach that finds the share ``recall`` of their true neighbours is taken. So it adapts to the data: small where vectors lie
in clusters, and about three quarters of N where directions are independent, whatever N is. Queries meet the vectors of a leaf block by block;
each block answers with its best ``k``, scored exactly.

Vectors that are null, zero or hold nulls or non-finite numbers take no part, neither as query nor as candidate; vectors of
different lengths never meet. Of equal vectors the k + 1 smallest ids are indexed, which no other copy can outrank. A query always takes
leaves that hold more than k different candidates, so it gets k rows, or all there are. Rows that repeat an id: as a query its least vector
(by bytes) counts, as a candidate its nearest. An empty table gives an empty result. Other columns play no part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import arrow_batches, stage, table

ROWS_PER_BLOCK, QUERIES_PER_BLOCK = 20_000, 4_000
MOST_LEAVES = 1 << 12
#: Sample members that search the sample to measure the reach.
PROBES = 256
HIT = "query_id long, rank int, vec_id long, score double"


class Forest:
    """Hyperplanes of complete binary trees, node 1 being the root and 2i, 2i + 1 the children of i."""

    def __init__(self, sample: np.ndarray, trees: int, depth: int, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.trees, self.depth, d = trees, depth, sample.shape[1]
        self.plane, self.cut = np.zeros((trees, 1 << depth, d)), np.zeros((trees, 1 << depth))
        for t in range(trees):
            at = np.ones(len(sample), dtype=np.int64)
            for node in range(1, 1 << depth):
                own = sample[at == node]
                w = self._direction(own, rng) if len(own) else rng.standard_normal(d)
                w = w / np.linalg.norm(w)
                self.plane[t, node] = w
                self.cut[t, node] = np.median(own @ w) if len(own) else 0.0
                if node & (node + 1) == 0:  # the last node of a level: its samples go down
                    at = self._down(sample, t, at)

    @staticmethod
    def _direction(own: np.ndarray, rng: np.random.Generator, rounds: int = 4) -> np.ndarray:
        """From one to the other of two means that start at two random members."""
        a, b = own[rng.integers(len(own), size=2)]
        for _ in range(rounds):
            nearer = own @ (a - b) > (a @ a - b @ b) / 2
            if nearer.all() or not nearer.any():
                break
            a, b = own[nearer].mean(axis=0), own[~nearer].mean(axis=0)
        return a - b if (a != b).any() else rng.standard_normal(own.shape[1])

    def _down(self, x: np.ndarray, t: int, at: np.ndarray) -> np.ndarray:
        return 2 * at + (np.einsum("ij,ij->i", x, self.plane[t, at]) > self.cut[t, at])

    def leaves(self, x: np.ndarray) -> np.ndarray:
        """Leaf of each vector in every tree, numbered through all trees."""
        out = np.empty((len(x), self.trees), dtype=np.int64)
        for t in range(self.trees):
            at = np.ones(len(x), dtype=np.int64)
            for _ in range(self.depth):
                at = self._down(x, t, at)
            out[:, t] = at + (t - 1) * (1 << self.depth)
        return out

    def queue(self, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All leaves for each query in the order of the shared queue."""
        all_ = []
        for t in range(self.trees):
            far = np.zeros((len(q), 1))
            for level in range(self.depth):
                nodes = slice(1 << level, 2 << level)
                m = q @ self.plane[t, nodes].T - self.cut[t, nodes]
                far = np.stack([far + np.maximum(m, 0) ** 2, far + np.maximum(-m, 0) ** 2], axis=2).reshape(len(q), -1)
            all_.append(far)
        return np.argsort(np.concatenate(all_, axis=1), axis=1, kind="stable")

    def visits(self, q: np.ndarray, sizes: np.ndarray, rows: float) -> list[np.ndarray]:
        """The leaves each query takes until they hold ``rows`` rows."""
        order = self.queue(q)
        held = np.cumsum(sizes[order], axis=1)
        n = np.minimum((held < rows).sum(axis=1) + 1, order.shape[1])
        return [o[:k] for o, k in zip(order, n.tolist())]

    def measured_reach(self, sample: np.ndarray, k: int, recall: float, seed: int = 5) -> tuple[float, float]:
        """The least reach (rows taken by the size of the sample) at which sample members find ``recall`` of their ``k`` nearest others, and
        the share of the sample in those rows."""
        n = len(sample)
        probes = np.random.default_rng(seed).permutation(n)[:PROBES]
        leaf = self.leaves(sample)
        sizes = np.bincount(leaf.ravel(), minlength=self.trees << self.depth)
        order = self.queue(sample[probes])
        place = np.empty_like(order)
        np.put_along_axis(place, order, np.arange(order.shape[1])[None], axis=1)
        held = np.cumsum(np.take_along_axis(np.broadcast_to(sizes, order.shape), order, axis=1), axis=1)
        first = np.full((len(probes), n), order.shape[1])  # rows taken before each member is met
        needed, shares = [], []
        for i, p in enumerate(probes):
            s = sample @ sample[p]
            s[p] = -np.inf
            near = np.argsort(-s, kind="stable")[: min(k, n - 1)]
            first[i] = place[i][leaf].min(axis=1)
            needed.append(held[i][first[i][near]])
        reach = float(np.quantile(np.concatenate(needed), recall)) / n
        for i in range(len(probes)):
            last = min(int((held[i] < reach * n).sum()), order.shape[1] - 1)
            shares.append((first[i] <= last).mean())
        return reach, float(np.mean(shares))


def _matrix(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.float64).reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id and the vector as doubles in bytes, of vectors that can take part; one row per id and vector."""
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    v = vectors.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>").alias("v"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["vec_id"], pa.array([np.array(x, dtype=np.float64).tobytes() for x in b["v"].to_pylist()], pa.binary())], names=["vec_id", "v"])

    kept = v.filter(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & finite & F.exists("v", lambda x: x != 0))
    return kept.mapInArrow(pack, "vec_id long, v binary")


def least_ids(vectors: DataFrame, keep: int) -> DataFrame:
    """Of equal vectors the rows with the ``keep`` smallest ids; batches drop the rest before anything is shuffled."""

    def few(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            held: dict[bytes, list[int]] = {}
            for i, v in zip(b["vec_id"].to_pylist(), b["v"].to_pylist()):
                held.setdefault(v, []).append(i)
            rows = [(i, v) for v, ids in held.items() for i in sorted(set(ids))[:keep]]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.binary())], names=["vec_id", "v"])

    kind = "vec_id long, v binary"
    once = vectors.mapInArrow(few, kind)
    near = once.repartition(F.xxhash64("v"), F.pmod(F.xxhash64("vec_id"), F.lit(16))).mapInArrow(few, kind)
    return near.repartition(F.xxhash64("v")).mapInArrow(few, kind)


def best_of(query: np.ndarray, vec: np.ndarray, score: np.ndarray, k: int) -> np.ndarray:
    """Rows of the ``k`` best different vec_ids of each query, by query, score (largest first) and vec_id."""
    by = np.lexsort((-score, vec, query))
    new = np.ones(len(by), dtype=bool)  # an id's nearest vector
    new[1:] = (query[by[1:]] != query[by[:-1]]) | (vec[by[1:]] != vec[by[:-1]])
    by = by[new]
    by = by[np.lexsort((vec[by], -score[by], query[by]))]
    q = query[by]
    nth = np.arange(len(q)) - np.searchsorted(q, q)
    return by[nth < k]


def search(vectors: DataFrame, queries: DataFrame, k: int = 20, trees: int = 4, visit: int | None = None, sample: int = 16_384, recall: float = 0.94) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` candidates with the largest inner product found for each row of ``queries``.

    Both frames have vec_id and embedding; a query's own id is no candidate. ``visit`` sets the number of leaves instead of
    measuring the reach for ``recall``.
    """
    spark = vectors.sparkSession
    arrow_batches(spark, 4000)
    rows = stage(least_ids(usable(vectors), k + 1).withColumn("size", F.octet_length("v")), "vectors", "uncompressed")
    asked = stage(usable(queries).groupBy("vec_id").agg(F.min("v").alias("v")).withColumn("size", F.octet_length("v")), "queries", "uncompressed")
    out = None
    for r in rows.groupBy("size").agg(F.count(F.lit(1)).alias("n")).orderBy("size").collect():  # one row per length of a vector
        of = F.col("size") == r["size"]
        one = _search(rows.filter(of).drop("size"), asked.filter(of).drop("size"), r["n"], k, trees, visit, sample, recall)
        out = one if out is None else out.unionByName(one)
    return spark.createDataFrame([], HIT) if out is None else out


def _search(rows: DataFrame, asked: DataFrame, total: int, k: int, trees: int, visit: int | None, sample: int, recall: float) -> DataFrame:
    spark = rows.sparkSession
    share = F.pmod(F.xxhash64("vec_id", F.lit(3)), F.lit(1 << 30)) < int((1 << 30) * min(1.0, sample / total))
    drawn = rows.filter(share).orderBy(F.xxhash64("vec_id")).limit(2 * sample).select("v").toPandas()  # bounded by 2 x sample
    fitted = np.unique(_matrix(pa.array(drawn["v"], pa.binary())), axis=0) if len(drawn) else _matrix(pa.array([rows.first()["v"]]))
    depth = max(0, round(np.log2(max(1.0, total / max(16.0, total**0.5)))))
    forest = Forest(fitted, trees if depth else 1, min(depth, MOST_LEAVES.bit_length() - 1))
    n_leaves = forest.trees << forest.depth
    reach = forest.measured_reach(fitted, k, recall)[0] if visit is None else 0.0
    sent = spark.sparkContext.broadcast(forest)  # planes: at most trees x MOST_LEAVES

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                leaf = sent.value.leaves(_matrix(b["v"]))
                ends = pa.array(np.arange(0, leaf.size + 1, leaf.shape[1], dtype=np.int32))
                yield pa.RecordBatch.from_arrays([b["vec_id"], b["v"], pa.ListArray.from_arrays(ends, pa.array(leaf.ravel()))], names=["vec_id", "v", "leaves"])

    kind = "vec_id long, v binary, leaves array<long>"
    indexed = stage(rows.mapInArrow(index, kind), "index", "uncompressed").withColumn("leaf", F.explode("leaves")).drop("leaves")
    sizes = np.zeros(n_leaves, dtype=np.int64)
    for r in indexed.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).collect():  # at most one row per leaf
        sizes[r["leaf"]] = r["n"]
    least = forest.trees * (k + 2)  # rows that hold more than k different vectors, as none is in more than ``trees`` leaves

    def visited(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                x = _matrix(part["v"])
                leaves = sent.value.visits(x, sizes, max(reach * total, least)) if visit is None else list(sent.value.queue(x)[:, :visit])
                ends = pa.array(np.cumsum([0, *map(len, leaves)]).astype(np.int32))
                yield pa.RecordBatch.from_arrays([part["vec_id"], part["v"], pa.ListArray.from_arrays(ends, pa.array(np.concatenate(leaves)))], names=["vec_id", "v", "leaves"])

    # leaves grow with the data, so both sides are cut into blocks
    visits = stage(asked.mapInArrow(visited, kind), "visits", "uncompressed").withColumn("leaf", F.explode("leaves")).drop("leaves")
    per = visits.groupBy("leaf").agg(F.ceil(F.count(F.lit(1)) / QUERIES_PER_BLOCK).cast("int").alias("parts"))
    shape = spark.createDataFrame([(i, -(-int(n) // ROWS_PER_BLOCK)) for i, n in enumerate(sizes) if n], "leaf long, blocks int").join(per, "leaf")
    shape = F.broadcast(stage(shape, "shape"))  # at most one row per leaf
    left = indexed.join(shape, "leaf").withColumn("block", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    right = visits.join(shape, "leaf").withColumn("part", F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))

    def meet(a: pa.Table, b: pa.Table) -> pa.Table:
        ids, qs = a["vec_id"].to_numpy(), b["vec_id"].to_numpy()
        x, q = _matrix(a["v"].combine_chunks()), _matrix(b["v"].combine_chunks())
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        long = np.linalg.norm(x, axis=1).max() if len(x) else 0.0
        by = np.argsort(ids, kind="stable")
        ids, x = ids[by], x[by]
        first = np.nonzero(np.append(True, ids[1:] != ids[:-1]))[0] if len(x) else np.zeros(0, np.int64)
        each = np.diff(np.append(first, len(ids)))  # rows of each id: one, unless ids repeat
        for i in range(0, len(q) if len(x) else 0, 512):
            s = q[i : i + 512] @ x.T
            s[qs[i : i + 512, None] == ids[None]] = -np.inf
            s = np.maximum.reduceat(s, first, axis=1) if len(first) < len(ids) else s
            edge = -np.partition(-s, k - 1, axis=1)[:, k - 1 : k] if s.shape[1] > k else np.full((len(s), 1), -np.inf)
            # the product's last bits may differ from the exact score's: whoever is that close to the edge is scored
            slack = 1e-12 * long * np.linalg.norm(q[i : i + 512], axis=1)[:, None]
            r, c = np.nonzero((s >= edge - slack) & (s > -np.inf))
            if len(first) < len(ids):
                n = each[c]
                nth = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                r, c = np.repeat(r, n), np.repeat(first[c], n) + nth
            exact = np.einsum("ij,ij->i", q[i + r], x[c])
            by = best_of(qs[i + r], ids[c], exact, k)
            out.append((qs[i + r[by]], ids[c[by]], exact[by]))
        return pa.table({n: np.concatenate([o[j] for o in out]) for j, n in enumerate(("query_id", "vec_id", "score"))})

    keys = ("leaf", "block", "part")
    met = left.select("vec_id", "v", *keys).groupBy(*keys).cogroup(right.select("vec_id", "v", *keys).groupBy(*keys)).applyInArrow(meet, "query_id long, vec_id long, score double")

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come grouped by query: ranks of its k best different candidates."""
        held: pa.Table | None = None

        def ranked(t: pa.Table) -> pa.RecordBatch:
            q, v, s = (t[c].to_numpy() for c in ("query_id", "vec_id", "score"))
            by = best_of(q, v, s, k)
            q = q[by]
            return pa.RecordBatch.from_arrays([pa.array(q), pa.array((np.arange(len(q)) - np.searchsorted(q, q) + 1).astype(np.int32)), pa.array(v[by]), pa.array(s[by])], names=["query_id", "rank", "vec_id", "score"])

        for b in batches:
            t = pa.Table.from_batches([b])
            t = t if held is None else pa.concat_tables([held, t])
            if not len(t):
                continue
            q = t["query_id"].to_numpy()
            cut = int(np.searchsorted(q, q[-1]))  # the last query may go on
            if cut:
                yield ranked(t.slice(0, cut))
            held = t.slice(cut)
        if held is not None and len(held):
            yield ranked(held)

    return met.repartition("query_id").sortWithinPartitions("query_id").mapInArrow(best, HIT)


def op4_vector_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return search(vectors, vectors.filter("vec_id % 20 = 0"))


QUERIES = {"op4_vector_search": op4_vector_search}
SQL: dict[str, str] = {}
