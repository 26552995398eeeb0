"""Connected components as DataFrame operations over bounded pieces."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import stage

#: Edges that one task joins by itself.
EDGES_PER_TASK = 1 << 20


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of edges (a, b) and the least node of each one's component: hooks to the smaller root, then pointers are halved."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while len(u):
        ru, rv = root[u], root[v]
        open_ = ru != rv
        u, v = u[open_], v[open_]
        np.minimum.at(root, np.maximum(ru, rv)[open_], np.minimum(ru, rv)[open_])
        while (root[root] != root).any():
            root = root[root]
    return nodes, nodes[root]


def _contracted(edges: DataFrame, tasks: int) -> DataFrame:
    """Edges (a: node, b: least node) that join what each of ``tasks`` parts of ``edges`` joins; one part gives the components."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(b["a"].to_numpy(), b["b"].to_numpy()) for b in batches]
        if sum(len(x) for x, _ in held):
            nodes, least = forest(*(np.concatenate(x) for x in zip(*held)))
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(least)], names=["a", "b"])

    dealt = edges.coalesce(1) if tasks == 1 else edges.repartition(tasks)
    return dealt.select("a", "b").mapInArrow(run, "a long, b long")


def _star(edges: DataFrame, small: bool) -> DataFrame:
    """One large-star (or small-star) step over undirected edges a > b: neighbours move to the least of the neighbourhood."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))) if not small else edges
    least = stage(both.groupBy("a").agg(F.min("b").alias("least")).select("a", F.least("a", "least").alias("least")), "least")
    joined = both.join(least.hint("merge"), "a")  # a hub's rows meet one row: adaptive execution splits them
    if small:
        moved = joined.select(F.col("b").alias("x"), F.col("least").alias("y")).unionByName(least.select(F.col("a").alias("x"), F.col("least").alias("y")))
    else:
        moved = joined.filter("b > a").select(F.col("b").alias("x"), F.col("least").alias("y"))
    return stage(moved.filter("x <> y").select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct(), "star")


def components(edges: DataFrame, most: int = 40) -> DataFrame:
    """node, component (the least node reachable) for every node of ``edges`` (a, b), staged by the caller.

    Each round replaces the edges of every bounded part by those of a forest; once one part holds them all, they are the components.
    Until then large and small stars alternate. Ends at the latest when a round of stars changes nothing.
    """

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())

    now, seen = edges, mark(edges)
    for _ in range(most):
        tasks = max(1, -(-seen[0] // EDGES_PER_TASK))
        if tasks == 1:
            return _contracted(now, 1).select(F.col("a").alias("node"), F.col("b").alias("component"))
        now = stage(_contracted(now, tasks).filter("a <> b"), "forest")
        now = _star(_star(now, small=False), small=True)
        found = mark(now)
        if found == seen:
            break
        seen = found
    else:
        raise RuntimeError("components did not settle")
    heads = now.select(F.col("b").alias("node")).distinct().withColumn("component", F.col("node"))
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(heads)
