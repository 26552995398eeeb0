"""Sentence vectors and their distances: means of word vectors, cosine, Mahalanobis distance under clean pairs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.text import ngrams
from pairsieve.methods.vectors import WIDE


def units(tok: str, n: int = 2):
    """Unigrams and longer n-grams of a token array up to ``n``, as the things that have vectors."""
    return F.concat(*[ngrams(tok, k) for k in range(1, n + 1)])


def packed(vecs: DataFrame, *keep: str) -> DataFrame:
    """token, vec, ``keep`` (strings): vectors as bytes behind a letter for their kind: a bit a number where all are 1 or -1 (units of a single
    context, most of them), else whole numbers as short as they fit."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for v in b["vec"]:
                x = np.asarray(v.values.to_numpy(zero_copy_only=False), dtype=float)
                if len(x) and (np.abs(x) == 1).all():
                    out.append(b"p" + np.packbits(x > 0).tobytes())
                    continue
                kind = next((k for k in "bhi" if np.array_equal(x.astype(k), x) and np.abs(x).max(initial=0) <= np.iinfo(k).max), "d") if np.isfinite(x).all() else "d"
                out.append(kind.encode() + x.astype(kind).tobytes())
            yield pa.RecordBatch.from_arrays([b["token"], pa.array(out, pa.binary()), *[b[c] for c in keep]], names=["token", "vec", *keep])

    return vecs.filter("vec is not null").select("token", "vec", *keep).mapInArrow(run, ", ".join(["token string, vec binary", *[f"`{c}` string" for c in keep]]))


def unpacked(x: bytes, dim: int) -> np.ndarray:
    if x[:1] == b"p":
        return np.unpackbits(np.frombuffer(x, np.uint8, offset=1), count=dim) * 2.0 - 1
    return np.frombuffer(x, x[:1].decode(), offset=1)


def embed(sents: DataFrame, id_: str, tok: str, vecs: DataFrame, dim: int, out: str = "vec", n: int = 1) -> DataFrame:
    """id and the mean vector of the known units of each sentence (null if none is known); beyond WIDE dimensions vectors travel as bytes."""
    each = sents.select(id_, F.explode(units(tok, n)).alias("token"))
    if dim <= WIDE:
        mean = each.join(vecs.select("token", "vec"), "token").groupBy(id_).agg(*[F.avg(F.get("vec", F.lit(k))).alias(f"m{k}") for k in range(dim)])
        return sents.select(id_).join(mean.select(id_, F.array(*[f"m{k}" for k in range(dim)]).alias(out)), id_, "left")
    vecs = vecs.select("token", "vec") if vecs.schema["vec"].dataType.simpleString() == "binary" else packed(vecs)
    held = each.join(vecs, "token").groupBy(id_).agg(F.collect_list("vec").alias("vecs"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            means = []
            for v in b["vecs"]:
                total = np.zeros(dim)
                for x in v.values.to_pylist():
                    total += unpacked(x, dim)
                means.append(total / len(v.values))
            yield pa.RecordBatch.from_arrays([b[id_], pa.array(means, pa.list_(pa.float64()))], names=[id_, out])

    made = held.mapInArrow(run, f"`{id_}` {sents.schema[id_].dataType.simpleString()}, `{out}` array<double>")
    return sents.select(id_).join(made, id_, "left")


def _moments(rows: DataFrame, col: str) -> tuple[int, np.ndarray, np.ndarray]:
    """Count, sum and second moments of an array column: a row per task, added up in a few tasks before the driver sees them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, s, m = 0, 0.0, 0.0
        for b in batches:
            if b.num_rows:
                x = np.array(b[col].to_pylist(), dtype=float)
                n, s, m = n + len(x), s + x.sum(axis=0), m + x.T @ x
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([s.tobytes()], pa.binary()), pa.array([m.tobytes()], pa.binary())], names=["n", "s", "m"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, s, m = 0, 0.0, 0.0
        for b in batches:
            for k, x, y in zip(*(b[c].to_pylist() for c in ("n", "s", "m"))):
                n, s, m = n + k, s + np.frombuffer(x), m + np.frombuffer(y)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([s.tobytes()], pa.binary()), pa.array([m.tobytes()], pa.binary())], names=["n", "s", "m"])

    kind = "n long, s binary, m binary"
    parts = rows.filter(F.col(col).isNotNull()).select(col).mapInArrow(run, kind).repartition(8).mapInArrow(add, kind).collect()
    if not parts:
        return 0, np.zeros(0), np.zeros((0, 0))
    s = sum(np.frombuffer(p["s"]) for p in parts)
    return sum(p["n"] for p in parts), s, sum(np.frombuffer(p["m"]) for p in parts).reshape(len(s), len(s))


def difference(u: str, v: str, form: str = "diff"):
    """What the distance looks at: v - u, or both next to each other."""
    if form == "concat":
        return F.concat(F.transform(u, lambda x: x.cast("double")), F.transform(v, lambda x: x.cast("double")))
    return F.zip_with(u, v, lambda a, b: b.cast("double") - a.cast("double"))


def fit_mahalanobis(clean: DataFrame, col: str, ridge: float = 1e-3) -> tuple[np.ndarray, np.ndarray]:
    """Mean and inverse Cholesky factor of the ridge-regularised covariance of ``col``."""
    n, s, m = _moments(clean, col)
    mean = s / n
    cov = m / n - np.outer(mean, mean)
    cov += ridge * max(np.trace(cov) / len(cov), 1e-12) * np.eye(len(cov)) if ridge else 0.0
    return mean, np.linalg.inv(np.linalg.cholesky(cov))


def mahalanobis(rows: DataFrame, col: str, model: tuple[np.ndarray, np.ndarray], out: str = "distance") -> DataFrame:
    """``rows`` with the distance of ``col`` (null where that is null); smaller is closer to the clean pairs."""
    mean, root = model
    kind = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema) + f", `{out}` double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = b[col].to_pylist()
            known = [i for i, v in enumerate(x) if v is not None]
            d: list[float | None] = [None] * len(x)
            if known:
                for i, v in zip(known, np.linalg.norm((np.array([x[i] for i in known], dtype=float) - mean) @ root.T, axis=1).tolist()):
                    d[i] = v
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(d, pa.float64())], names=[*b.schema.names, out])

    return rows.mapInArrow(run, kind)
