"""Inverse document frequencies and word vectors.

``random_index`` vectors are integer sums of sign vectors drawn from md5, so they are the same in every run and engine; contexts are
neighbouring words (one language) or the pair itself (two languages share pair ids). ``skipgram`` trains MLlib's word2vec, on
code-mixed sentences for two languages; ``procrustes`` rotates one language's vectors onto the other's over a seed lexicon.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DIM = 32
#: Beyond so many dimensions rows move before they are summed up: a context is shorter than a row of sums.
WIDE = 64


def idf(sents: DataFrame, tok: str = "tok") -> DataFrame:
    """token, df, idf = ln((N + 1) / (df + 1)) + 1 over the rows of ``sents``."""
    n = sents.agg(F.count(F.lit(1)).alias("n_all"))
    df = sents.select(F.explode(F.array_distinct(tok)).alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    return df.crossJoin(F.broadcast(n)).withColumn("idf", F.log((F.col("n_all") + 1) / (F.col("df") + 1)) + 1).drop("n_all")  # one row on the right


def unseen_idf(sents: DataFrame) -> float:
    return float(np.log(sents.count() + 1) + 1)


def signs(context: Column, dim: int = DIM) -> list[Column]:
    """+1 or -1 per dimension from a digest of a context's text, 32 dimensions to each eight hex digits: md5 for 128, SHA-512 for 512 of them."""
    if dim > 512:
        raise ValueError("at most 512 dimensions")
    digest = F.md5(context.cast("string")) if dim <= 128 else F.sha2(context.cast("string"), 512)
    words = [F.conv(F.substring(digest, 8 * i + 1, 8), 16, 10).cast("long") for i in range(-(-dim // 32))]
    return [F.shiftright(words[k // 32], k % 32).bitwiseAND(F.lit(1)) * 2 - 1 for k in range(dim)]


def _summed(counted: DataFrame, key: list[str], dim: int) -> DataFrame:
    """Sum of n times the sign vector of ``context`` for each key, as one array."""
    if dim > WIDE:
        counted = counted.repartition(*key)
    parts = counted.groupBy(*key).agg(*[F.sum(F.col("n") * s).alias(f"d{k}") for k, s in enumerate(signs(F.col("context"), dim))])
    return parts.select(*key, F.array(*[F.col(f"d{k}").cast("double") for k in range(dim)]).alias("vec"))


def random_index_mono(sents: DataFrame, tok: str = "tok", window: int = 2, dim: int = DIM) -> DataFrame:
    """token, vec: contexts are the words at most ``window`` places away."""
    at = sents.select(F.col(tok).alias("t"), F.posexplode(tok).alias("i", "token"))
    near = F.concat(*[F.when((F.col("i") + k >= 0) & (F.col("i") + k < F.size("t")), F.array(F.get("t", F.col("i") + k))).otherwise(F.array().cast("array<string>")) for k in range(-window, window + 1) if k])
    counted = at.select("token", F.explode(near).alias("context")).groupBy("token", "context").agg(F.count(F.lit(1)).alias("n"))
    return _summed(counted, ["token"], dim)


def random_index_cross(pairs: DataFrame, dim: int = DIM) -> DataFrame:
    """token, lang (s or t), vec: contexts are the pairs (pair_id, stok, ttok) that hold the token."""
    side = lambda c, x: pairs.select(F.col("pair_id").alias("context"), F.lit(x).alias("lang"), F.explode(F.array_distinct(c)).alias("token"))
    return _summed(side("stok", "s").unionByName(side("ttok", "t")).withColumn("n", F.lit(1)), ["token", "lang"], dim)


def skipgram(sents: DataFrame, tok: str = "tok", dim: int = DIM, iters: int = 1, min_count: int = 2) -> DataFrame:
    from pyspark.ml.feature import Word2Vec
    from pyspark.ml.functions import vector_to_array

    model = Word2Vec(vectorSize=dim, minCount=min_count, maxIter=iters, seed=1, inputCol=tok, outputCol="v").fit(sents)
    return model.getVectors().select(F.col("word").alias("token"), vector_to_array("vector").alias("vec"))


def mixed(pairs: DataFrame) -> DataFrame:
    """Code-mixed sentences: tokens of both sides interleaved by relative position, marked by side."""
    mark = lambda c, x: F.transform(c, lambda t, i: F.struct((i / F.size(c)).alias("p"), F.concat(F.lit(x), t).alias("t")))
    return pairs.select(F.transform(F.array_sort(F.concat(mark("stok", "s:"), mark("ttok", "t:"))), lambda x: x["t"]).alias("tok"))


def mixed_skipgram(pairs: DataFrame, dim: int = DIM) -> DataFrame:
    v = skipgram(mixed(pairs), dim=dim)
    return v.select(F.substring("token", 3, 10_000).alias("token"), F.substring("token", 1, 1).alias("lang"), "vec")


def _crossed(rows: DataFrame) -> np.ndarray | None:
    """Sum of outer products of the unit vectors a and b of all rows: added up in the tasks, then in a few, before the driver sees it."""

    def total(batches: Iterator[pa.RecordBatch], parts) -> Iterator[pa.RecordBatch]:
        m = sum((parts(b) for b in batches if b.num_rows), 0)
        if isinstance(m, np.ndarray):
            yield pa.RecordBatch.from_arrays([pa.array([m.tobytes()], pa.binary())], names=["m"])

    def unit(x: pa.Array) -> np.ndarray:
        v = np.array(x.to_pylist(), dtype=float)
        return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)

    per_task = rows.select("a", "b").mapInArrow(lambda x: total(x, lambda b: unit(b["a"]).T @ unit(b["b"])), "m binary")
    few = per_task.repartition(8).mapInArrow(lambda x: total(x, lambda b: sum(np.frombuffer(m) for m in b["m"].to_pylist())), "m binary").collect()
    if not few:
        return None
    m = sum(np.frombuffer(r["m"]) for r in few)
    return m.reshape(round(len(m) ** 0.5), -1)


def procrustes(src: DataFrame, tgt: DataFrame, seed: DataFrame) -> DataFrame:
    """token, lang, vec: ``src`` vectors rotated onto ``tgt`` over all of a seed lexicon (vectors of one size)."""
    sides = [v.select(F.col("token").alias(k), F.col("vec").alias(x)) for v, k, x in ((src, "src_tok", "a"), (tgt, "tgt_tok", "b"))]
    cross = _crossed(seed.join(sides[0], "src_tok").join(sides[1], "tgt_tok"))
    if cross is not None:
        u, _, w = np.linalg.svd(cross)
        turn = (u @ w).tolist()
        turned = F.array(*[F.aggregate(F.zip_with("vec", F.array(*[F.lit(r[k]) for r in turn]), lambda x, y: x * y), F.lit(0.0), lambda x, y: x + y) for k in range(len(turn))])
        src = src.withColumn("vec", turned)
    return src.select("token", F.lit("s").alias("lang"), "vec").unionByName(tgt.select("token", F.lit("t").alias("lang"), "vec"))


def dot(a: Column | str, b: Column | str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda x, y: x + y)


def cosine(a: Column | str, b: Column | str) -> Column:
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a) * dot(b, b)))
