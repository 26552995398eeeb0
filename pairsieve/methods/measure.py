"""Measures: precision at k, BLEU, averages, ranks and differences of a result cube, coverage, lengths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.functions.text import ngrams, tokenize
from pairsieve.plans.staging import global_rank


def precision_at_k(long: DataFrame, k: int | None = None) -> DataFrame:
    """feature, k, precision for rows (pair_id, feature, score, is_parallel); k is the number of positives unless given.

    Ties go to the smaller pair_id; missing scores come last. Ranks come from one range partitioning over all features.
    """
    rows = global_rank(long.select("feature", "pair_id", "score", "is_parallel"), ["feature", F.col("score").desc_nulls_last(), "pair_id"], "at")
    size = long.groupBy("feature").agg((F.sum(F.col("is_parallel").cast("int")) if k is None else F.lit(k)).cast("long").alias("k"))
    first = rows.groupBy("feature").agg(F.min("at").alias("first"))
    tops = F.broadcast(size.join(first, "feature"))  # a row per feature
    hit = F.sum(F.when((F.col("at") - F.col("first") < F.col("k")) & F.col("is_parallel"), 1).otherwise(0))
    return rows.join(tops, "feature").groupBy("feature", "k").agg(hit.alias("hits")).select("feature", "k", F.round(F.try_divide("hits", "k"), 6).alias("precision"))


def bleu(rows: DataFrame, keys: list[str], hyp: str, ref: str, order: int = 4) -> DataFrame:
    """Corpus BLEU (in percent) of token arrays per ``keys``, with the n-gram matches and the brevity penalty; 0 if an order has no match."""
    out = rows.select(*keys, F.monotonically_increasing_id().alias("_id"), F.col(hyp).alias("h"), F.col(ref).alias("r"))
    parts = None
    for n in range(1, order + 1):
        both = out.select(*keys, ngrams("h", n).alias("a"), ngrams("r", n).alias("b"))
        count = lambda arr, v: F.size(F.filter(arr, lambda y: y == v))
        clip = F.aggregate(F.array_distinct("a"), F.lit(0), lambda acc, v: acc + F.least(count(F.col("a"), v), count(F.col("b"), v)))  # noqa: B023
        one = both.select(*keys, F.lit(n).alias("n"), clip.alias("m"), F.size("a").alias("t"))
        parts = one if parts is None else parts.unionByName(one)
    sums = parts.groupBy(*keys, "n").agg(F.sum("m").alias("m"), F.sum("t").alias("t"))
    logs = sums.groupBy(*keys).agg(F.sum(F.when(F.col("m") > 0, F.log(F.col("m") / F.col("t")))).alias("l"), F.min("m").alias("least"))
    size = out.groupBy(*keys).agg(F.sum(F.size("h")).alias("hl"), F.sum(F.size("r")).alias("rl"))
    brevity = F.when(F.col("hl") >= F.col("rl"), 1.0).otherwise(F.exp(1 - F.try_divide("rl", "hl")))
    score = F.when(F.col("least") > 0, 100 * brevity * F.exp(F.col("l") / order)).otherwise(0.0)
    joined = logs.join(size, keys) if keys else logs.crossJoin(size)  # one row each without keys
    return joined.select(*keys, score.alias("bleu"))


def averages(cube: DataFrame) -> DataFrame:
    """Mean BLEU over the test sets other than dev, per (system, mt, budget), (system, budget) and system."""
    rows = cube.filter("split <> 'dev'")
    by = rows.groupingSets([["system", "mt", "budget"], ["system", "budget"], ["system"]], "system", "mt", "budget").agg(F.avg("bleu").alias("average"))
    return by


def ranks(cube: DataFrame, by: list[str], score: str = "bleu") -> DataFrame:
    """``cube`` with rank, best and top10 within ``by``."""
    w = Window.partitionBy(*by)
    return cube.withColumn("rank", F.rank().over(w.orderBy(F.desc(score)))).withColumn("best", F.max(score).over(w)).withColumn("top10", F.col("rank") <= 10)


def mean_difference(cube: DataFrame, pairs: DataFrame) -> DataFrame:
    """Mean BLEU difference (second minus first) per mt and budget over paired systems (first, second)."""
    key = ["mt", "budget", "split"]
    a, b = cube.withColumnsRenamed({"system": "first", "bleu": "b1"}), cube.withColumnsRenamed({"system": "second", "bleu": "b2"})
    return a.join(F.broadcast(pairs), "first").join(b, [*key, "second"]).groupBy("mt", "budget").agg(F.avg(F.col("b2") - F.col("b1")).alias("difference"))


def coverage(chosen: DataFrame, every: DataFrame, col: str = "src", n: int = 1, exact: bool = True) -> DataFrame:
    """n, kinds in the selection, kinds in all, share; sketches in place of exact counts where those cost too much."""
    count = F.count_distinct if exact else F.approx_count_distinct
    kinds = lambda df, x: df.select(F.explode(ngrams(tokenize(col), n)).alias("g")).agg(count("g").alias(x))
    return kinds(chosen, "chosen").crossJoin(kinds(every, "every")).select(F.lit(n).alias("n"), "chosen", "every", F.round(F.try_divide("chosen", "every"), 6).alias("share"))  # one row each


def lengths(rows: DataFrame, col: str = "src", wide: int = 10) -> DataFrame:
    """bin, pairs, share, and the entropy (in bits) of the length histogram."""
    bins = rows.select(F.floor(F.size(tokenize(col)) / wide).alias("bin")).groupBy("bin").agg(F.count(F.lit(1)).alias("pairs"))
    whole = bins.agg(F.sum("pairs").alias("all"))
    share: Column = F.col("pairs") / F.col("all")
    with_share = bins.crossJoin(F.broadcast(whole)).withColumn("p", share)
    entropy = with_share.agg((-F.sum(F.col("p") * F.log2("p"))).alias("entropy"))
    return with_share.crossJoin(F.broadcast(entropy)).select("bin", "pairs", F.round("p", 6).alias("share"), F.round("entropy", 6).alias("entropy"))
