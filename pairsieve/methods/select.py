"""Selection by word budget, top k, and the baseline scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.functions.text import draw, tokenize
from pairsieve.methods.redundancy import ranked

BUCKETS, BLOCK_ROWS = 1000, 1 << 20


def random_score(pairs: DataFrame, seed: int = 0) -> DataFrame:
    """A score in [0, 1) from the md5 of the pair_id: reproducible in every engine."""
    return pairs.withColumn("score", draw(F.concat(F.lit(f"{seed}:"), F.col("pair_id").cast("string")), 1 << 31) / (1 << 31))


def top_k(pairs: DataFrame, k: int, score: str = "score") -> DataFrame:
    return pairs.orderBy(F.col(score).desc_nulls_last(), "pair_id").limit(k)


def by_budget(pairs: DataFrame, budget: int | None = None, share: float | None = None, score: str = "score", side: str = "tgt") -> DataFrame:
    """Best-first pairs (score descending, then pair_id) until the next would pass the budget of ``side`` words.

    ``share`` is a share of all words. Ranks are cut into blocks of at most BLOCK_ROWS; their word sums tell what stands before each, so every
    block up to the one that holds the cut is summed by itself.
    """
    rows = ranked(pairs, score).withColumn("words", F.size(tokenize(side)).cast("long"))
    total = rows.agg(F.sum("words").alias("w"), F.max("rank").alias("n")).first()
    if not total["n"]:
        return rows.withColumn("cum_words", F.lit(0).cast("long"))
    budget = int(total["w"] * share) if budget is None else budget
    wide = min(-(-total["n"] // BUCKETS), BLOCK_ROWS)
    rows = rows.withColumn("block", F.floor((F.col("rank") - 1) / wide))
    blocks = rows.groupBy("block").agg(F.sum("words").alias("w"))  # a row per block
    before = blocks.withColumn("before", F.coalesce(F.sum("w").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("w")
    near = rows.join(before.filter(F.col("before") <= budget), "block")
    running = F.col("before") + F.sum("words").over(Window.partitionBy("block").orderBy("rank"))
    return near.withColumn("cum_words", running).filter(F.col("cum_words") <= budget).drop("block", "before")


def cipher_aligner(pairs: DataFrame, words: DataFrame) -> DataFrame:
    """A given-aligner stand-in: share of source tokens whose lexicon partner is on the other side, times the length ratio."""
    p = pairs.withColumn("_s", tokenize("src")).withColumn("_t", tokenize("tgt"))
    each = p.select("pair_id", "_t", F.explode("_s").alias("src_tok")).join(words.select("src_tok", "tgt_tok"), "src_tok", "left")
    hit = each.groupBy("pair_id").agg(F.avg(F.when(F.array_contains("_t", F.col("tgt_tok")), 1.0).otherwise(0.0)).alias("hit"))
    ratio = F.least(F.size("_s"), F.size("_t")) / F.greatest(F.size("_s"), F.size("_t"), F.lit(1))
    return p.join(hit, "pair_id").withColumn("score", F.round(F.col("hit") * ratio, 9)).drop("_s", "_t", "hit")
