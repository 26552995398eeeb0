"""The novel-bigram filter as one min-aggregate.

Walking down a ranking, a pair stays if its source holds an n-gram that no earlier pair held. A dropped pair adds nothing new, so
"earlier" may mean earlier kept or all earlier pairs, and a pair stays exactly if it is the first of some n-gram's pairs: the
least rank per n-gram, then a semi-join on those ranks. Ties in score go to the smaller pair_id; a source without an n-gram is
dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.text import ngrams, tokenize
from pairsieve.plans.staging import discard, global_rank, stage


def ranked(pairs: DataFrame, score: str = "score") -> DataFrame:
    return global_rank(pairs, [F.col(score).desc_nulls_last(), F.col("pair_id")])


def _marked(letter: str):
    return lambda g: F.concat(F.lit(letter), g)


def novelty_filter(pairs: DataFrame, score: str = "score", n: int = 2, side: str = "src", min_new: int = 1) -> DataFrame:
    """``pairs`` (with ``rank``) that hold at least ``min_new`` new n-grams of ``side`` (src, tgt or both)."""
    rows = pairs if "rank" in pairs.columns else ranked(pairs, score)
    sides = ("src", "tgt") if side == "both" else (side,)
    marked = [F.transform(ngrams(tokenize(s), n), _marked(s[0])) for s in sides]
    grams = rows.select("rank", F.explode(F.array_distinct(F.concat(*marked))).alias("gram"))
    first = grams.groupBy("gram").agg(F.min("rank").alias("rank"))
    if min_new == 1:
        return rows.join(first.select("rank").distinct(), "rank", "left_semi")
    return _several_new(rows, grams, first, min_new)


#: Rows of undecided pairs that one task may settle in order.
FEW = 2_000_000


def _several_new(rows: DataFrame, grams: DataFrame, first: DataFrame, min_new: int) -> DataFrame:
    """More than one new n-gram needed: then only kept pairs count as seen.

    A pair that is the very first of enough n-grams is kept whatever becomes of others, and all its n-grams are seen below it. What is
    open then are the n-grams whose first pair is not such a one; only their rows stay on. Rounds do the same to these: pairs with
    enough first n-grams among the undecided are kept, rows below a kept pair of the same n-gram go, pairs left with too few are dropped.
    When few rows are left, one task walks down the ranks.
    """
    spark = rows.sparkSession
    first = stage(first, "first")
    kept = [stage(first.groupBy("rank").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_new).select("rank"), "kept")]
    open_ = first.join(kept[0], "rank", "left_anti").select("gram")
    live = grams.join(open_.hint("shuffle_hash"), "gram")
    sure = kept[0].withColumn("sure", F.lit(True))
    while True:
        marked = stage(live.join(sure, "rank", "left"), "marked")
        seen = marked.filter("sure").groupBy("gram").agg(F.min("rank").alias("seen"))
        rest = marked.filter("sure is null").join(seen, "gram", "left").filter("seen is null or rank < seen").select("rank", "gram")
        enough = rest.groupBy("rank").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_new)
        live = stage(rest.join(enough.select("rank"), "rank", "left_semi"), "open")
        n = live.count()
        discard(marked)
        if n <= FEW:
            break
        tops = live.groupBy("gram").agg(F.min("rank").alias("rank")).groupBy("rank").agg(F.count(F.lit(1)).alias("n"))
        kept.append(stage(tops.filter(F.col("n") >= min_new).select("rank"), "kept"))
        sure = kept[-1].withColumn("sure", F.lit(True))

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, now, own, out = set(), None, [], []
        for b in batches:
            for r, g in zip(b["rank"].to_pylist(), b["gram"].to_pylist()):
                if r != now:
                    if len(own) >= min_new:
                        seen.update(own)
                        out.append(now)
                    now, own = r, []
                if g not in seen:
                    own.append(g)
        if len(own) >= min_new:
            out.append(now)
        yield pa.RecordBatch.from_arrays([pa.array(out, pa.int64())], names=["rank"])

    if n:
        kept.append(live.repartition(1).sortWithinPartitions("rank").mapInArrow(walk, "rank long"))
    whole = kept[0]
    for k in kept[1:]:
        whole = whole.unionByName(k)
    return rows.join(whole, "rank", "left_semi")
