"""Initial filtering of sentence pairs (pair_id, src, tgt): masked dedup, numbers, language, length.

Nulls on either side are dropped first. Of equal pairs the smallest pair_id stays. Both dedups are aggregates.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.text import mask_addresses, number_share, numbers, strip_numbers, tokenize
from pairsieve.plans.staging import stage

RULES = ("dedup_masked", "identical", "numbers", "dedup_stripped", "identical_stripped", "language", "length")
MOST_TOKENS = 150


def keys(pairs: DataFrame) -> DataFrame:
    """``pairs`` with masked sides and both keys."""
    p = pairs.filter("src is not null and tgt is not null").withColumn("msrc", mask_addresses("src")).withColumn("mtgt", mask_addresses("tgt"))
    p = p.withColumn("ssrc", strip_numbers("msrc")).withColumn("stgt", strip_numbers("mtgt"))
    return p.withColumn("key1", F.sha2(F.concat_ws("\t", "msrc", "mtgt"), 256)).withColumn("key2", F.sha2(F.concat_ws("\t", "ssrc", "stgt"), 256))


def numbers_ok(min_share: float = 0.5) -> Column:
    a, b = numbers("src"), numbers("tgt")
    return (number_share(a, b) > min_share) & (number_share(b, a) > min_share)


def length_ok(most: int = MOST_TOKENS) -> Column:
    return (F.size(tokenize("src")) <= most) & (F.size(tokenize("tgt")) <= most)


def first_of(keyed: DataFrame, *key: str) -> DataFrame:
    """The smallest pair_id of each key, as an aggregate that combines before it moves rows (unless they lie by the key already)."""
    rest = [c for c in keyed.columns if c not in ("pair_id", *key)]
    first = keyed.groupBy(*key).agg(F.min(F.struct("pair_id", *rest)).alias("_first"))
    return first.select(*key, "_first.*").select(*keyed.columns)


def dedup_masked(pairs: DataFrame) -> DataFrame:
    return first_of(keys(pairs), "key1").select(*pairs.columns)


def drop_identical(pairs: DataFrame) -> DataFrame:
    return keys(pairs).filter("msrc <> mtgt").select(*pairs.columns)


def filter_numbers(pairs: DataFrame, min_share: float = 0.5) -> DataFrame:
    return pairs.filter("src is not null and tgt is not null").filter(numbers_ok(min_share))


def dedup_stripped(pairs: DataFrame) -> DataFrame:
    return first_of(keys(pairs), "key2").select(*pairs.columns)


def drop_identical_stripped(pairs: DataFrame) -> DataFrame:
    return keys(pairs).filter("ssrc <> stgt").select(*pairs.columns)


def filter_length(pairs: DataFrame, most: int = MOST_TOKENS) -> DataFrame:
    return pairs.filter("src is not null and tgt is not null").filter(length_ok(most))


def initial_filter(pairs: DataFrame, rules: tuple[str, ...] = RULES, language: Column | None = None, order: str = "as_described", copies: str = "few") -> DataFrame:
    """The chain in its described order, or with the row-local rules first (``filters_first``: other representatives may survive).

    ``language`` is a condition on columns of ``pairs`` (say, of detected languages); without it that rule is idle. ``copies``: where they are
    "few", both dedups share one exchange by the second key; where some pair may fill a good part of the corpus ("many"), each task keeps
    one row of a key before anything moves, for a second exchange of what is left.
    """
    on = set(rules)
    k = keys(pairs)
    # conditions that depend on a dedup key alone hold for whole groups, so they may run before the exchange
    if "identical" in on:
        k = k.filter("msrc <> mtgt")
    if "identical_stripped" in on:
        k = k.filter("ssrc <> stgt")
    local = [c for name, c in (("numbers", numbers_ok()), ("length", length_ok())) if name in on]
    if language is not None and "language" in on:
        local.append(language)
    if order == "filters_first":
        for c in local:
            k = k.filter(c)
    k = k.select(*pairs.columns, "key1", "key2")
    if copies == "few" and on & {"dedup_masked", "dedup_stripped"}:
        k = k.repartition("key2")
    if "dedup_masked" in on:
        k = first_of(k, "key2", "key1")
    if order == "as_described" and "numbers" in on:
        k = k.filter(numbers_ok())
    if "dedup_stripped" in on:
        k = first_of(k, "key2")
    if order == "as_described":
        for c in local[1 if "numbers" in on else 0 :]:
            k = k.filter(c)  # conditions on the row that stands for its group
    return k.select(*pairs.columns)


def funnel(pairs: DataFrame, language: Column | None = None) -> DataFrame:
    """step, rule, pairs and words left after each rule, in the described order; the language rule only with a condition for it.

    Two aggregates that combine within the task: per masked pair (its sums and its first row), then per stripped pair.
    """
    local = {"identical": F.col("msrc") != F.col("mtgt"), "numbers": numbers_ok(), "identical_stripped": F.col("ssrc") != F.col("stgt"), "language": F.lit(True) if language is None else language, "length": length_ok()}
    flags = [c.alias(f"ok_{r}") for r, c in local.items()]
    words = [F.size(tokenize("src")).cast("long").alias("ws"), F.size(tokenize("tgt")).cast("long").alias("wt")]
    k = keys(pairs).select("pair_id", "key1", "key2", *flags, *words)
    row = F.struct("pair_id", *[f"ok_{r}" for r in local], "ws", "wt")
    masked = stage(k.groupBy("key2", "key1").agg(F.count(F.lit(1)).alias("n"), F.sum("ws").alias("all_ws"), F.sum("wt").alias("all_wt"), F.min(row).alias("f")), "funnel")
    stripped = masked.filter("f.ok_identical and f.ok_numbers").groupBy("key2").agg(F.min("f").alias("f"))

    def left(rule: str, *needs: str) -> list[Column]:
        ok = F.lit(True)
        for n in needs:
            ok = ok & F.col(f"f.ok_{n}")
        one = [F.when(ok, x) for x in (F.lit(1).cast("long"), F.col("f.ws"), F.col("f.wt"))]
        return [F.lit(rule).alias("rule"), *[F.coalesce(F.sum(x), F.lit(0)).alias(c) for x, c in zip(one, ("pairs", "src_words", "tgt_words"))]]

    raw = [F.lit("raw").alias("rule"), *[F.coalesce(F.sum(x), F.lit(0)).alias(c) for x, c in (("n", "pairs"), ("all_ws", "src_words"), ("all_wt", "tgt_words"))]]
    late = ["identical_stripped", *(["language"] if language is not None else []), "length"]
    steps = [(masked, raw), (masked, left("dedup_masked")), (masked, left("identical", "identical")), (masked, left("numbers", "identical", "numbers")), (stripped, left("dedup_stripped"))]
    steps += [(stripped, left(r, *late[: i + 1])) for i, r in enumerate(late)]
    out = None
    for i, (rows, columns) in enumerate(steps):
        one = rows.agg(*columns[1:]).select(F.lit(i).alias("step"), columns[0], "pairs", "src_words", "tgt_words")
        out = one if out is None else out.unionByName(one)
    return out
