"""Synthetic development pairs from clean ones (pair_id, stok, ttok), with error type, side, share and a target score."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.text import draw
from pairsieve.plans.staging import global_rank, stage

COLUMNS = ("pair_id", "stok", "ttok", "error_type", "side", "share", "target")


def _share(kind: str, side: str) -> Column:
    """0.1 to 0.9, by the md5 of the pair."""
    return (draw(F.concat(F.lit(f"{kind}:{side}:"), F.col("pair_id").cast("string")), 9) + 1) / 10


def _finish(df: DataFrame, kind: str, side: str, new: Column, share: Column, target: Column) -> DataFrame:
    stok, ttok = (new, F.col("ttok")) if side == "s" else (F.col("stok"), new)
    return df.select("pair_id", stok.alias("stok"), ttok.alias("ttok"), F.lit(kind).alias("error_type"), F.lit(side).alias("side"), F.round(share, 6).alias("share"), F.round(target, 6).alias("target"))


def positives(clean: DataFrame) -> DataFrame:
    return _finish(clean, "none", "t", F.col("ttok"), F.lit(0.0), F.lit(1.0))


def offset(clean: DataFrame, side: str) -> DataFrame:
    """The first tokens of a side, as many as the share says, move one place round."""
    tok = F.col(f"{side}tok")
    k = F.ceil(_share("offset", side) * F.size(tok)).cast("int")
    new = F.concat(F.slice(tok, 2, F.greatest(k - 1, F.lit(0))), F.slice(tok, 1, 1), F.slice(tok, k + 1, F.size(tok)))
    share = k / F.size(tok)
    return _finish(clean.filter(F.size(tok) >= 2), "offset", side, new, share, 1 - share)


def delete(clean: DataFrame, side: str) -> DataFrame:
    """Tokens go by the md5 of pair and place."""
    tok, share = F.col(f"{side}tok"), _share("delete", side)
    new = F.filter(tok, lambda x, i: draw(F.concat_ws(":", F.lit("d"), F.col("pair_id").cast("string"), i.cast("string")), 100) >= share * 100)
    gone = 1 - F.size(new) / F.size(tok)
    return _finish(clean, "delete", side, new, gone, 1 - gone)


def insert_foreign(clean: DataFrame, side: str, pool: DataFrame, most: int = 50) -> DataFrame:
    """Tokens of a third language after some places; ``pool`` has token and n, the ``most`` frequent ones are used."""
    top = pool.orderBy(F.desc("n"), "token").limit(most)
    words = top.agg(F.transform(F.array_sort(F.collect_list(F.struct((-F.col("n")).alias("o"), "token"))), lambda x: x["token"]).alias("pool"))  # at most ``most`` words, one row
    tok, share = F.col(f"{side}tok"), _share("foreign", side)
    at = lambda i, x: F.concat_ws(":", F.lit(x), F.col("pair_id").cast("string"), i.cast("string"))
    put = F.flatten(F.transform(tok, lambda t, i: F.when(draw(at(i, "f"), 100) < share * 100, F.array(t, F.get("pool", (draw(at(i, "w"), 1 << 20) % F.size("pool")).cast("int")))).otherwise(F.array(t))))
    added = (F.size(put) - F.size(tok)) / F.size(put)
    return _finish(clean.crossJoin(F.broadcast(words)), "foreign", side, put, added, 1 - added)


def misalign(clean: DataFrame, lag: int = 1) -> DataFrame:
    """Targets of the pairs ``lag`` places on, by a join on ranks."""
    rows = stage(global_rank(clean, [F.col("pair_id")], "r"), "misalign")
    n = rows.count()
    other = rows.select(F.col("r").alias("q"), F.col("ttok").alias("ttok2"))
    moved = rows.withColumn("q", (F.col("r") + lag - 1) % max(n, 1) + 1).join(other, "q")
    return _finish(moved, "misaligned", "t", F.col("ttok2"), F.lit(1.0), F.lit(0.0))


def system_outputs(clean: DataFrame, good: DataFrame, bad: DataFrame) -> DataFrame:
    """Outputs of a good and a bad translator (pair_id, translation) in place of the target; target score: share of its tokens kept."""
    out = None
    for name, made in (("best_system", good), ("worst_system", bad)):
        both = clean.join(made.select("pair_id", "translation"), "pair_id")
        kept = F.size(F.array_intersect("translation", "ttok")) / F.greatest(F.size(F.array_distinct("translation")), F.lit(1))
        one = _finish(both, name, "t", F.col("translation"), 1 - kept, 0.5 + kept / 2)
        out = one if out is None else out.unionByName(one)
    return out


def build_dev(clean: DataFrame, pool: DataFrame, most: int | None = 11_000, outputs: DataFrame | None = None) -> DataFrame:
    """All kinds together, with folds that keep a sentence's variants together; about ``most`` rows by the md5 of pair and kind, or all."""
    out = positives(clean).unionByName(misalign(clean))
    for side in ("s", "t"):
        out = out.unionByName(offset(clean, side)).unionByName(delete(clean, side)).unionByName(insert_foreign(clean, side, pool))
    if outputs is not None:
        out = out.unionByName(outputs)
    out = out.withColumn("fold", draw(F.col("pair_id"), 10).cast("int"))
    return out if most is None else sample(out, most)


def sample(dev: DataFrame, most: int = 11_000) -> DataFrame:
    """``most`` rows of a development set by the md5 of pair and kind."""
    return dev.orderBy(F.md5(F.concat_ws(":", F.col("pair_id").cast("string"), "error_type", "side"))).limit(most)
