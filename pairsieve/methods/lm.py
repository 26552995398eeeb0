"""Interpolated Kneser-Ney language models as tables, one per order, and perplexities by joins.

Sentences are rows with a token array; one start and one end mark frame them. Highest-order counts are plain, lower orders count
different left neighbours. The discount is fixed or estimated per order (modified: three discounts from counts of counts,
falling back to the fixed one where those are degenerate). Unigrams keep mass for one unknown word.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.plans.staging import discard, stage

START, END = "<s>", "</s>"
FIXED = 0.75


@dataclass
class Model:
    """Per order k: grams (ctx, w, d: discounted probability) and contexts (ctx, g: weight of the order below); order 1 has ctx ''."""

    order: int
    grams: list[DataFrame]
    contexts: list[DataFrame]
    unknown: float


class Later:
    """A model that is counted when it is first asked for, and whose tables can be let go."""

    def __init__(self, order: int, make: Callable[[], Model]):
        self.order, self._make, self._model = order, make, None

    @property
    def model(self) -> Model:
        if self._model is None:
            self._model = self._make()
        return self._model

    grams = property(lambda self: self.model.grams)
    contexts = property(lambda self: self.model.contexts)
    unknown = property(lambda self: self.model.unknown)

    def let_go(self) -> None:
        if self._model is not None:
            discard(*self._model.grams, *self._model.contexts)
            self._model = None


def framed(tok: Column | str) -> Column:
    return F.concat(F.array(F.lit(START)), tok, F.array(F.lit(END)))


def spans(sents: DataFrame, tok: str, n: int) -> DataFrame:
    """ctx, w of every n-gram of the framed sentences."""
    t = sents.select(framed(tok).alias("t")).filter(F.size("t") >= n)
    at = t.select("t", F.explode(F.sequence(F.lit(n), F.size("t"))).alias("i"))
    ctx = F.lit("") if n == 1 else F.array_join(F.slice("t", F.col("i") - (n - 1), n - 1), " ")
    return at.select(ctx.alias("ctx"), F.element_at("t", F.col("i")).alias("w"))


def counts(sents: DataFrame, tok: str = "tok", order: int = 3, min_count: int = 1) -> DataFrame:
    """order, gram, n for all orders up to ``order``; longer grams below ``min_count`` are pruned."""
    out = None
    for n in range(1, order + 1):
        one = spans(sents, tok, n).select(F.trim(F.concat_ws(" ", "ctx", "w")).alias("gram")).groupBy("gram").agg(F.count(F.lit(1)).alias("n")).withColumn("order", F.lit(n))
        one = one.filter((F.col("n") >= min_count) | (F.lit(n) == 1)).select("order", "gram", "n")
        out = one if out is None else out.unionByName(one)
    return out


def _discount(rows: DataFrame, kind: str) -> Column:
    if kind == "fixed":
        return F.lit(FIXED)
    cc = {r["c"]: r["n"] for r in rows.filter("c <= 4").groupBy("c").agg(F.count(F.lit(1)).alias("n")).collect()}  # four rows
    n1, n2, n3, n4 = (cc.get(i, 0) for i in (1, 2, 3, 4))
    if not (n1 and n2 and n3):
        return F.lit(FIXED)
    y = n1 / (n1 + 2 * n2)
    d = [1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3]
    if not all(0 < x < i + 1 for i, x in enumerate(d)):
        return F.lit(FIXED)
    return F.when(F.col("c") == 1, d[0]).when(F.col("c") == 2, d[1]).otherwise(d[2])


def fit(sents: DataFrame, tok: str = "tok", order: int = 3, discount: str = "fixed", min_count: dict[int, int] | None = None) -> Later:
    """A model of ``order``; ``min_count`` prunes grams of an order below a count (their mass goes to the order below)."""
    return Later(order, lambda: _fit(sents, tok, order, discount, min_count))


def _fit(sents: DataFrame, tok: str, order: int, discount: str, min_count: dict[int, int] | None) -> Model:
    now = stage(spans(sents, tok, order).groupBy("ctx", "w").agg(F.count(F.lit(1)).alias("c")), "grams")
    grams, contexts = [], []
    below = F.when(F.instr("ctx", " ") > 0, F.expr("substring(ctx, instr(ctx, ' ') + 1)")).otherwise(F.lit(""))
    for k in range(order, 1, -1):
        d = _discount(now, discount)
        total = now.withColumn("d", F.least(d, F.col("c"))).groupBy("ctx").agg(F.sum("c").alias("all"), F.sum("d").alias("cut"))
        least = (min_count or {}).get(k, 1)
        kept = now.filter(F.col("c") >= least)
        if least > 1:  # pruned grams give all their count away
            lost = now.filter(F.col("c") < least).groupBy("ctx").agg(F.sum(F.col("c") - F.least(d, F.col("c"))).alias("lost"))
            total = total.join(lost, "ctx", "left").withColumn("cut", F.col("cut") + F.coalesce("lost", F.lit(0.0))).drop("lost")
        grams.append(stage(kept.join(total, "ctx").select("ctx", "w", (F.greatest(F.col("c") - d, F.lit(0.0)) / F.col("all")).alias("d")), "kn"))
        contexts.append(stage(total.select("ctx", (F.col("cut") / F.col("all")).alias("g")), "kn-ctx"))
        lower = stage(now.select(below.alias("ctx"), "w").groupBy("ctx", "w").agg(F.count(F.lit(1)).alias("c")), "grams")
        discard(now)
        now = lower
    counted = now
    if order == 1:
        now = now.filter(F.col("w") != START)
    sums = now.agg(F.sum("c").alias("t"), F.count(F.lit(1)).alias("v")).first()
    total, vocab = sums["t"] or 1, sums["v"]
    spare = FIXED * vocab / (vocab + 1) / total if vocab else 1.0
    grams.append(stage(now.select("ctx", "w", ((F.col("c") - FIXED) / total + spare).alias("d")), "kn"))
    discard(counted)
    return Model(order, grams[::-1], contexts[::-1], spare)


def token_probabilities(sents: DataFrame, id_: str, tok: str, model: Model) -> DataFrame:
    """id, i, w, p of every token and the end mark."""
    t = sents.select(F.col(id_).alias("id"), framed(tok).alias("t"))
    rows = t.select("id", "t", F.explode(F.sequence(F.lit(2), F.size("t"))).alias("i"))
    ctx = [F.when(F.col("i") > k, F.array_join(F.slice("t", F.greatest(F.col("i") - k, F.lit(1)), k), " ")) for k in range(1, model.order)]
    rows = rows.select("id", "i", F.element_at("t", F.col("i")).alias("w"), *[c.alias(f"c{k}") for k, c in enumerate(ctx, 1)])
    rows = rows.join(model.grams[0].select("w", F.col("d").alias("p")), "w", "left").withColumn("p", F.coalesce("p", F.lit(model.unknown)))
    for k in range(1, model.order):
        rows = rows.join(model.grams[k].select(F.col("ctx").alias(f"c{k}"), "w", "d"), [f"c{k}", "w"], "left").join(model.contexts[k - 1].select(F.col("ctx").alias(f"c{k}"), "g"), f"c{k}", "left")
        rows = rows.withColumn("p", F.coalesce("d", F.lit(0.0)) + F.coalesce("g", F.lit(1.0)) * F.col("p")).drop("d", "g", f"c{k}")
    return rows.select("id", "i", "w", "p")


def perplexity(sents: DataFrame, id_: str, tok: str, model: Model, out: str = "ppl") -> DataFrame:
    """id, perplexity of each sentence over its tokens and the end mark."""
    return token_probabilities(sents, id_, tok, model).groupBy("id").agg(F.exp(-F.avg(F.log("p"))).alias(out)).withColumnRenamed("id", id_)


def ratio(a: Column | str, b: Column | str) -> Column:
    """The smaller perplexity over the larger."""
    return F.try_divide(F.least(a, b), F.greatest(a, b))


def _asked(model: Model | Later, sents: DataFrame, tok: str) -> Model:
    """``model`` with only the n-grams and contexts that ``sents`` look up, in tables of its own."""
    grams, contexts = [stage(model.grams[0], "kn")], []
    for k in range(1, model.order):
        held = stage(spans(sents, tok, k + 1).distinct(), "asked")
        grams.append(stage(model.grams[k].join(held, ["ctx", "w"], "left_semi"), "kn"))
        contexts.append(stage(model.contexts[k - 1].join(held.select("ctx").distinct(), "ctx", "left_semi"), "kn-ctx"))
        discard(held)
    return Model(model.order, grams, contexts, model.unknown)


def mixture(models: list[Model], dev: DataFrame, id_: str, tok: str, iters: int = 20) -> list[float]:
    """Weights of a mixture by EM on a development set (one probability per token and model, a staged table).

    One model's tables are there at a time, cut down to what the development set asks them for.
    """
    parts = []
    for model in models:
        own = _asked(model, dev, tok)
        if isinstance(model, Later):
            model.let_go()
        parts.append(stage(token_probabilities(dev, id_, tok, own).select("id", "i", "p"), "mixture"))
        discard(*own.grams, *own.contexts)
    rows = None
    for m, p in enumerate(parts):
        p = p.withColumnRenamed("p", f"p{m}")
        rows = p if rows is None else rows.join(p, ["id", "i"])
    rows = stage(rows, "mixture")
    discard(*parts)
    w = [1 / len(models)] * len(models)
    for _ in range(iters):
        mixed = sum((w[m] * F.col(f"p{m}") for m in range(1, len(models))), w[0] * F.col("p0"))
        got = rows.agg(*[F.avg(w[m] * F.col(f"p{m}") / mixed).alias(f"w{m}") for m in range(len(models))]).first()
        w = [got[f"w{m}"] for m in range(len(models))]
    return w


def tags(tok: Column | str) -> Column:
    """Shape-and-suffix classes in place of part-of-speech tags: numbers, marks, short words, and two-letter suffixes."""
    return F.transform(tok, lambda t: F.when(t.rlike("^[0-9]+$"), "NUM").when(F.length(t) <= 1, F.when(t.rlike(r"\p{L}"), "S1").otherwise("PUN")).when(F.length(t) <= 3, F.concat(F.lit("F_"), t)).otherwise(F.concat(F.lit("X_"), F.substring(t, -2, 2))))
