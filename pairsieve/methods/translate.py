"""A small phrase-based translator: monotone beam search with limited reordering over a phrase table and a bigram model.

It stands in for the large systems whose output the filter needs and whose BLEU the filter is judged by. The tables are cut
to the phrases of a batch's sentences by a join before they reach Python, so their size is that of the sentences.
"""

from __future__ import annotations

from collections.abc import Iterator

import math

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.text import ngrams
from pairsieve.methods.lm import START

WEIGHTS = {"phrase": 1.0, "lm": 0.3, "words": 0.2, "jump": 0.3}


def search(src: list[str], options: dict[str, list[tuple[str, float]]], lm: dict[tuple[str, str], float], weights: dict[str, float], beam: int = 8, limit: int = 7, longest: int = 4) -> list[str]:
    """Best-scoring translation; source phrases may be taken up to ``limit`` places ahead of the first open word."""
    n = len(src)
    stacks: list[dict] = [{} for _ in range(n + 1)]
    stacks[0][(0, 0, START)] = (0.0, [])
    for done in range(n):
        best = sorted(stacks[done].items(), key=lambda x: -x[1][0])[:beam]
        for (mask, end, last), (score, words) in best:
            first = next((i for i in range(n) if not mask >> i & 1), n)
            for a in range(first, min(n, first + limit + 1)):
                for b in range(a + 1, min(n, a + longest) + 1):
                    span = ((1 << (b - a)) - 1) << a
                    if mask & span:
                        break
                    key = " ".join(src[a:b])
                    for out, logp in options.get(key, [(key, -10.0)] if b - a == 1 else []):
                        new = out.split(" ")
                        s, prev = score + weights["phrase"] * logp - weights["jump"] * abs(a - end) + weights["words"] * len(new), last
                        for w in new:
                            s, prev = s + weights["lm"] * lm.get((prev, w), -8.0), w
                        k, at = done + b - a, (mask | span, b, prev)
                        if at not in stacks[k] or stacks[k][at][0] < s:
                            stacks[k][at] = (s, words + new)
    return max(stacks[n].values(), key=lambda x: x[0])[1] if stacks[n] else []


def translate(sents: DataFrame, id_: str, tok: str, phrases: DataFrame, bigrams: DataFrame, weights: dict[str, float] | None = None, options: int = 5, longest: int = 4, most_tokens: int = 60, out: str = "translation") -> DataFrame:
    """``sents`` with ``out``; sentences of more than ``most_tokens`` tokens are translated in stretches of that many.

    ``phrases`` has s, t, p; ``bigrams`` has ctx, w, d (an order of a language model).
    """
    weights = weights or WEIGHTS
    keys = sents.select(id_, F.explode(F.array_distinct(F.concat(*[ngrams(tok, n) for n in range(1, longest + 1)]))).alias("s"))
    ranked = phrases.groupBy("s").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("p")).alias("q"), "t"))), 1, options).alias("o"))
    own = keys.join(ranked, "s").select(id_, "s", F.explode("o").alias("o")).select(id_, "s", "o.t", (-F.col("o.q")).alias("p"))
    opts = own.groupBy(id_).agg(F.collect_list(F.struct("s", "t", "p")).alias("options"))
    words = own.select(id_, F.explode(F.split("t", " ")).alias("w")).distinct()
    pairs = bigrams.filter(F.instr("ctx", " ") == 0).join(words, "w")
    left = words.withColumnRenamed("w", "ctx").unionByName(words.select(id_).distinct().withColumn("ctx", F.lit(START)))
    lm = pairs.join(left, [id_, "ctx"]).groupBy(id_).agg(F.collect_list(F.struct("ctx", "w", "d")).alias("lm"))
    rows = sents.select(id_, tok).join(opts, id_, "left").join(lm, id_, "left")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in frames:
            got = []
            for t, o, m in zip(x[tok], x["options"], x["lm"]):
                table: dict[str, list] = {}
                for e in o if o is not None else ():
                    table.setdefault(e["s"], []).append((e["t"], math.log(max(e["p"], 1e-9))))
                grams = {(e["ctx"], e["w"]): math.log(max(e["d"], 1e-9)) for e in (m if m is not None else ())}
                t = list(t)
                got.append([w for i in range(0, len(t), most_tokens) for w in search(t[i : i + most_tokens], table, grams, weights)])
            yield pd.DataFrame({id_: x[id_], out: got})

    return sents.join(rows.mapInPandas(run, f"{id_} long, {out} array<string>"), id_)


def tune(dev: DataFrame, id_: str, tok: str, ref: str, phrases: DataFrame, bigrams: DataFrame, grid: dict[str, tuple[float, ...]] | None = None) -> list[tuple[str, float, float]]:
    """One round of coordinate search on BLEU of a development set: (weight, value, bleu) of every trial."""
    from pairsieve.methods.measure import bleu

    now, best, tried = dict(WEIGHTS), -1.0, []
    for name, values in (grid or {"lm": (0.1, 0.5), "words": (0.0, 0.5)}).items():
        for v in values:
            trial = now | {name: v}
            got = bleu(translate(dev, id_, tok, phrases, bigrams, trial), [], "translation", ref).first()["bleu"]
            tried.append((name, v, float(got)))
            if got > best:
                best, now = got, trial
    return tried
