"""Directional n-gram overlap: idf-weighted best matches of word-vector similarity, in one language or across two.

For each n-gram of one side the best idf-weighted mean cosine over the other side's n-grams, averaged with n-gram weights.
Sentences shorter than n shrink n; an empty side scores 0. A token without a vector matches its own spelling only.

Word data reach the pairs as a broadcast table of a counted size, or beyond that size by a join on (pair, token). The similarity matrix of a
pair is computed once and gives precision, recall and the framed variants.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def similarity(e: list[str], f: list[str], ve: np.ndarray, vf: np.ndarray) -> np.ndarray:
    """Cosines of all token pairs; rows of zeros are tokens without a vector."""
    ne, nf = np.linalg.norm(ve, axis=1), np.linalg.norm(vf, axis=1)
    cos = (ve / np.maximum(ne, 1e-300)[:, None]) @ (vf / np.maximum(nf, 1e-300)[:, None]).T
    known = (ne > 0)[:, None] & (nf > 0)[None]
    if known.all():
        return cos
    return np.where(known, cos, np.array([[x == y for y in f] for x in e], dtype=float).reshape(len(e), len(f)))


def directional(s: np.ndarray, w: np.ndarray, n: int) -> float:
    """Overlap of the row side of ``s`` (its weights ``w``) with the column side."""
    n = min(n, *s.shape)
    if n == 0:
        return 0.0
    a, b = s.shape[0] - n + 1, s.shape[1] - n + 1
    total = sum(w[k : k + a, None] * s[k : k + a, k : k + b] for k in range(n))
    weight = sum(w[k : k + a] for k in range(n))
    best = (total / weight[:, None]).max(axis=1)
    return float((weight * best).sum() / weight.sum())


def overlap(s: np.ndarray, we: np.ndarray, wf: np.ndarray, n: int) -> tuple[float, float]:
    """Precision (over the rows) and recall (over the columns)."""
    return directional(s, we, n), directional(s.T, wf, n)


def fscore(p: Column | str, r: Column | str, alpha: float = 0.5) -> Column:
    p, r = (F.col(x) if isinstance(x, str) else x for x in (p, r))
    return F.coalesce(F.try_divide(p * r, alpha * p + (1 - alpha) * r), F.lit(0.0))


def with_words(pairs: DataFrame, tok: str, words: DataFrame, unseen: float, out: str) -> DataFrame:
    """``pairs`` with ``out``: an array of (i, w, vec) for the tokens of ``tok``; ``words`` has token, idf, vec."""
    each = pairs.select("pair_id", F.posexplode(tok).alias("i", "token")).join(words.select("token", "idf", "vec"), "token", "left")
    found = each.groupBy("pair_id").agg(F.array_sort(F.collect_list(F.struct("i", F.coalesce("idf", F.lit(unseen)).alias("w"), "vec")), lambda a, b: a["i"] - b["i"]).alias(out))
    return pairs.join(found, "pair_id", "left")


def words(idf: DataFrame, vecs: DataFrame) -> DataFrame:
    return idf.select("token", "idf").join(vecs.select("token", "vec"), "token", "full")


def side(tokens, data) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Tokens, weights and vectors of one sentence."""
    tokens = list(tokens) if tokens is not None else []
    if not tokens:
        return [], np.zeros(0), np.zeros((0, 1))
    d = next((len(x["vec"]) for x in data if x["vec"] is not None), 1)
    return tokens, np.array([x["w"] for x in data]), np.array([x["vec"] if x["vec"] is not None else np.zeros(d) for x in data], dtype=float)


def matched(e_tok, e_data, f_tok, f_data) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Similarity matrix and both weights of a pair."""
    return _paired(side(e_tok, e_data), side(f_tok, f_data))


#: Words of a table that may be sent to every task (some 50 MB at a few dozen dimensions); a larger one is joined.
MOST_SENT = 200_000


class Lexicon:
    """A counted table of words (token, idf, vec) in arrays, for tasks to look tokens up in."""

    def __init__(self, rows: pa.Table):
        self.at = {t: i for i, t in enumerate(rows["token"].to_pylist())}
        self.idf = rows["idf"].to_numpy().astype(float)  # nulls are nan
        parts = [c for c in rows["vec"].chunks if len(c)]
        d = next((int(n) for c in parts for n in pc.drop_null(pc.list_value_length(c))[:1].to_pylist()), 1)
        self.vec = np.zeros((rows.num_rows + 1, d))
        at = 0
        for c in parts:  # whole columns, no object a word
            self.vec[at + np.nonzero(c.is_valid().to_numpy(zero_copy_only=False))[0]] = c.flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            at += len(c)

    def side(self, tokens, unseen: float) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Tokens, weights and vectors of one sentence, as ``side`` gives them."""
        tokens = list(tokens) if tokens is not None else []
        at = np.array([self.at.get(t, -1) for t in tokens], dtype=np.int64)
        w = np.append(self.idf, np.nan)[at] if len(at) else np.zeros(0)
        return tokens, np.where(np.isnan(w), unseen, w), self.vec[at]


def sent(words: DataFrame, most: int):
    """``words`` as a broadcast Lexicon if it has at most ``most`` rows, else nothing."""
    if words.count() > most:
        return None
    return words.sparkSession.sparkContext.broadcast(Lexicon(words.select("token", "idf", "vec").toArrow()))


def _paired(e: tuple, f: tuple) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    (te, we, ve), (tf, wf, vf) = e, f
    if ve.shape[1] != vf.shape[1]:  # one side knows no vector at all
        ve, vf = np.zeros((len(te), 1)), np.zeros((len(tf), 1))
    return similarity(te, tf, ve, vf), we, wf


def score(pairs: DataFrame, e: str, f: str, words_e: DataFrame, words_f: DataFrame, n: int, unseen_e: float, unseen_f: float, prefix: str = "o", most_sent: int = MOST_SENT) -> DataFrame:
    """``pairs`` (pair_id, token arrays ``e`` and ``f``) with {prefix}_p and {prefix}_r.

    Word tables of at most ``most_sent`` rows go to the tasks and nothing is shuffled; larger ones are joined token by token.
    """
    kind = f"pair_id long, {prefix}_p double, {prefix}_r double"
    le = sent(words_e, most_sent)
    lf = le if words_f is words_e else sent(words_f, most_sent)

    def table(x: pd.DataFrame, got: list) -> pd.DataFrame:
        return pd.DataFrame({"pair_id": x["pair_id"], f"{prefix}_p": [g[0] for g in got], f"{prefix}_r": [g[1] for g in got]})

    if le is not None and lf is not None:

        def looked_up(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for x in frames:
                yield table(x, [overlap(*_paired(le.value.side(a, unseen_e), lf.value.side(b, unseen_f)), n) for a, b in zip(x[e], x[f])])

        return pairs.join(pairs.select("pair_id", e, f).mapInPandas(looked_up, kind), "pair_id")
    both = with_words(with_words(pairs.select("pair_id", e, f), e, words_e, unseen_e, "_e"), f, words_f, unseen_f, "_f")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in frames:
            yield table(x, [overlap(*matched(*r), n) for r in zip(x[e], x["_e"], x[f], x["_f"])])

    return pairs.join(both.mapInPandas(run, kind), "pair_id")
