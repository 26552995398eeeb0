"""Semantic frames and the framed overlap.

No role parser is installed, so ``clauses`` stands in behind a plain function type: clauses are cut at punctuation, the
heaviest inner token is the predicate, and what lies left and right of it are two arguments. Any function from (tokens, weights)
to frames can take its place. A frame is (predicate span, {label: span}), spans being half-open.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import permutations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from pairsieve.methods.overlap import directional, matched, overlap, with_words

Frame = tuple[tuple[int, int], dict[str, tuple[int, int]]]
Parser = Callable[[list[str], np.ndarray], list[Frame]]


def clauses(tokens: list[str], weights: np.ndarray) -> list[Frame]:
    """Stand-in parser; clauses of fewer than three tokens hold no frame."""
    out, lo = [], 0
    for i in range(len(tokens) + 1):
        if i == len(tokens) or not any(c.isalnum() for c in tokens[i]):
            if i - lo >= 3:
                p = lo + 1 + int(np.argmax(weights[lo + 1 : i - 1]))
                out.append(((p, p + 1), {"ARG0": (lo, p), "ARG1": (p + 1, i)}))
            lo = i + 1
    return out


def align(a: list[Frame], b: list[Frame], s: np.ndarray) -> list[tuple[int, int]]:
    """Pairs of frames by predicate similarity: the best matching for up to six frames, else greedy."""
    if not a or not b:
        return []
    m = np.array([[s[x[0][0] : x[0][1], y[0][0] : y[0][1]].mean() for y in b] for x in a])
    if max(m.shape) <= 6:
        if m.shape[0] <= m.shape[1]:
            best = max(permutations(range(m.shape[1]), m.shape[0]), key=lambda p: sum(m[i, j] for i, j in enumerate(p)))
            return list(enumerate(best))
        best = max(permutations(range(m.shape[0]), m.shape[1]), key=lambda p: sum(m[i, j] for j, i in enumerate(p)))
        return [(i, j) for j, i in enumerate(best)]
    out, free_i, free_j = [], set(range(m.shape[0])), set(range(m.shape[1]))
    for k in np.argsort(-m, axis=None, kind="stable"):
        i, j = divmod(int(k), m.shape[1])
        if i in free_i and j in free_j:
            out.append((i, j))
            free_i.discard(i)
            free_j.discard(j)
    return out


def framed(s: np.ndarray, we: np.ndarray, wf: np.ndarray, fe: list[Frame], ff: list[Frame], n: int = 1, role_size: str = "presence") -> tuple[float, float]:
    """Frame precision and recall from the sentence's similarity matrix; 0 without a frame on either side.

    A role weighs as often as the second side has it, predicates a quarter of their number; a role counts in a side's
    denominator if it is there (``presence``) or by its tokens (``tokens``).
    """
    pairs = align(fe, ff, s)
    if not pairs:
        return 0.0, 0.0
    counts: dict[str, int] = {}
    for _, args in ff:
        for label in args:
            counts[label] = counts.get(label, 0) + 1
    wt = 0.25 * len(ff)

    def part(x: tuple[int, int], y: tuple[int, int], back: bool) -> float:
        sub = s[x[0] : x[1], y[0] : y[1]]
        return directional(sub.T, wf[y[0] : y[1]], n) if back else directional(sub, we[x[0] : x[1]], n)

    out = []
    for back in (False, True):
        top = bottom = 0.0
        for i, j in pairs:
            (pe, ae), (pf, af) = fe[i], ff[j]
            own, pred, size = (af, pf, s.shape[1]) if back else (ae, pe, s.shape[0])
            held = pred[1] - pred[0] + sum(b - a for a, b in own.values())
            num = wt * part(pe, pf, back) + sum(counts.get(k, 0) * part(ae[k], af[k], back) for k in ae.keys() & af.keys())
            amount = lambda k: own[k][1] - own[k][0] if role_size == "tokens" else 1
            den = wt + sum(counts.get(k, 0) * amount(k) for k in own)
            w = held / size
            top += w * num / den if den else 0.0
            bottom += w
        out.append(top / bottom if bottom else 0.0)
    return out[0], out[1]


def score_framed(pairs: DataFrame, e: str, f: str, words_e: DataFrame, words_f: DataFrame, n: int, unseen_e: float, unseen_f: float, beta: float = 1.0, prefix: str = "fr", parser: Parser = clauses) -> DataFrame:
    """``pairs`` with {prefix}_p and {prefix}_r: beta of the frame scores and 1 - beta of the sentence scores."""
    both = with_words(with_words(pairs.select("pair_id", e, f), e, words_e, unseen_e, "_e"), f, words_f, unseen_f, "_f")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in frames:
            got = []
            for te, de, tf, df in zip(x[e], x["_e"], x[f], x["_f"]):
                s, we, wf = matched(te, de, tf, df)
                plain = overlap(s, we, wf, n)
                inner = framed(s, we, wf, parser(list(te), we), parser(list(tf), wf)) if s.size and beta else (0.0, 0.0)
                got.append([beta * i + (1 - beta) * p for i, p in zip(inner, plain)])
            yield pd.DataFrame({"pair_id": x["pair_id"], f"{prefix}_p": [g[0] for g in got], f"{prefix}_r": [g[1] for g in got]})

    return pairs.join(both.mapInPandas(run, f"pair_id long, {prefix}_p double, {prefix}_r double"), "pair_id")


def parse(sents: DataFrame, id_: str, tok: str, parser: Parser = clauses) -> DataFrame:
    """id, frame, label (V for the predicate), lo, hi."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in frames:
            rows = [(i, k, label, *span) for i, t in zip(x[id_], x[tok]) for k, (p, args) in enumerate(parser(list(t), np.array([len(w) for w in t], dtype=float))) for label, span in (("V", p), *args.items())]
            yield pd.DataFrame(rows, columns=[id_, "frame", "label", "lo", "hi"])

    return sents.select(id_, tok).mapInPandas(run, f"{id_} long, frame int, label string, lo int, hi int")


def aligned(pairs: DataFrame, e: str, f: str, words_e: DataFrame, words_f: DataFrame, unseen_e: float, unseen_f: float, parser: Parser = clauses) -> DataFrame:
    """pair_id, e_predicate, f_predicate, similarity: the frames of both sides that are set against each other."""
    both = with_words(with_words(pairs.select("pair_id", e, f), e, words_e, unseen_e, "_e"), f, words_f, unseen_f, "_f")
    names = ["pair_id", "e_predicate", "f_predicate", "similarity"]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in frames:
            out = []
            for pair, te, de, tf, df in zip(x["pair_id"], x[e], x["_e"], x[f], x["_f"]):
                s, we, wf = matched(te, de, tf, df)
                a, b = parser(list(te), we) if len(we) else [], parser(list(tf), wf) if len(wf) else []
                for i, j in align(a, b, s):
                    (p, q), (r, t) = a[i][0], b[j][0]
                    out.append((pair, " ".join(te[p:q]), " ".join(tf[r:t]), float(s[p:q, r:t].mean())))
            yield pd.DataFrame(out, columns=names)

    return both.mapInPandas(run, "pair_id long, e_predicate string, f_predicate string, similarity double")
