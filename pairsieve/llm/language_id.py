"""Language identification: script ranges narrow the candidates, Viterbi over per-word scores labels spans.

``fit`` counts letter trigrams and whole words of about ``per_lang`` hash-chosen labelled documents of each language; that sample is the only
bound, and the model has every language and feature in it. ``predict`` looks at every word of every whole
text: the script of its letters selects the languages that were seen to use it, naive Bayes scores those, and Viterbi with
a penalty for each switch of language gives every word a label. The document's language has the most letters.

Null texts and texts without a letter: ``und``, score 0. Ties go to the language that sorts first. An empty table gives an empty
result; with no labelled rows at all everything is ``und``. Repeated rows give repeated rows. Other columns play no part.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import arrow_batches, table


def _numerals() -> str:
    """Characters that count as word characters and are neither letters nor decimal digits (superscripts, Roman numerals, fractions)."""
    return "".join(chr(c) for c in range(0x110000) if chr(c).isalnum() and not chr(c).isalpha() and not chr(c).isdecimal())


#: Runs of letters.
WORD = re.compile(rf"[^\W\d_{_numerals()}]+")
_ROUGH = re.compile(r"[^\W\d_]+")  # the same but for such numerals, and much faster


def words_of(text: str) -> list[str]:
    """Runs of letters of the lower-cased text, as WORD finds them."""
    rough = _ROUGH.findall(text.lower())
    if all(map(str.isalpha, rough)):
        return rough
    return [x for w in rough for x in ([w] if w.isalpha() else WORD.findall(w))]


#: First code points of script ranges, in order (fixed values, from the Unicode block list); 0 is Latin and all unlisted ones.
SCRIPTS = ((0x370, 1), (0x400, 2), (0x530, 3), (0x590, 4), (0x600, 5), (0x780, 0), (0x900, 6), (0x980, 0), (0xE00, 7), (0xE80, 0), (0x10A0, 8), (0x1100, 9), (0x1200, 0), (0x1F00, 1), (0x2000, 0), (0x3040, 10), (0x3100, 0), (0x3400, 11), (0xA000, 0), (0xAC00, 9), (0xD7B0, 0), (0xF900, 11), (0xFB00, 0), (0x20000, 11))
N_SCRIPTS = 12
#: A language uses a script that at least this share of its words is written in.
SCRIPT_SHARE = 0.05
OUT_OF_SCRIPT = -60.0


def script(word: str) -> int:
    """The script of a word's first letter."""
    c = ord(word[0])
    return next((s for at, s in reversed(SCRIPTS) if c >= at), 0)


def features(word: str) -> list[str]:
    """Trigrams of the word between marks, and the word itself."""
    w = f"^{word}$"
    return [w, *(w[i : i + 3] for i in range(len(w) - 2))]


class Model:
    """Log-probabilities of features by language, and which scripts each language uses."""

    def __init__(self, langs: list[str], counts: list[tuple[str, str, int]], smooth: float = 0.5):
        self.langs = langs
        at = {x: i for i, x in enumerate(langs)}
        table_: dict[str, list[float]] = {}
        self.scripts = np.zeros((N_SCRIPTS, len(langs)))
        for lang, feature, n in counts:
            if feature.startswith("script "):
                self.scripts[int(feature[7:]), at[lang]] += n
            else:
                table_.setdefault(feature, [0.0] * len(langs))[at[lang]] += n
        grid = np.array([*table_.values()]) if table_ else np.zeros((0, len(langs)))
        total = grid.sum(axis=0) + smooth * (len(grid) + 1)
        self.at = {f: i for i, f in enumerate(table_)}
        self.logp = np.log(grid + smooth) - np.log(total)
        uses = self.scripts >= SCRIPT_SHARE * np.maximum(self.scripts.sum(axis=0), 1)
        uses[~uses.any(axis=1)] = True  # a script nobody was seen to use narrows nothing
        self.narrow = np.where(uses, 0.0, OUT_OF_SCRIPT)

    def scores(self, words: list[str]) -> np.ndarray:
        """For each word its mean log-probability of known features, times their number but at most 4, and the narrowing by script."""
        out = self.narrow[np.fromiter(map(script, words), dtype=np.int64, count=len(words))]
        at = [[i for i in map(self.at.get, features(w)) if i is not None] for w in words]
        n = np.fromiter(map(len, at), dtype=np.int64, count=len(at))
        known = np.nonzero(n)[0]
        if len(known):
            flat = np.fromiter((i for x in at for i in x), dtype=np.int64, count=int(n.sum()))
            sums = np.add.reduceat(self.logp[flat], (np.cumsum(n) - n)[known], axis=0)
            out[known] += sums * (np.minimum(n[known], 4) / n[known])[:, None]
        return out

    def score(self, word: str) -> list[float]:
        return self.scores([word])[0].tolist()


def fit(docs: DataFrame, per_lang: int = 400) -> Model:
    """A model from the labelled rows of ``docs`` (text, lang, doc_id); doc_id only draws the sample."""
    rows = docs.filter("text is not null and lang is not null")
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}  # one row per language
    langs = sorted(sizes)
    if not langs:
        return Model([], [])
    draw = F.pmod(F.xxhash64(F.col("doc_id"), F.lit(17)), F.lit(1 << 30))
    share = F.element_at(F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(int((1 << 30) * min(1.0, per_lang / sizes[k]))))]), F.col("lang"))
    chosen = rows.filter(F.col("lang").isin(langs)).filter(draw < share).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, Counter] = {}
        for b in batches:
            for lang, text in zip(b["lang"].to_pylist(), b["text"].to_pylist()):
                own = seen.setdefault(lang, Counter())
                for w, n in Counter(words_of(text)).items():
                    own[f"script {script(w)}"] += n
                    for f in features(w):
                        own[f] += n
        out = [(k, f, n) for k, c in seen.items() for f, n in c.items()]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out)], names=["lang", "feature", "n"])

    counted = chosen.mapInArrow(count, "lang string, feature string, n long").groupBy("feature", "lang").agg(F.sum("n").alias("n"))
    return Model(langs, sorted((r["lang"], r["feature"], r["n"]) for r in counted.collect()))  # the features of the sample


class Scores(dict):
    """Word -> row of a score table that grows by the words met, started anew beyond ``cap`` words."""

    def __init__(self, model: Model, cap: int = 400_000):
        super().__init__()
        self.model, self.cap = model, cap
        self.rows = np.zeros((0, len(model.langs)))

    def table(self, texts: list[list[str]]) -> tuple[np.ndarray, np.ndarray]:
        """Score rows of all words of ``texts`` in order, and the words' lengths."""
        words = [w for t in texts for w in t]
        new = list(set(words) - self.keys())
        if len(self) + len(new) > self.cap:
            self.clear()
            self.rows = self.rows[:0]
            new = list(set(words))
        if new:
            self.update(zip(new, range(len(self), len(self) + len(new))))
            self.rows = np.concatenate([self.rows, self.model.scores(new)])
        at = np.fromiter(map(self.__getitem__, words), dtype=np.int64, count=len(words))
        return self.rows[at], np.fromiter(map(len, words), dtype=np.int64, count=len(words))


def viterbi(scores: np.ndarray, sizes: np.ndarray, penalty: float) -> np.ndarray:
    """Best label of each word; ``sizes`` words belong to each text in turn. Texts advance side by side, longest first."""
    order = np.argsort(-sizes, kind="stable")
    start = (np.cumsum(sizes) - sizes)[order]
    steps = sizes[order]
    live = np.searchsorted(-steps, -np.arange(1, int(steps[0]) + 1), side="right") if len(steps) else []
    came = np.zeros(len(scores), dtype=np.int16)
    stay = np.ones(scores.shape, dtype=bool)
    best = np.zeros((len(sizes), scores.shape[1]))
    for t, n in enumerate(live):
        v = best[:n]
        if t:
            top = v.argmax(axis=1)
            jump = v[np.arange(n), top][:, None] - penalty
            at = start[:n] + t
            came[at], stay[at] = top, v >= jump
            v = np.maximum(v, jump)
        best[:n] = v + scores[start[:n] + t]
    label = np.zeros(len(scores), dtype=np.int16)
    now = best.argmax(axis=1)
    for t in range(len(live) - 1, -1, -1):
        n = live[t]
        at = start[:n] + t
        label[at] = now[:n]
        now[:n] = np.where(stay[at, now[:n]], now[:n], came[at])
    return label


def _spans(text: str, labels: list[int], langs: list[str]) -> list[dict]:
    out: list[dict] = []
    for m, k in zip(WORD.finditer(text.lower()), labels):
        if out and out[-1]["lang"] == langs[k]:
            out[-1]["length"] = m.end() - out[-1]["start"]
        else:
            out.append({"start": m.start(), "length": m.end() - m.start(), "lang": langs[k]})
    return out


def label(texts: list[str], own: Scores, penalty: float, with_spans: bool = False) -> list[tuple]:
    """(language, its share of the letters, spans) of each text; spans count characters of the lower-cased text."""
    langs = own.model.langs
    words = [words_of(t) for t in texts]
    sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    if not langs or not sizes.sum():
        return [("und", 0.0, [])] * len(texts)
    scores, letters = own.table(words)
    labels = viterbi(scores, sizes, penalty)
    won = np.bincount(np.repeat(np.arange(len(texts)), sizes) * len(langs) + labels, weights=letters, minlength=len(texts) * len(langs)).reshape(len(texts), -1)
    share = won.max(axis=1) / np.maximum(won.sum(axis=1), 1)
    ends = np.cumsum(sizes)
    return [(langs[int(w.argmax())] if n else "und", float(s) if n else 0.0, _spans(t, labels[e - n : e].tolist(), langs) if with_spans else None) for t, w, s, n, e in zip(texts, won, share, sizes.tolist(), ends.tolist())]


def _labelled(texts: list[str | None], own: Scores, penalty: float, with_spans: bool, group_chars: int) -> list[tuple]:
    """Labels of a batch, in groups of about ``group_chars`` characters."""
    got, lo, held = [], 0, 0
    for i, t in enumerate(texts):
        held += len(t or "")
        if held >= group_chars or i == len(texts) - 1:
            got += label([x or "" for x in texts[lo : i + 1]], own, penalty, with_spans)
            lo, held = i + 1, 0
    return got


def keep_recognised(docs: DataFrame, model: Model, min_score: float = 0.5, penalty: float = 12.0, group_chars: int = 6_000_000) -> DataFrame:
    """``docs`` with all its columns, without the rows of no language or with less than ``min_score`` of one."""
    spark = docs.sparkSession
    arrow_batches(spark, 2000)
    sent = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Scores(sent.value)
        for b in batches:
            got = _labelled(b["text"].to_pylist(), own, penalty, False, group_chars)
            yield b.filter(pa.array([lang != "und" and score >= min_score for lang, score, _ in got], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def predict(docs: DataFrame, model: Model, penalty: float = 12.0, with_spans: bool = False, group_chars: int = 6_000_000) -> DataFrame:
    """doc_id, lang_pred, score; ``with_spans`` adds spans (first character, length, language) of equal labels."""
    spark = docs.sparkSession
    arrow_batches(spark, 2000)
    sent = spark.sparkContext.broadcast(model)
    kind = "doc_id long, lang_pred string, score double" + ", spans array<struct<start: int, length: int, lang: string>>" * with_spans

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Scores(sent.value)
        for b in batches:
            got = _labelled(b["text"].to_pylist(), own, penalty, with_spans, group_chars)
            cols = [pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())]
            if with_spans:
                cols.append(pa.array([g[2] for g in got], pa.list_(pa.struct([("start", pa.int32()), ("length", pa.int32()), ("lang", pa.string())]))))
            yield pa.RecordBatch.from_arrays([b["doc_id"], *cols], names=["doc_id", "lang_pred", "score", "spans"][: 1 + len(cols)])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, kind)


def held_out(doc_id: str = "doc_id"):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs.filter(~held_out()))
    return predict(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


QUERIES = {"op10_language_id": op10_language_id}
SQL: dict[str, str] = {}
