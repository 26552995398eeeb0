"""Language detection with confidence: character-trigram naive Bayes.

Trigrams of a lower-cased line are met with a table of log-probabilities, summed per line and language, and turned into a confidence by a
softmax over the mean score times the number of trigrams, at most ``sure`` of them. A line without known trigrams is undetected. The table
holds every trigram seen. Up to MOST_SENT rows of it go to the tasks, and rows are looked up where they lie; a larger one is joined.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.plans.staging import stage

MOST_SENT = 2_000_000


def lettered(c: str) -> Column:
    """A lower-cased line, anything but letters as a blank, blanks around it."""
    return F.concat(F.lit(" "), F.regexp_replace(F.lower(c), r"[^\p{L}]+", " "), F.lit(" "))


def keys(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Row and key (21 bits a character) of every trigram of non-null texts; one of less than three characters is a key by itself."""
    size = pc.utf8_length(texts).to_numpy(zero_copy_only=False).astype(np.int64)
    c = np.frombuffer("".join(texts.to_pylist()).encode("utf-32-le"), np.uint32).astype(np.int64)
    row, last = np.repeat(np.arange(len(size)), size), np.repeat(np.cumsum(size), size)
    at = np.arange(len(c))
    after = lambda k: np.where(at + k < last, np.append(c[k:], np.zeros(min(k, len(c)), np.int64)), 0)
    key = c << 42 | after(1) << 21 | after(2)
    on = (at + 2 < last) | ((size[row] < 3) & (at == last - size[row]))
    return row[on], key[on]


class Table:
    """A table gram, lang, logp as arrays: log-probabilities by gram and language, and which of them there are."""

    def __init__(self, rows: pa.Table):
        langs = rows["lang"].to_pylist()
        self.langs = sorted(set(langs), key=lambda x: (x is not None, x or ""))
        grams = rows["gram"].combine_chunks()
        each = keys(grams.chunk(0) if isinstance(grams, pa.ChunkedArray) else grams)[1]
        self.keys, at = np.unique(each, return_inverse=True)
        lang = np.array([self.langs.index(x) for x in langs], dtype=np.int64)
        self.logp, self.there = np.zeros((len(self.langs), len(self.keys))), np.zeros((len(self.langs), len(self.keys)))
        self.logp[lang, at], self.there[lang, at] = rows["logp"].to_numpy(), 1

    def detect(self, texts: pa.Array, sure: int) -> tuple[np.ndarray, np.ndarray]:
        """Number of the language found (-1: none) and confidence of each text (null: none)."""
        n = len(texts)
        det, conf = np.full(n, -1), np.zeros(n)
        known = np.nonzero(texts.is_valid().to_numpy(zero_copy_only=False))[0]
        if not len(self.keys) or not len(known):
            return det, conf
        row, key = keys(texts.take(pa.array(known)))
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        on = self.keys[at] == key
        row, at = row[on], at[on]
        total = lambda v: np.stack([np.bincount(row, weights=x[at], minlength=len(known)) for x in v])
        s, m = total(self.logp), total(self.there)
        s = np.where(m > 0, np.round(s / np.maximum(m, 1) * np.minimum(m, sure), 9), -np.inf)
        best = len(s) - 1 - s[::-1].argmax(axis=0)  # the last of equal ones
        top = s[best, np.arange(len(known))]
        found = np.isfinite(top)
        det[known[found]] = best[found]
        conf[known[found]] = np.round(1 / np.exp(s[:, found] - top[found]).sum(axis=0), 6)
        return det, conf


def sent(model: DataFrame):
    """A broadcast of a model's Table, or nothing if it is too large."""
    if model.count() > MOST_SENT:
        return None
    return model.sparkSession.sparkContext.broadcast(Table(model.select("gram", "lang", "logp").toArrow()))


def trigrams(c: str) -> Column:
    """All overlapping trigrams in one pass: a look-ahead captures three characters at each place."""
    text = lettered(c)
    return F.when(F.length(text) < 3, F.array(text)).otherwise(F.regexp_extract_all(text, F.lit("(?=(...))"), F.lit(1)))


def train(sents: DataFrame, text: str = "line", lang: str = "lang") -> DataFrame:
    """gram, lang, logp (add-one over all trigrams of all languages), staged. Tasks add up the trigrams of their batches before anything moves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            langs = b["lang"].dictionary_encode(null_encoding="encode")
            own, names = langs.indices.to_numpy(zero_copy_only=False), langs.dictionary.to_pylist()
            row, key = keys(b["text"])
            each = own[row]
            for k, name in enumerate(names):
                got, n = np.unique(key[each == k], return_counts=True)
                c = np.stack([got >> 42, got >> 21 & 0x1FFFFF, got & 0x1FFFFF], axis=1).astype(np.uint32).tobytes().decode("utf-32-le")
                grams = [c[i : i + 3].rstrip("\0") for i in range(0, len(c), 3)]
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(n), pa.string()), pa.array(grams, pa.string()), pa.array(n, pa.int64())], names=["lang", "gram", "n"])

    lines = sents.select(F.col(lang).alias("lang"), lettered(text).alias("text")).filter("text is not null")
    counted = stage(lines.mapInArrow(run, "lang string, gram string, n long").groupBy("gram", "lang").agg(F.sum("n").alias("n")), "trigrams")
    grams = counted.select("gram").distinct()
    total = counted.groupBy("lang").agg(F.sum("n").alias("total"))  # one row per language
    v = grams.agg(F.count(F.lit(1)).alias("v"))
    every = grams.crossJoin(F.broadcast(total.crossJoin(F.broadcast(v))))
    return stage(every.join(counted, ["gram", "lang"], "left").select("gram", "lang", F.log((F.coalesce("n", F.lit(0)) + 1) / (F.col("total") + F.col("v"))).alias("logp")), "langid")


def detect(rows: DataFrame, id_: str, text: str, model: DataFrame, sure: int = 20) -> DataFrame:
    """id, det, conf; rows without a known trigram are absent."""
    held = sent(model)
    if held is not None:

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                det, conf = held.value.detect(b["_text"], sure)
                on = np.nonzero(det >= 0)[0]
                langs = pa.array(held.value.langs, pa.string())
                yield pa.RecordBatch.from_arrays([b[id_].take(pa.array(on)), langs.take(pa.array(det[on])), pa.array(conf[on])], names=[id_, "det", "conf"])

        return rows.select(id_, lettered(text).alias("_text")).mapInArrow(run, f"`{id_}` {rows.schema[id_].dataType.simpleString()}, det string, conf double")
    each = rows.select(id_, F.explode(trigrams(text)).alias("gram"))
    score = each.join(model, "gram").groupBy(id_, "lang").agg(F.sum("logp").alias("s"), F.count(F.lit(1)).alias("n"))
    scaled = score.withColumn("s", F.round(F.col("s") / F.col("n") * F.least("n", F.lit(sure)), 9))
    best = scaled.groupBy(id_).agg(F.max(F.struct("s", "lang")).alias("b"), F.collect_list("s").alias("all"))  # one entry per language
    conf = 1 / F.aggregate(F.transform("all", lambda x: F.exp(x - F.col("b.s"))), F.lit(0.0), lambda a, x: a + x)
    return best.select(id_, F.col("b.lang").alias("det"), F.round(conf, 6).alias("conf"))


def wrong(det: str, conf: str, expected: str, min_conf: float = 0.5) -> Column:
    """Detected as another language, and surely so; undetected or unsure rows stay."""
    return F.coalesce((F.col(det) != expected) & (F.col(conf) > min_conf), F.lit(False))


def with_language(pairs: DataFrame, model: DataFrame, src: str = "de", tgt: str = "en", min_conf: float = 0.5, name: str = "lang_ok") -> DataFrame:
    """``pairs`` with a flag: no side is surely in a wrong language."""
    held = sent(model)
    if held is not None:  # pairs stay where they are

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                ok, langs = np.ones(b.num_rows, dtype=bool), held.value.langs
                for side, expected in (("_src", src), ("_tgt", tgt)):
                    det, conf = held.value.detect(b[side], 20)
                    other = np.array([x is not None and x != expected for x in langs] + [False])  # -1: undetected
                    ok &= ~(other[det] & (conf > min_conf))
                yield pa.RecordBatch.from_arrays([*b.columns[:-2], pa.array(ok)], names=[*b.schema.names[:-2], name])

        kind = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pairs.schema) + f", `{name}` boolean"
        return pairs.select("*", lettered("src").alias("_src"), lettered("tgt").alias("_tgt")).mapInArrow(run, kind)
    out = pairs.withColumn(name, F.lit(True))
    for side, expected in (("src", src), ("tgt", tgt)):
        found = detect(pairs, "pair_id", side, model)
        out = out.join(found, "pair_id", "left").withColumn(name, F.col(name) & ~wrong("det", "conf", expected, min_conf)).drop("det", "conf")
    return out


def filter_language(pairs: DataFrame, model: DataFrame, src: str = "de", tgt: str = "en", min_conf: float = 0.5) -> DataFrame:
    """Pairs whose sides are not surely in a wrong language."""
    return with_language(pairs, model, src, tgt, min_conf).filter("lang_ok").select(*pairs.columns)
