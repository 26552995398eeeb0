"""Token counts without token ids: pieces are counted once per distinct pre-token and joined to per-document frequencies.

1. ``frequencies``: a block (about ``BLOCK_BYTES`` of text of one task) is one row: its distinct pre-tokens, and for each document which
   of them it holds how often. Staged.
2. ``pieces``: the distinct pre-tokens of all blocks, each cut into pieces once; the tokenization automaton tells how many arcs its
   path has. Staged.
3. The blocks' pre-tokens meet that table in a join, the numbers of pieces go back to the blocks, and each document's count is
   the sum of frequency times pieces. No document's ids are ever made.

A block holds a pre-token once, so the most frequent one has one row per block in the join, not one per occurrence.

Null text: empty, 0 tokens. Repeated rows give repeated rows. Other columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pairsieve import _tokenizer_assets
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.bpe_automaton import automaton
from pairsieve.llm.bpe_text import WordCutter
from pairsieve.llm.common import arrow_batches, stage, table

BLOCK_BYTES = 1 << 24
_BLOCK = "block long, words array<binary>, doc_ids array<long>, n_bytes array<long>, packed binary"


class _Numbers(dict):
    """Key -> its number, in order of first use."""

    def __missing__(self, key) -> int:
        n = self[key] = len(self)
        return n


def _offsets(sizes: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(sizes)])


def _planes(x: np.ndarray) -> bytes:
    """Numbers below 2**32 byte by byte, all first bytes first: what is alike stands together."""
    return np.ascontiguousarray(x.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes()


def _numbers(raw: bytes, n: int) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, dtype=np.uint8).reshape(4, n).T).view("<u4").ravel().astype(np.int64)


def pack(sizes: np.ndarray, held: np.ndarray, times: np.ndarray) -> bytes:
    """Which words (ascending within a document) and how often, compressed: steps from word to word."""
    step = np.diff(held, prepend=0)
    first = _offsets(sizes)[:-1][sizes > 0]
    step[first] = held[first]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(map(_planes, (sizes, step, times))))


def unpack(blob: bytes, n_docs: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(blob)
    sizes = _numbers(raw[: 4 * n_docs], n_docs)
    n = int(sizes.sum())
    step, times = (_numbers(raw[4 * x : 4 * (x + n)], n) for x in (n_docs, n_docs + n))
    run = np.cumsum(step)
    first = _offsets(sizes)[:-1][sizes > 0]
    return sizes, run - np.repeat(run[first] - step[first], sizes[sizes > 0]), times


def block_frequencies(texts: list[str], cut: WordCutter) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
    """Distinct pre-tokens of the texts; how many of them each text holds, which ones, and how often."""
    groups, words = _Numbers(), _Numbers()
    of_text = [np.fromiter(map(groups.__getitem__, g := cut.groups(t)), dtype=np.int64, count=len(g)) for t in texts]
    of_group = [[*map(words.__getitem__, cut.words(g))] for g in groups]
    many = np.fromiter(map(len, of_group), dtype=np.int64, count=len(of_group))
    first, flat = _offsets(many), np.fromiter((w for g in of_group for w in g), dtype=np.int64, count=int(many.sum()))
    sizes, held, times = [], [], []
    for g in of_text:
        n = many[g]
        at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[g], n)
        w, k = np.unique(flat[at], return_counts=True)
        sizes.append(len(w))
        held.append(w)
        times.append(k)
    return list(words), np.array(sizes, dtype=np.int64), np.concatenate(held), np.concatenate(times)


def frequencies(docs: DataFrame, path: str) -> DataFrame:
    """One row per block (staged): its ``words``, its documents, and which of the words each holds how often (``packed``)."""
    arrow_batches(docs.sparkSession, 500)
    names = [x.split()[0] for x in _BLOCK.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut, block = WordCutter(path), TaskContext.get().partitionId() << 32
        ids, sizes, texts, size = [], [], [], 0

        def flush() -> pa.RecordBatch:
            words, n, held, times = block_frequencies(texts, cut)
            cols = [[block], [words], [ids], [sizes], [pack(n, held, times)]]
            kinds = [pa.int64(), pa.list_(pa.binary()), *[pa.list_(pa.int64())] * 2, pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=names)

        for b in batches:
            for doc, n, text in zip(*(b[c].to_pylist() for c in ("doc_id", "n_bytes", "text"))):
                ids.append(doc)
                sizes.append(n)
                texts.append(text)
                size += n
                if size >= BLOCK_BYTES:
                    yield flush()
                    block, ids, sizes, texts, size = block + 1, [], [], [], 0
        if ids:
            yield flush()

    text = F.coalesce("text", F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.octet_length(text).cast("long").alias("n_bytes"), text.alias("text"))
    return stage(rows.mapInArrow(run, _BLOCK), "frequencies")


def pieces(words: DataFrame, path: str) -> DataFrame:
    """word, pieces for every distinct ``word`` (staged)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine, special = automaton(path), {s.encode() for s in WordCutter(path).special}
        for b in batches:
            found = b["word"].to_pylist()
            by = sorted(range(len(found)), key=lambda i: len(found[i]))
            n = np.ones(len(found), dtype=np.int32)
            plain = [i for i in by if found[i] not in special]
            n[plain] = machine.lengths([found[i] for i in plain])
            yield pa.RecordBatch.from_arrays([b["word"], pa.array(n)], names=["word", "pieces"])

    arrow_batches(words.sparkSession, 5000)
    return stage(words.select("word").distinct().mapInArrow(run, "word binary, pieces int"), "pieces")


def _summed(key: tuple, block: pa.Table, counted: pa.Table) -> pa.Table:
    each = np.zeros(len(counted), dtype=np.int64)
    each[counted["pos"].to_numpy()] = counted["pieces"].to_numpy()
    row = block.combine_chunks()
    ids, n_bytes = (row[c].combine_chunks().flatten() for c in ("doc_ids", "n_bytes"))
    sizes, held, times = unpack(row["packed"][0].as_py(), len(ids))
    at = _offsets(sizes)
    total = np.concatenate([[0], np.cumsum(each[held] * times)])
    return pa.table({"doc_id": ids, "n_bytes": n_bytes, "n_tokens": total[at[1:]] - total[at[:-1]]})


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = 2048) -> DataFrame:
    """doc_id, n_bytes (UTF-8), n_tokens, over_limit (more than ``limit`` tokens)."""
    path = path or _tokenizer_assets.path("word_bpe_49k.json")
    blocks = frequencies(docs, path)
    words = blocks.select("block", F.posexplode("words").alias("pos", "word"))
    counted = stage(words.join(pieces(words, path).hint("merge"), "word").select("block", "pos", "pieces"), "counted")
    rows = blocks.drop("words").groupBy("block").cogroup(counted.groupBy("block")).applyInArrow(_summed, "doc_id long, n_bytes long, n_tokens long")
    return rows.withColumn("over_limit", F.col("n_tokens") > limit)


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))


QUERIES = {"op9_token_counts": op9_token_counts}
SQL: dict[str, str] = {}
