"""Packing documents into fixed-length sequences: shortest-pack-first over the length histogram.

1. ``pieces``: one pass tokenizes every whole document, appends its end id, cuts it into pieces of at most ``max_len``
   and numbers the pieces of each length inside the task; staged, so nothing is tokenized twice.
2. ``shortest_pack_first``: the driver sees one count per length (at most ``max_len`` numbers). Lengths go longest
   first, each into the emptiest pack that still takes it; a pattern is a tuple of lengths with a count.
3. ``pack``: a piece's rank among all pieces of its length selects the pattern slot, the sequence and the offset.

Nulls and empty texts are one piece that holds the end id. Repeated rows are packed as often as they occur. An empty table
gives an empty result. Columns besides the two used are ignored.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
from pairsieve import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairsieve.llm.bpe_text import byte_ids
from pairsieve.llm.common import arrow_batches, stage, table

PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, part int, nth long"


def pieces(docs: DataFrame, path: str, end_id: int = 1, max_len: int = 2048, with_ids: bool = False) -> DataFrame:
    """One row per piece, numbered from 0 within (part, length); ``with_ids`` adds the ids as unsigned 32-bit bytes."""
    arrow_batches(docs.sparkSession, 500)
    end = np.array([end_id], dtype="<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part, seen = byte_ids(path), TaskContext.get().partitionId(), {}
        for b in batches:
            out = []
            for doc, text in zip(b["doc_id"].to_pylist(), b["text"].to_pylist()):
                ids = enc.ids(text) + end
                n = len(ids) // 4
                for at in range(0, n, max_len):
                    cut = ids[4 * at : 4 * (at + max_len)]
                    size = len(cut) // 4
                    nth = seen.get(size, 0)
                    seen[size] = nth + 1
                    out.append((doc, at, size, zlib.crc32(cut), n, part, nth, *([cut] if with_ids else [])))
            if out:
                types = [pa.int64()] * 5 + [pa.int32(), pa.int64()] + [pa.binary()] * with_ids
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], names=[*[x.split()[0] for x in PIECE.split(", ")], *["ids"] * with_ids])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, PIECE + ", ids binary" * with_ids)


def shortest_pack_first(counts: dict[int, int], max_len: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths in order, how many sequences) that use every length exactly as often as it is counted.

    The emptiest open pattern takes the next length; where even that one has no room, new packs open, each with as many
    copies of the length as fit, which is what placing them one by one would give.
    """
    open_: list[tuple[int, int, tuple[int, ...], int]] = []  # fill, serial, pattern, count
    serial = 0

    def add(pattern: tuple[int, ...], n: int) -> None:
        nonlocal serial
        serial += 1
        heapq.heappush(open_, (sum(pattern), serial, pattern, n))

    for length in sorted(counts, reverse=True):
        left = counts[length]
        while left and open_ and open_[0][0] + length <= max_len:
            _, _, pattern, n = heapq.heappop(open_)
            used = min(n, left)
            add((*pattern, length), used)
            if n > used:
                add(pattern, n - used)
            left -= used
        each = max_len // length
        if left // each:
            add((length,) * each, left // each)
        if left % each:
            add((length,) * (left % each), 1)
    return [(p, n) for _, _, p, n in sorted(open_, key=lambda x: x[1])]


def slots(patterns: list[tuple[tuple[int, ...], int]]) -> dict[str, np.ndarray]:
    """For each length, rank ranges -> first sequence and offset, sorted by (length, first rank)."""
    used: dict[int, int] = {}
    rows, sequence = [], 0
    for pattern, n in patterns:
        offset = 0
        for length in pattern:
            lo = used.get(length, 0)
            used[length] = lo + n
            rows.append((length, lo, sequence, offset, sum(pattern)))
            offset += length
        sequence += n
    rows.sort()
    return {k: np.array([r[i] for r in rows], dtype=np.int64) for i, k in enumerate(("length", "lo", "sequence", "offset", "total"))}


def place(staged: DataFrame, max_len: int = 2048) -> DataFrame:
    """Pieces (as staged by ``pieces``) with sequence_id, offset and padded_length (a power of two needs no padding)."""
    spark = staged.sparkSession
    by_part = staged.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n"))
    counts = {r["length"]: r["n"] for r in by_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most max_len rows
    found = slots(shortest_pack_first(counts, max_len))
    assert len(found["length"]) <= 64 * max_len * max_len.bit_length(), "the slot table outgrew its bound"
    where = spark.sparkContext.broadcast(found)
    earlier = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = by_part.withColumn("base", F.coalesce(F.sum("n").over(earlier), F.lit(0))).select("part", "length", "base")
    extra = [c for c in staged.columns if c not in ("part", "nth")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = where.value
        starts = (s["length"].astype(np.uint64) << np.uint64(44)) + s["lo"].astype(np.uint64)
        for b in batches:
            if not b.num_rows:
                continue
            rank, length = b["rank"].to_numpy().astype(np.uint64), b["length"].to_numpy().astype(np.uint64)
            at = np.searchsorted(starts, (length << np.uint64(44)) + rank, side="right") - 1
            total = s["total"][at]
            padded = np.where((total & (total - 1)) == 0, total, max_len)
            more = [s["sequence"][at] + rank.astype(np.int64) - s["lo"][at], s["offset"][at], padded]
            yield pa.RecordBatch.from_arrays([*(b[c] for c in extra), *map(pa.array, more)], names=[*extra, "sequence_id", "offset", "padded_length"])

    ranked = staged.join(base.hint("merge"), ["part", "length"]).withColumn("rank", F.col("base") + F.col("nth"))
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in staged.schema if f.name in extra)
    return ranked.select(*extra, "rank").mapInArrow(run, f"{fields}, sequence_id long, offset long, padded_length long")


def pack(docs: DataFrame, path: str | None = None, end_id: int = 1, max_len: int = 2048, with_ids: bool = False) -> DataFrame:
    """Every document's ids and its end id in sequences of at most ``max_len``; see the module for edge cases."""
    path = path or _tokenizer_assets.path("byte_bpe_50k.json")
    return place(stage(pieces(docs, path, end_id, max_len, with_ids), "pieces"), max_len)


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


QUERIES = {"op1_packing": op1_packing}
SQL: dict[str, str] = {}
