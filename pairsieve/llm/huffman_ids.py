"""Token ids in a canonical, length-limited Huffman file with independent blocks.

Write: one pass tokenizes every document and tallies its ids; the tallies (at most one count per vocabulary entry) give code lengths of at
most 16 bits by package-merge; the staged ids are range-partitioned by doc_id, and blocks of whole documents are coded with bit offsets
noted every ``STEP`` ids. Read: a block needs the header and nothing else; a 2**16-entry table turns the next 16 bits into
(id, code length), and all checkpoints of a block are decoded side by side.

The file is a Parquet table of blocks (block directory, checkpoints and bit stream per row) and a one-row header with the code
lengths and the first position of each part, written by Spark's own committers, so lost executors and any Hadoop file system are covered.

Null text: empty, the end id alone. Repeated doc_ids follow each other. An empty table gives an empty file and result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pairsieve import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.bpe_text import byte_ids
from pairsieve.llm.common import CLEANUP, arrow_batches, scratch, settings, stage, table

LIMIT = 16
STEP = 256
BLOCK_IDS = 1 << 16
PART_BYTES = 1 << 26
_BLOCK = "part int, block int, first_id long, n_ids long, doc_ids array<long>, doc_sizes array<int>, checkpoints binary, bits binary"


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Optimal code lengths of at most ``limit`` bits for the ids with a count (0 elsewhere), by package-merge."""
    used = np.nonzero(counts)[0]
    lengths = np.zeros(len(counts), dtype=np.uint8)
    if len(used) <= 1:
        lengths[used] = 1
        return lengths
    if len(used) > 1 << limit:
        raise ValueError("more ids than codes of this length")
    used = used[np.argsort(counts[used], kind="stable")]
    weight = counts[used].astype(np.float64)
    n = len(used)
    # per level: leaves and packages sorted by weight; ``leaf`` says which entries are leaves
    levels, packages = [], np.empty(0)
    for _ in range(limit):
        merged = np.concatenate([weight, packages])
        order = np.argsort(merged, kind="stable")
        levels.append(order < n)
        merged = merged[order]
        packages = merged[: len(merged) // 2 * 2].reshape(-1, 2).sum(axis=1)
    take = 2 * n - 2
    for leaf in reversed(levels):
        chosen = leaf[:take]
        leaves = int(chosen.sum())
        lengths[used[:leaves]] += 1
        take = 2 * (take - leaves)
    return lengths


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes in order of (length, id)."""
    codes = np.zeros(len(lengths), dtype=np.uint32)
    used = np.nonzero(lengths)[0]
    used = used[np.lexsort((used, lengths[used]))]
    code = last = 0
    for i in used.tolist():
        n = int(lengths[i])
        code <<= n - last
        codes[i] = code
        code, last = code + 1, n
    return codes


def decoding_table(lengths: np.ndarray, limit: int = LIMIT) -> tuple[np.ndarray, np.ndarray]:
    """For every ``limit``-bit window: the id it starts with and that id's code length."""
    used = np.nonzero(lengths)[0]
    used = used[np.lexsort((used, lengths[used]))]
    span = (1 << (limit - lengths[used].astype(np.int64))).astype(np.int64)
    ids, sizes = np.zeros(1 << limit, dtype=np.uint32), np.ones(1 << limit, dtype=np.int64)
    total = int(span.sum())
    ids[:total], sizes[:total] = np.repeat(used, span), np.repeat(lengths[used], span)
    return ids, sizes


def encode(ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray, step: int = STEP) -> tuple[bytes, bytes]:
    """(checkpoints: bit offset of every ``step``-th id, unsigned 64-bit; the bit stream)."""
    size = lengths[ids].astype(np.int64)
    end = np.cumsum(size)
    at = end - size
    shifted = codes[ids].astype(np.uint64) << (64 - size - (at & 31)).astype(np.uint64)
    word = at >> 5
    starts = np.nonzero(np.diff(word, prepend=-1))[0]
    out = np.zeros(int(end[-1] >> 5) + 3, dtype=np.uint64)
    out[word[starts]] += np.add.reduceat(shifted >> np.uint64(32), starts)
    out[word[starts] + 1] += np.add.reduceat(shifted & np.uint64(0xFFFFFFFF), starts)
    return at[::step].astype("<u8").tobytes(), out.astype(">u4").tobytes()


def decode(checkpoints: bytes, bits: bytes, n: int, ids: np.ndarray, sizes: np.ndarray, step: int = STEP) -> np.ndarray:
    """The ``n`` ids of a block; every checkpoint is a lane of its own."""
    at = np.frombuffer(checkpoints, dtype="<u8").astype(np.int64)
    words = np.frombuffer(bits, dtype=">u4").astype(np.uint64)
    pairs = (words[:-1] << np.uint64(32)) | words[1:]
    out = np.zeros((step, len(at)), dtype=np.uint32)
    last = n - (len(at) - 1) * step
    for k in range(min(step, n)):
        if k == last:
            at = at[:-1]
            if not len(at):
                break
        window = ((pairs[at >> 5] >> (48 - (at & 31)).astype(np.uint64)) & np.uint64(0xFFFF)).astype(np.int64)
        out[k, : len(at)] = ids[window]
        at = at + sizes[window]
    return out.T.reshape(-1)[:n]


def tokenized(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """Staged (doc_id, row, n_tokens, ids as unsigned 16- or 32-bit bytes), and per task one row with nothing but its ``tally`` of ids."""
    arrow_batches(docs.sparkSession, 500)
    end = np.array([end_id], dtype="<u4").tobytes()
    names = ["doc_id", "row", "n_tokens", "ids", "tally"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, row, seen = byte_ids(path), TaskContext.get().partitionId() << 40, np.zeros(1 << 16, dtype=np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            ids = [np.frombuffer(enc.ids(t) + end, dtype="<u4") for t in b["text"].to_pylist()]
            got = np.bincount(np.concatenate(ids), minlength=len(seen))
            seen = got + np.pad(seen, (0, len(got) - len(seen)))
            rows = pa.array(np.arange(row, row + len(ids)))
            row += len(ids)
            raw = [x.astype("<u2").tobytes() if len(seen) <= 1 << 16 or x.max() < 1 << 16 else x.tobytes() for x in ids]
            yield pa.RecordBatch.from_arrays([b["doc_id"], rows, pa.array([len(x) for x in ids], pa.int64()), pa.array(raw, pa.binary()), pa.nulls(len(ids), pa.binary())], names=names)
        used = np.nonzero(seen)[0]
        tally = used.astype("<i8").tobytes() + seen[used].astype("<i8").tobytes()
        yield pa.RecordBatch.from_arrays([*(pa.nulls(1, pa.int64()) for _ in range(3)), pa.nulls(1, pa.binary()), pa.array([tally], pa.binary())], names=names)

    return stage(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, row long, n_tokens long, ids binary, tally binary"), "ids")


def _ids(data: bytes, n: int) -> np.ndarray:
    return np.frombuffer(data, dtype="<u2" if len(data) == 2 * n else "<u4")


def id_counts(staged: DataFrame) -> np.ndarray:
    """How often each id occurs, from the tallies: the driver gets one row per id of the vocabulary."""

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for x in b["tally"].to_pylist():
                both = np.frombuffer(x, dtype="<i8").reshape(2, -1)
                yield pa.RecordBatch.from_arrays([pa.array(both[0]), pa.array(both[1])], names=["id", "n"])

    rows = staged.filter("tally is not null").select("tally").mapInArrow(unpack, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(max([r["id"] for r in rows], default=0) + 1, dtype=np.int64)
    counts[[r["id"] for r in rows]] = [r["n"] for r in rows]
    return counts


def write_ids(docs: DataFrame, target: str, path: str | None = None, end_id: int = 2) -> None:
    """Write every document's ids and its end id, in ascending doc_id order, to the Huffman file ``target``."""
    spark = docs.sparkSession
    staged = tokenized(docs, path or _tokenizer_assets.path("byte_bpe_50k.json"), end_id)
    counts = id_counts(staged)
    lengths = code_lengths(counts)
    book = spark.sparkContext.broadcast((canonical(lengths), lengths))

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (codes, lengths), part = book.value, TaskContext.get().partitionId()
        number, at, docs_, data, held = 0, 0, [], [], 0

        def flush() -> pa.RecordBatch:
            marks, bits = encode(np.concatenate(data), codes, lengths)
            return pa.RecordBatch.from_arrays(
                [pa.array([part], pa.int32()), pa.array([number], pa.int32()), pa.array([at], pa.int64()), pa.array([held], pa.int64()), pa.array([docs_], pa.list_(pa.int64())), pa.array([[len(x) for x in data]], pa.list_(pa.int32())), pa.array([marks], pa.binary()), pa.array([bits], pa.binary())],
                names=[x.split()[0] for x in _BLOCK.split(", ")],
            )

        for b in batches:
            for doc, n, raw in zip(*(b[c].to_pylist() for c in ("doc_id", "n_tokens", "ids"))):
                if held >= BLOCK_IDS:
                    yield flush()
                    at, number, docs_, data, held = at + held, number + 1, [], [], 0
                docs_.append(doc)
                data.append(_ids(raw, n))
                held += n
        if data:
            yield flush()

    # ids move once, in parts whose number follows their size; ``row`` lets a part end between rows of one doc_id
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), int(-(-2 * counts.sum() // PART_BYTES)))
    ordered = staged.filter("tally is null").drop("tally").repartitionByRange(parts, "doc_id", "row").sortWithinPartitions("doc_id", "row")
    with settings(spark, **{CLEANUP.replace(".", "__"): "true"}):
        ordered.mapInArrow(blocks, _BLOCK).write.option("compression", "uncompressed").parquet(f"{target}/blocks")
    written = spark.read.schema(_BLOCK).parquet(f"{target}/blocks").groupBy("part").agg(F.sum("n_ids").alias("n")).collect()  # one row per part
    firsts, total = [], 0
    for r in sorted(written, key=lambda r: r["part"]):
        firsts.append((r["part"], total))
        total += r["n"]
    spark.createDataFrame([(LIMIT, STEP, bytearray(lengths.tobytes()), firsts)], "code_limit int, step int, lengths binary, parts array<struct<part: int, first: long>>").coalesce(1).write.parquet(f"{target}/header")


@lru_cache(2)
def _table(lengths: bytes) -> tuple[np.ndarray, np.ndarray]:
    return decoding_table(np.frombuffer(lengths, dtype=np.uint8))


def read_ids(spark: SparkSession, target: str, with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in the file; ``with_ids`` adds ids (unsigned 32-bit bytes)."""
    header = spark.read.parquet(f"{target}/header").first()
    lengths, step = bytes(header["lengths"]), header["step"]
    before = spark.sparkContext.broadcast({p["part"]: p["first"] for p in header["parts"]})
    arrow_batches(spark, 32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, sizes = _table(lengths)
        for b in batches:
            for part, first, docs, ns, marks, bits in zip(*(b[c].to_pylist() for c in ("part", "first_id", "doc_ids", "doc_sizes", "checkpoints", "bits"))):
                data = decode(marks, bits, sum(ns), ids, sizes, step).astype("<u4")
                ends = np.cumsum(ns)
                raw = [data[e - n : e].tobytes() for e, n in zip(ends.tolist(), ns)]
                cols = [pa.array(docs, pa.int64()), pa.array(before.value[part] + first + ends - ns, pa.int64()), pa.array(ns, pa.int64()), pa.array([zlib.crc32(x) for x in raw], pa.int64()), *([pa.array(raw, pa.binary())] if with_ids else [])]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: len(cols)])

    blocks = spark.read.schema(_BLOCK).parquet(f"{target}/blocks")
    return blocks.select("part", "first_id", "doc_ids", "doc_sizes", "checkpoints", "bits").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids)


def op5_huffman_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    target = scratch(spark, "huffman")
    write_ids(table(spark, sf_dir, "documents"), target)
    return read_ids(spark, target)


QUERIES = {"op5_huffman_ids": op5_huffman_ids}
SQL: dict[str, str] = {}
