"""Repeated passages by a hash-compared suffix sort: every byte covered by a ``length``-byte string of an earlier document goes.

A. Each window of ``length`` bytes has a key, the least hash among its ``GRAM``-byte strings; consecutive windows with one key form
   a run. Runs with equal keys and content hashes (prefix polynomial hashes) within a task's share of texts are compared byte by byte and
   settled there: only the first document's run travels, in compressed blocks, one per bucket of keys.
B. Runs meet by key. Of runs that seem equal, the smallest document's owns the content and the others claim to repeat it. Keys with
   different owned runs (the edges of passages) need single windows: one representative of each is asked for, with all places of that run
   in its document.
C. What was found out meets the texts. Claims on one owner that lie side by side become one stretch, which the claimant's bytes go with;
   representatives answer with their bytes. A key with many of them is dealt out in parts by the hash of the windows, so one passage's
   edges spread.
D. A stretch's bytes are compared with the owner's. Suffixes that start windows are sorted to the depth ``length``: by their first eight bytes,
   then by merges whose comparisons find the common extension by binary search over prefix hashes. Neighbours that agree to full depth are
   verified byte by byte; of equal windows the smallest document keeps its own.
E. Removed windows, at every place of their run, meet the texts; the union of their bytes is cut out.

So no byte goes without a comparison of bytes. A stretch whose bytes differ although key and content hash agreed (two chance collisions of 64
bits at once) is compared window by window with its owner only.

Null texts are empty; texts shorter than ``length`` keep all bytes; matches never cross documents, and a document's own repeats stay. Rows
that repeat a doc_id are taken as the same document, and should hold the same text. An empty table gives an empty result. Other columns play
no part, and are carried by ``without_repeats``, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import arrow_batches, free_name, stage, table

LENGTH, GRAM = 50, 18
#: Odd multipliers of the two prefix polynomials (arithmetic modulo 2**64).
BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
MOST_RUN = 64
UNIT_BYTES, SHARE_BYTES, BUCKET_BYTES = 1 << 19, 1 << 23, 1 << 21
#: Representatives of one key that are dealt out together.
PART_ROWS = 1000
_KEY = np.dtype([("key", "<u8"), ("content", "<u8"), ("doc", "<i8"), ("at", "<i4"), ("n", "<i4"), ("row", "<i4")])


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


class Powers:
    """Powers of the bases and of their inverses, grown as needed."""

    def __init__(self) -> None:
        self.up: dict[int, np.ndarray] = {}
        self.down: dict[int, np.ndarray] = {}

    def get(self, base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up.get(base, ())) < n:
            for kept, b in ((self.up, base), (self.down, pow(base, -1, 1 << 64))):
                run = np.full(n, b, dtype=np.uint64)
                run[0] = 1
                kept[base] = np.multiply.accumulate(run)
        return self.up[base], self.down[base]


_POWERS = Powers()


class PrefixHashes:
    """Hashes of any stretch of ``data`` from one prefix sum of byte times power."""

    def __init__(self, data: np.ndarray, base: int = BASES[0]):
        up, self.down = _POWERS.get(base, len(data) + 1)
        self.sum = np.zeros(len(data) + 1, dtype=np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=self.sum[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sum[end] - self.sum[start]) * self.down[start]

    def all(self, n: int) -> np.ndarray:
        """Every stretch of ``n`` bytes."""
        return (self.sum[n:] - self.sum[:-n]) * self.down[: len(self.sum) - n]


def least(x: np.ndarray, width: int) -> np.ndarray:
    """The minimum of each ``width`` neighbours."""
    have = 1
    while 2 * have <= width:
        x = np.minimum(x[:-have], x[have:])
        have *= 2
    return np.minimum(x[: len(x) - (width - have)], x[width - have :]) if have < width else x


def runs(docs: list[int], texts: list[bytes], length: int = LENGTH, gram: int = GRAM) -> np.ndarray:
    """All runs of windows of ``texts``: key, content hash, document, first window, number of windows."""
    keep = [i for i, t in enumerate(texts) if len(t) >= length]
    if not keep:
        return np.zeros(0, dtype=_KEY)
    size = np.array([len(texts[i]) for i in keep])
    data = np.frombuffer(b"".join([texts[i] for i in keep]), dtype=np.uint8)
    first = np.cumsum(size) - size
    hashes = PrefixHashes(data)
    key = least(_mix(hashes.all(gram)), length - gram + 1)  # of the window that starts here
    change = np.ones(len(key) + 1, dtype=bool)
    change[1:-1] = key[1:] != key[:-1]
    change[first] = True
    last = first + size - length  # last window of each document
    change[last + 1] = True
    starts = np.nonzero(change)[0]
    ends = np.append(starts[1:], len(key))
    which = np.searchsorted(first, starts, side="right") - 1
    good = (starts <= last[which]) & (starts < len(key))
    starts, ends, which = starts[good], ends[good], which[good]
    n = ends - starts
    if (n > MOST_RUN).any():
        pieces = -(-n // MOST_RUN)
        nth = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        starts, ends, which = np.repeat(starts, pieces) + nth * MOST_RUN, np.repeat(ends, pieces), np.repeat(which, pieces)
        n = np.minimum(ends - starts, MOST_RUN)
    out = np.empty(len(starts), dtype=_KEY)
    out["key"] = key[starts]
    out["content"] = _mix(PrefixHashes(data, BASES[1]).of(starts, starts + n + length - 1) + n.astype(np.uint64))
    out["doc"] = np.array([docs[i] for i in keep])[which]
    out["at"], out["n"], out["row"] = starts - first[which], n, np.array(keep)[which]
    return out


def settle(r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs sorted by (key, content, document), and for each the first run of its key and content."""
    r = r[np.lexsort((r["at"], r["doc"], r["content"], r["key"]))]
    new = np.ones(len(r), dtype=bool)
    new[1:] = (r["key"][1:] != r["key"][:-1]) | (r["content"][1:] != r["content"][:-1])
    return r, np.nonzero(new)[0][np.cumsum(new) - 1]


def _repeats(r: np.ndarray, lead: np.ndarray, texts: list[bytes], length: int) -> np.ndarray:
    """Which runs hold the very bytes of their lead, which is in a smaller document."""
    gone = r["doc"] > r["doc"][lead]
    for who in np.array_split(np.nonzero(gone)[0], max(1, int(gone.sum()) >> 14)):
        x, y = r[who], r[lead[who]]
        size = (x["n"] + length - 1).tolist()
        same = [texts[i][a : a + k] == texts[j][b : b + k] for i, a, j, b, k in zip(x["row"].tolist(), x["at"].tolist(), y["row"].tolist(), y["at"].tolist(), size)]
        gone[who] = np.array(same, dtype=bool) & (x["n"] == y["n"])
    return gone


def _squeeze(r: np.ndarray) -> bytes:
    """A block of runs, by document; what repeats along it compresses."""
    r = r[np.lexsort((r["at"], r["doc"]))]
    doc = np.diff(r["doc"], prepend=np.int64(0))
    parts = [doc.view(np.uint8).reshape(-1, 8).T.tobytes(), r["at"].copy().view(np.uint8).reshape(-1, 4).T.tobytes(), r["n"].astype(np.uint8).tobytes(), r["key"].tobytes(), r["content"].tobytes()]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def _spread(blob: bytes) -> np.ndarray:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), dtype=np.uint8)
    n = len(raw) // 29
    out = np.empty(n, dtype=_KEY)
    out["doc"] = np.cumsum(np.ascontiguousarray(raw[: 8 * n].reshape(8, n).T).view(np.int64).ravel())
    out["at"] = np.ascontiguousarray(raw[8 * n : 12 * n].reshape(4, n).T).view(np.int32).ravel()
    out["n"], out["row"] = raw[12 * n : 13 * n], -1
    out["key"], out["content"] = (raw[k * n : (k + 8) * n].copy().view(np.uint64) for k in (13, 21))
    return out


#: Of a document: ``n`` windows from ``at`` on that are settled (no owner), claimed from an owner's place, or a representative to be sorted in
#: ``splits`` parts of its key, with all its places.
_FOUND = "doc_id long, key long, at int, n int, owner long, owner_at int, splits int, places array<int>"


def _found(r: np.ndarray, owner: np.ndarray | None = None, owner_at: np.ndarray | None = None, splits: np.ndarray | None = None, places: pa.Array | None = None) -> pa.RecordBatch:
    null = lambda x, kind: pa.nulls(len(r), kind) if x is None else pa.array(x, kind)
    cols = [pa.array(r["doc"].copy()), pa.array(r["key"].view(np.int64).copy()), pa.array(r["at"].copy()), pa.array(r["n"].copy()), null(owner, pa.int64()), null(owner_at, pa.int32()), null(splits, pa.int32()), pa.nulls(len(r), pa.list_(pa.int32())) if places is None else places]
    return pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in _FOUND.split(", ")])


def _bucketed(docs: DataFrame, buckets: int, length: int) -> DataFrame:
    """A: (bucket, block of runs); runs settled within the share go to buckets of their own, from ``buckets`` on."""

    def blocks(r: np.ndarray, texts: list[bytes], serial: int) -> Iterator[pa.RecordBatch]:
        r, lead = settle(r)
        gone = _repeats(r, lead, texts, length)
        bucket = (_mix(r["key"]) % np.uint64(buckets)).astype(np.int64)
        bucket[gone] = buckets + serial % buckets
        by = np.argsort(bucket, kind="stable")
        names, at = np.unique(bucket[by], return_index=True)
        parts = np.split(r[by], at[1:])
        yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([_squeeze(p) for p in parts], pa.binary())], names=["bucket", "block"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, texts, first, held, found, share, serial = [], [], 0, 0, [], 0, 0

        def unit() -> np.ndarray:
            r = runs(ids[first:], texts[first:], length)
            r["row"] += first
            return r

        for b in batches:
            for doc, text in zip(b["doc_id"].to_pylist(), b["text"].to_pylist()):
                if doc is None:
                    continue
                ids.append(doc)
                texts.append((text or "").encode())
                held += len(texts[-1])
                if held >= UNIT_BYTES:
                    found.append(unit())
                    share, serial = share + held, serial + doc
                    first, held = len(ids), 0
                if share >= SHARE_BYTES:
                    yield from blocks(np.concatenate(found), texts, serial)
                    ids, texts, first, found, share = [], [], 0, [], 0
        found.append(unit())
        if sum(map(len, found)):
            yield from blocks(np.concatenate(found), texts, serial)

    return docs.mapInArrow(run, "bucket long, block binary")


def _meet(buckets: int):
    def run(t: pa.Table) -> pa.Table:
        r = np.concatenate([_spread(x) for x in t["block"].to_pylist()])
        if t["bucket"][0].as_py() >= buckets:
            return pa.Table.from_batches([_found(r)])
        r, lead = settle(r)
        later = r["doc"] > r["doc"][lead]
        claims, first = r[later], r[lead[later]]
        kept = ~later
        new = kept & (lead == np.arange(len(r)))  # the owner's first place
        owners = r[new]
        count = np.diff(np.append(np.nonzero(new[kept])[0], int(kept.sum())))  # places of each owned run in its document
        places = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(count)]).astype(np.int32)), pa.array(r["at"][kept].copy()))
        group = np.cumsum(np.concatenate([[True], owners["key"][1:] != owners["key"][:-1]])) - 1
        lowest, highest = np.full(group[-1] + 1, np.iinfo(np.int64).max), np.full(group[-1] + 1, np.iinfo(np.int64).min)
        np.minimum.at(lowest, group, owners["doc"])
        np.maximum.at(highest, group, owners["doc"])
        splits = -(-np.bincount(group) // PART_ROWS)[group]
        mixed = np.nonzero((lowest < highest)[group])[0]
        return pa.Table.from_batches([_found(claims, first["doc"], first["at"]), _found(owners[mixed], splits=splits[mixed], places=places.take(pa.array(mixed)))])

    return run


def _compare(h: PrefixHashes, data: np.ndarray, x: np.ndarray, y: np.ndarray, depth: int) -> np.ndarray:
    """Common extension of the suffixes at x and y (at most ``depth``), by binary search over prefix hashes."""
    lo, hi = np.zeros(len(x), dtype=np.int64), np.full(len(x), depth)
    while (lo < hi).any():
        mid = (lo + hi + 1) >> 1
        same = h.of(x, x + mid) == h.of(y, y + mid)
        lo, hi = np.where(same, mid, lo), np.where(same, hi, mid - 1)
    return lo


def _before(h: PrefixHashes, data: np.ndarray, x: np.ndarray, y: np.ndarray, depth: int, or_equal: np.ndarray) -> np.ndarray:
    common = _compare(h, data, x, y, depth)
    end = np.minimum(common, depth - 1)
    return np.where(common == depth, or_equal, data[x + end] < data[y + end])


def suffix_sort(data: np.ndarray, at: np.ndarray, depth: int, h: PrefixHashes | None = None) -> np.ndarray:
    """Positions ``at`` in the order of the ``depth`` bytes that follow each: a merge sort with logarithmic comparisons."""
    h = h or PrefixHashes(data)
    head = np.zeros(len(at), dtype=np.uint64)
    for i in range(min(8, depth)):
        head = (head << np.uint64(8)) | data[at + i]
    by = np.argsort(head, kind="stable")
    at, head = at[by], head[by]
    if depth <= 8 or not len(at):
        return at
    new = np.concatenate([[True], head[1:] != head[:-1]])
    lo_all = np.nonzero(new)[0]
    block = np.cumsum(new) - 1
    begin, end = lo_all[block], np.append(lo_all[1:], len(at))[block]
    width = 1
    widest = int((end - begin).max())
    while width < widest:
        who = np.nonzero(end - begin > width)[0]  # in blocks that hold more than one run
        b, e = begin[who], end[who]
        run = (who - b) // width
        odd = (run & 1).astype(bool)
        first = b + (run ^ 1) * width
        lo, hi = np.minimum(first, e), np.minimum(first + width, e)
        start = lo.copy()
        while True:
            open_ = np.nonzero(lo < hi)[0]
            if not len(open_):
                break
            mid = (lo[open_] + hi[open_]) >> 1
            # equal suffixes: those of the left run stay in front
            right = _before(h, data, at[mid], at[who[open_]], depth, odd[open_])
            lo[open_], hi[open_] = np.where(right, mid + 1, lo[open_]), np.where(right, hi[open_], mid)
        to = b + (run >> 1) * 2 * width + (who - b - run * width) + (lo - start)
        at_new = at.copy()
        at_new[to] = at[who]
        at = at_new
        width *= 2
    return at


def window_codes(data: bytes, length: int) -> np.ndarray:
    """A hash of every ``length``-byte window."""
    return _mix(PrefixHashes(np.frombuffer(data, dtype=np.uint8)).all(length))


def owned_elsewhere(contexts: list[bytes], docs: np.ndarray, splits: np.ndarray, parts: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """(context, window) of all windows that a smaller document among the contexts holds as well; of a context in ``splits``, only the windows
    of its part count."""
    if not contexts:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    size = np.array([len(c) for c in contexts])
    data = np.frombuffer(b"".join(contexts), dtype=np.uint8)
    first = np.cumsum(size) - size
    n = size - length + 1
    owner = np.repeat(np.arange(len(contexts)), n)
    at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + first[owner]
    h = PrefixHashes(data)
    code = _mix(h.of(at, at + length))
    mine = (code % splits[owner].astype(np.uint64)).astype(np.int64) == parts[owner]
    owner, at, code = owner[mine], at[mine], code[mine]
    if not len(at):
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    by = np.lexsort((docs[owner], code))
    c, d = code[by], docs[owner][by]
    same = np.zeros(len(by), dtype=bool)  # windows whose hash two documents share go on to the sort
    new = np.concatenate([[True], c[1:] != c[:-1]])
    g = np.cumsum(new) - 1
    lead = d[np.nonzero(new)[0]]
    top = np.append(d[np.nonzero(new)[0][1:] - 1], d[-1:])
    same[by] = (top > lead)[g]
    at = at[same]
    if not len(at):
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    at = suffix_sort(data, at, length, h)
    equal = np.zeros(len(at), dtype=bool)
    for lo in range(1, len(at), 100_000):  # neighbours, byte by byte
        x, y = at[lo : lo + 100_000], at[lo - 1 : lo - 1 + len(at[lo : lo + 100_000])]
        span = np.arange(length)
        equal[lo : lo + 100_000] = (data[x[:, None] + span] == data[y[:, None] + span]).all(axis=1)
    group = np.cumsum(~equal) - 1
    who = np.searchsorted(first, at, side="right") - 1
    least_doc = np.full(group[-1] + 1, np.iinfo(np.int64).max)
    np.minimum.at(least_doc, group, docs[who])
    gone = docs[who] > least_doc[group]
    return who[gone], (at - first[who])[gone]


#: ``kind`` 0: settled windows; 1: a stretch claimed, with its bytes; 2: a representative's bytes, to be sorted.
_ANSWER = "kind int, bucket long, doc_id long, at int, n int, owner long, owner_at int, splits int, part int, places array<int>, bytes binary"


def merged(group: np.ndarray, at: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows from ``at`` on of each ``group`` (numbers) as maximal stretches: (a row of each, first window, number)."""
    by = np.lexsort((at, group))
    g, start, end = group[by], at[by].astype(np.int64), (at[by] + n[by]).astype(np.int64)
    if not len(by):
        return by, start, end
    wide = g * (int(end.max()) + 2)  # groups one after the other, with a gap
    reach = np.maximum.accumulate(wide + end)
    new = np.concatenate([[True], (wide + start)[1:] > reach[:-1]])
    i = np.nonzero(new)[0]
    last = np.append(reach[i[1:] - 1], reach[-1]) - wide[i]
    return by[i], start[i], last - start[i]


def _answers(docs: np.ndarray, texts: list[bytes], row: np.ndarray, found: pa.StructArray, length: int, buckets: int) -> Iterator[pa.RecordBatch]:
    """Answers of a batch of documents; ``row`` is the document of each thing found."""
    at, n = (found.field(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("at", "n"))
    owner, owner_at, splits = (found.field(c).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("owner", "owner_at", "splits"))
    claimed, sort = found.field("owner").is_valid().to_numpy(zero_copy_only=False), splits > 0
    names = [x.split()[0] for x in _ANSWER.split(", ")]

    def batch(kind: int, rows: np.ndarray, cols: dict[str, pa.Array]) -> pa.RecordBatch:
        full = {"kind": pa.array(np.full(len(rows), kind, dtype=np.int32)), "doc_id": pa.array(docs[rows])} | cols
        types = {"bucket": pa.int64(), "owner": pa.int64(), "places": pa.list_(pa.int32()), "bytes": pa.binary()}
        return pa.RecordBatch.from_arrays([full.get(c, pa.nulls(len(rows), types.get(c, pa.int32()))) for c in names], names=names)

    ints = lambda x: pa.array(np.asarray(x, dtype=np.int32))
    some = np.nonzero(~claimed & ~sort)[0]
    if len(some):
        one, first, many = merged(row[some], at[some], n[some])
        yield batch(0, row[some[one]], {"at": ints(first), "n": ints(many)})
    some = np.nonzero(claimed)[0]
    if len(some):
        _, group = np.unique(np.stack([row[some], owner[some], owner_at[some] - at[some]]), axis=1, return_inverse=True)
        one, first, many = merged(group.reshape(-1), at[some], n[some])
        one = some[one]
        data = [texts[r][a : a + k + length - 1] for r, a, k in zip(row[one].tolist(), first.tolist(), many.tolist())]
        yield batch(1, row[one], {"at": ints(first), "n": ints(many), "owner": pa.array(owner[one]), "owner_at": ints(owner_at[one] - at[one] + first), "bytes": pa.array(data, pa.binary())})
    rows, parts, of, lists, data, codes = [], [], [], [], [], []
    places = found.field("places")
    for i in np.nonzero(sort)[0].tolist():
        r, size = int(row[i]), int(n[i]) + length - 1
        held: dict[bytes, list[int]] = {}
        for p in places[i].as_py():  # one content, or (by chance) several
            held.setdefault(texts[r][p : p + size], []).append(p)
        for content, where in held.items():
            own = np.unique(window_codes(content, length) % np.uint64(splits[i])).tolist() if splits[i] > 1 else [0]
            for part in own:
                rows.append(r)
                parts.append(part)
                of.append(int(splits[i]))
                lists.append(where)
                data.append(content)
                codes.append(i)
    if rows:
        key = found.field("key").to_numpy(zero_copy_only=False)[codes].view(np.uint64)
        bucket = (_mix(key + _mix(np.array(parts, dtype=np.uint64) + np.uint64(1))) % np.uint64(buckets)).astype(np.int64)
        yield batch(2, np.array(rows), {"bucket": pa.array(bucket), "splits": ints(of), "part": ints(parts), "places": pa.array(lists, pa.list_(pa.int32())), "bytes": pa.array(data, pa.binary())})


def _answered(docs: DataFrame, found: DataFrame, length: int, buckets: int) -> DataFrame:
    """C: what was found out about a document meets its text, once."""
    lists = found.groupBy("doc_id").agg(F.collect_list(F.struct("key", "at", "n", "owner", "owner_at", "splits", "places")).alias("found"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                lists_ = b["found"]
                row = np.repeat(np.arange(b.num_rows), np.diff(lists_.offsets.to_numpy()))
                yield from _answers(b["doc_id"].to_numpy(), [(t or "").encode() for t in b["text"].to_pylist()], row, lists_.flatten(), length, buckets)

    return docs.join(lists.hint("merge"), "doc_id").select("doc_id", "text", "found").mapInArrow(run, _ANSWER)


def _proven(docs: DataFrame, claims: DataFrame, length: int) -> DataFrame:
    """doc_id, at, n of the windows of claimed stretches that the owner's bytes bear out."""
    texts = docs.select(F.col("doc_id").alias("owner"), F.col("text").cast("binary").alias("text"))
    held = F.expr(f"substring(text, owner_at + 1, n + {length - 1})")  # a hot owner's claims are split over tasks by adaptive execution
    both = claims.join(texts.hint("merge"), "owner").select("doc_id", "at", "n", "bytes", held.alias("held"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for doc, at, n, own, held in zip(*(b[c].to_pylist() for c in ("doc_id", "at", "n", "bytes", "held"))):
                if own == held:
                    out.append((doc, at, n))
                else:  # hashes agreed by chance
                    out += [(doc, at + w, 1) for w in range(n) if own[w : w + length] == held[w : w + length]]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), (pa.int64(), pa.int32(), pa.int32()))], names=["doc_id", "at", "n"])

    return both.mapInArrow(run, "doc_id long, at int, n int")


def _sort_bucket(length: int):
    def run(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        docs = t["doc_id"].to_numpy()
        rows, window = owned_elsewhere(t["bytes"].to_pylist(), docs, t["splits"].to_numpy().astype(np.int64), t["part"].to_numpy().astype(np.int64), length)
        rows, window, n = (lambda one, first, many: (rows[one], first, many))(*merged(rows, window, np.ones(len(rows), dtype=np.int64)))
        places = t["places"].combine_chunks()
        first, count, ats = places.offsets.to_numpy(), places.value_lengths().to_numpy().astype(np.int64), places.values.to_numpy()
        each = np.repeat(np.arange(len(rows)), count[rows])  # what goes at one place of a run goes at all of them
        nth = np.arange(len(each)) - np.repeat(np.cumsum(count[rows]) - count[rows], count[rows])
        return pa.table({"doc_id": docs[rows[each]], "at": (ats[first[rows[each]] + nth] + window[each]).astype(np.int32), "n": n[each].astype(np.int32)})

    return run


def removals(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc_id, at, n: ``n`` windows from byte ``at`` on that a document with a smaller doc_id holds too (staged)."""
    spark = docs.sparkSession
    arrow_batches(spark, 500)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    n_bytes = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n_bytes // BUCKET_BYTES))
    found = stage(_bucketed(docs, buckets, length).groupBy("bucket").applyInArrow(_meet(buckets), _FOUND), "runs")
    answers = stage(_answered(docs, found, length, buckets), "answers")
    sorted_ = answers.filter("kind = 2").select("bucket", "doc_id", "splits", "part", "places", "bytes").groupBy("bucket").applyInArrow(_sort_bucket(length), "doc_id long, at int, n int")
    claims = answers.filter("kind = 1").select("doc_id", "at", "n", "owner", "owner_at", "bytes")
    gone = stage(_proven(docs, claims, length).unionByName(sorted_), "windows")
    return answers.filter("kind = 0").select("doc_id", "at", "n").unionByName(gone)


def spans(at: np.ndarray, n: np.ndarray, length: int) -> np.ndarray:
    """Maximal removed stretches (start, end) from windows."""
    if not len(at):
        return np.zeros((0, 2), dtype=np.int64)
    by = np.argsort(at, kind="stable")
    start, end = at[by].astype(np.int64), (at[by] + n[by]).astype(np.int64) + length - 1
    reach = np.maximum.accumulate(end)
    new = np.concatenate([[True], start[1:] > reach[:-1]])
    i = np.nonzero(new)[0]
    return np.stack([start[i], np.append(reach[i[1:] - 1], reach[-1])], axis=1)


def _each(docs: DataFrame, length: int, windows: str = "windows") -> DataFrame:
    """``docs`` with ``windows``: the windows removed from each row's text."""
    key, doc = free_name(docs, "key"), free_name(docs, "doc")
    lists = removals(docs, length).groupBy(F.col("doc_id").alias(doc)).agg(F.collect_list(F.struct("at", "n")).alias(windows))
    keyed = docs.withColumn(key, F.col("doc_id").cast("long"))
    return keyed.join(lists.hint("merge"), keyed[key] == lists[doc], "left").drop(key, doc)


def _cut(text: bytes, windows: list[dict] | None, length: int) -> tuple[bytes, np.ndarray]:
    s = spans(np.array([w["at"] for w in windows or ()], dtype=np.int64), np.array([w["n"] for w in windows or ()], dtype=np.int64), length)
    s = np.minimum(s, len(text))
    edges = [0, *s.ravel().tolist(), len(text)]
    return b"".join([text[a:b] for a, b in zip(edges[::2], edges[1::2])]), s


def report(docs: DataFrame, length: int = LENGTH, with_spans: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256; ``with_spans`` adds spans (start, end in bytes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                texts = [(t or "").encode() for t in b["text"].to_pylist()]
                got = [_cut(t, w, length) for t, w in zip(texts, b["windows"].to_pylist())]
                cols = [b["doc_id"], pa.array([len(t) for t in texts], pa.int64()), pa.array([len(t) - len(k) for t, (k, _) in zip(texts, got)], pa.int64()), pa.array([len(s) for _, s in got], pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k, _ in got], pa.string())]
                if with_spans:
                    cols.append(pa.array([s.tolist() for _, s in got], pa.list_(pa.list_(pa.int64()))))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"][: len(cols)])

    kind = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", spans array<array<long>>" * with_spans
    rows = _each(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), length)
    return rows.select("doc_id", "text", "windows").mapInArrow(run, kind)


def without_repeats(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """``docs`` with repeated passages cut out of ``text`` (bytes of a character cut in two go too) and ``n_chars`` made anew."""
    columns, kind, windows = docs.columns, docs.schema, free_name(docs, "windows")
    arrow = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kind)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                texts = [t if not w else _cut(t.encode(), w, length)[0].decode("utf-8", "ignore") for t, w in zip(b["text"].to_pylist(), b[windows].to_pylist())]
                new = {"text": pa.array(texts, pa.string())}
                if "n_chars" in columns:
                    new["n_chars"] = pa.array([None if t is None else len(t) for t in texts], b["n_chars"].type)
                yield pa.RecordBatch.from_arrays([new.get(c, b[c]) for c in columns], names=columns)

    return _each(docs, length, windows).mapInArrow(run, arrow)


def op3_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents"))


QUERIES = {"op3_repeated_passages": op3_repeated_passages}
SQL: dict[str, str] = {}
