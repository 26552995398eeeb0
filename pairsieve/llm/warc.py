"""WARC archives: whole-file gzip streams normalised to one member per record, with a sidecar offset index.

``write_archives`` writes records as one gzip stream per archive, the way many crawlers deliver them. ``normalise`` inflates
such a file once, front to back, and rewrites every record as a gzip member of its own, noting offset and length of each in a
sidecar index. ``read_archives`` reads records back through that index. All three work record by record in bounded memory and
write under a temporary name, renamed when complete, so a repeated task leaves one whole file.

A page with null html has an empty payload. Equal payloads (any size, empty ones too): the smallest page_id holds the response,
other rows revisit it; rows that repeat that page_id and payload are responses as well. An empty table gives an empty result.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import arrow_batches, join_skewed, scratch, stage, table

ARCHIVE_BYTES = 24 << 20
READ_BYTES = 1 << 18
_WROTE = "archive string, n_records long"
_INDEX_END = ".index.jsonl"
EPOCH = "1970-01-01T00:00:00Z"


def _open(uri: str) -> tuple[fs.FileSystem, str]:
    system, path = fs.FileSystem.from_uri(uri)
    return system, path


def digest32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id: int, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One WARC/1.1 record: an HTTP response with its payload, or a revisit with the HTTP head only."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http + (payload if refers_to is None else b"")
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        f"WARC-Date: {EPOCH}",
        f"WARC-Target-URI: {''.join((url or f'urn:page:{page_id}').split())}",
        f"WARC-Payload-Digest: sha1:{digest32(payload)}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def revisits(pages: DataFrame) -> DataFrame:
    """page_id, sha1, refers_to of the rows whose payload a smaller page_id holds."""
    keys = pages.select("page_id", F.sha1(F.coalesce("html", F.lit("")).cast("binary")).alias("sha1"))
    keys = stage(keys, "payloads")
    first = keys.groupBy("sha1").agg(F.min("page_id").alias("refers_to"), F.count(F.lit(1)).alias("n")).filter("n > 1").drop("n")
    return join_skewed(keys, stage(first, "first"), ["sha1"], keys.count()).filter("page_id > refers_to").dropDuplicates(["page_id", "sha1"])


def write_archives(pages: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Pages (page_id, url, html, refers_to) into whole-file gzip archives of about ``archive_bytes`` of records each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = _open(folder)
        out = uri = squeeze = None
        held = n = 0

        def close() -> pa.RecordBatch:
            out.write(squeeze.flush())
            out.close()
            system.move(f"{uri}.part", uri)
            return pa.RecordBatch.from_arrays([pa.array([f"{folder}/{uri.rpartition('/')[2]}"]), pa.array([n], pa.int64())], names=["archive", "n_records"])

        for b in batches:
            for page, url, html, ref in zip(*(b[c].to_pylist() for c in ("page_id", "url", "html", "refers_to"))):
                if out is None:
                    uri, squeeze, held, n = f"{root}/{uuid.uuid4().hex}.warc.gz", zlib.compressobj(3, zlib.DEFLATED, 31), 0, 0
                    out = system.open_output_stream(f"{uri}.part", compression=None)
                data = record(page, url, (html or "").encode(), ref)
                out.write(squeeze.compress(data))
                held, n = held + len(data), n + 1
                if held >= archive_bytes:
                    yield close()
                    out = None
        if out is not None:
            yield close()

    system, root = _open(folder)
    system.create_dir(root, recursive=True)
    return stage(pages.select("page_id", "url", "html", "refers_to").mapInArrow(run, _WROTE), "archives")


def inflate(read, size: int = READ_BYTES) -> Iterator[bytes]:
    """The content of a gzip file of one or many members, front to back, in blocks of at most about ``size`` bytes."""
    z = zlib.decompressobj(31)
    while data := read(size):
        while data:
            yield z.decompress(data, size)
            while z.unconsumed_tail:
                yield z.decompress(z.unconsumed_tail, size)
            data = z.unused_data
            if z.eof:
                z = zlib.decompressobj(31)
    yield z.flush()


def records(blocks: Iterator[bytes]) -> Iterator[bytes]:
    """Whole WARC records from a stream of bytes."""
    buffer = bytearray()
    need, body = 0, -1
    for block in blocks:
        buffer += block
        while True:
            if body < 0:
                body = buffer.find(b"\r\n\r\n")
                if body < 0:
                    break
                need = body + 4 + int(_headers(bytes(buffer[:body]))["content-length"]) + 4
            if len(buffer) < need:
                break
            yield bytes(buffer[:need])
            del buffer[:need]
            body = -1
    if buffer:
        raise ValueError(f"{len(buffer)} bytes after the last whole record")


def _headers(head: bytes) -> dict[str, str]:
    return {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode().split("\r\n")[1:])}


def parse(data: bytes) -> dict:
    """page_id, payload (None in a revisit), payload_bytes, payload_digest, record_type, refers_to of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    h = _headers(head)
    http, _, payload = rest[: int(h["content-length"])].partition(b"\r\n\r\n")
    number = lambda x: int(x.strip("<>").rpartition(":")[2])
    out = {"page_id": number(h["warc-record-id"]), "payload_bytes": int(_headers(http)["content-length"]), "payload_digest": h["warc-payload-digest"].removeprefix("sha1:"), "record_type": h["warc-type"], "refers_to": number(h["warc-refers-to"]) if "warc-refers-to" in h else None, "payload": None}
    if out["record_type"] == "response":
        if len(payload) != out["payload_bytes"] or digest32(payload) != out["payload_digest"]:
            raise ValueError(f"payload of page {out['page_id']} does not match its record")
        out["payload"] = payload
    return out


def normalise(archives: DataFrame, folder: str) -> DataFrame:
    """Archives (column archive) rewritten into ``folder``, each with a sidecar index of page_id, type, offset, length."""

    def one(uri: str) -> tuple[str, int]:
        source, path = _open(uri)
        target, root = _open(folder)
        name = path.rpartition("/")[2]
        part, at, n = f"{uuid.uuid4().hex}.part", 0, 0
        with source.open_input_stream(path, compression=None) as f, target.open_output_stream(f"{root}/{part}", compression=None) as out, target.open_output_stream(f"{root}/{part}.index", compression=None) as index:
            for data in records(inflate(f.read)):
                h = _headers(data.partition(b"\r\n\r\n")[0])
                member = gzip.compress(data, 6, mtime=0)
                out.write(member)
                index.write((json.dumps({"id": h["warc-record-id"], "type": h["warc-type"], "offset": at, "length": len(member)}) + "\n").encode())
                at, n = at + len(member), n + 1
        target.move(f"{root}/{part}.index", f"{root}/{name}{_INDEX_END}")
        target.move(f"{root}/{part}", f"{root}/{name}")
        return f"{folder}/{name}", n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for uri in b["archive"].to_pylist():
                name, n = one(uri)
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([n], pa.int64())], names=["archive", "n_records"])

    system, root = _open(folder)
    system.create_dir(root, recursive=True)
    spread = archives.select("archive").repartition(max(1, archives.count()))
    return stage(spread.mapInArrow(run, _WROTE), "normalised")


READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def read_archives(archives: DataFrame, with_payload: bool = False) -> DataFrame:
    """Every record of the archives, read member by member at the offsets of the sidecar index."""
    kind = READ + ", payload binary" * with_payload
    names = [x.split()[0] for x in kind.split(", ")]
    types = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for uri in b["archive"].to_pylist():
                system, path = _open(uri)
                with system.open_input_stream(path + _INDEX_END, compression=None) as f:
                    index = [json.loads(x) for x in f.read().decode().splitlines()]
                with system.open_input_file(path) as f:
                    for i in range(0, len(index), 256):
                        got = []
                        for entry in index[i : i + 256]:
                            f.seek(entry["offset"])
                            got.append(parse(gzip.decompress(f.read(entry["length"]))))
                        yield pa.RecordBatch.from_arrays([pa.array([g[c] for g in got], types[t]) for c, t in (x.split() for x in kind.split(", "))], names=names)

    return archives.select("archive").repartition(max(1, archives.count())).mapInArrow(run, kind)


def round_trip(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Write, normalise and read back; the whole-file archives are removed once the normalised ones are complete."""
    spark = pages.sparkSession
    folder = folder or scratch(spark, "warc")
    folder = folder if "://" in folder else f"file://{folder}"
    arrow_batches(spark, 200)
    pages = pages.select(F.col("page_id").cast("long"), *[F.col(c) if c in pages.columns else F.lit(None).cast("string").alias(c) for c in ("url", "html")])
    keyed = pages.withColumn("sha1", F.sha1(F.coalesce("html", F.lit("")).cast("binary")))
    known = keyed.join(stage(revisits(pages), "revisits").hint("merge"), ["page_id", "sha1"], "left")
    whole = write_archives(known, f"{folder}/whole")
    fresh = normalise(whole, f"{folder}/members")
    system, root = _open(f"{folder}/whole")
    system.delete_dir(root)
    return read_archives(fresh)


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(table(spark, sf_dir, "pages"))


QUERIES = {"op6_warc": op6_warc}
SQL: dict[str, str] = {}
