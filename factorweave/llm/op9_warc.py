"""WARC archives in seekable Zstandard bundles.

A bundle is a file of independent Zstandard frames, each of some records, closed by the public
seekable-format footer: a skippable frame with each frame's compressed and full size. Records are
found by (bundle, frame, offset in the frame). Tasks write bundles straight to the shared folder
under names made of the run and the partition (a repeated task writes the same file again).
"""

from __future__ import annotations

import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, settle, shared_dir

#: seekable format (fixed values): skippable frame magic, footer magic
SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
INDEX = "page_id long, bundle string, frame int, at long, size long"
FOUND = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def opened(uri: str):
    """(file system, path) of a URI or plain path that every executor reaches."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


class BundleWriter:
    """Frames of about `frame_bytes`; the file appears under its name only when complete."""

    def __init__(self, uri: str, frame_bytes: int, level: int):
        import zstandard

        self.fs, self.path = opened(uri)
        self.part = f"{self.path}.{uuid.uuid4().hex}.part"
        self.fs.create_dir(self.path.rpartition("/")[0], recursive=True)
        self.out, self.zstd, self.limit = self.fs.open_output_stream(self.part), zstandard.ZstdCompressor(level=level), frame_bytes
        self.sizes: list[tuple[int, int]] = []
        self.held, self.length = [], 0

    def add(self, record: bytes) -> tuple[int, int]:
        """(frame, offset in it)."""
        if self.length >= self.limit:
            self.flush()
        at = (len(self.sizes), self.length)
        self.held.append(record)
        self.length += len(record)
        return at

    def flush(self) -> None:
        if self.held:
            z = self.zstd.compress(b"".join(self.held))
            self.out.write(z)
            self.sizes.append((len(z), self.length))
            self.held, self.length = [], 0

    def close(self) -> None:
        self.flush()
        table = b"".join(struct.pack("<II", *s) for s in self.sizes) + struct.pack("<IBI", len(self.sizes), 0, SEEKABLE)
        self.out.write(struct.pack("<II", SKIPPABLE, len(table)) + table)
        self.out.close()
        self.fs.move(self.part, self.path)


class BundleReader:
    def __init__(self, uri: str):
        fs, path = opened(uri)
        self.file = fs.open_input_file(path)
        end = self.file.size()
        n, _, magic = struct.unpack("<IBI", self.file.read_at(9, end - 9))
        if magic != SEEKABLE:
            raise ValueError(f"{uri} has no seek table")
        entries = struct.iter_unpack("<II", self.file.read_at(8 * n, end - 9 - 8 * n))
        self.frames, at = [], 0
        for packed, full in entries:
            self.frames.append((at, packed, full))
            at += packed
        self.last: tuple[int, bytes] = (-1, b"")

    def frame(self, i: int) -> bytes:
        import zstandard

        if self.last[0] != i:
            at, packed, full = self.frames[i]
            self.last = (i, zstandard.ZstdDecompressor().decompress(self.file.read_at(packed, at), max_output_size=full))
        return self.last[1]

    def record(self, frame: int, at: int, size: int) -> bytes:
        return self.frame(frame)[at : at + size]


def urn(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def record_of(page_id, url, payload: bytes, digest: str, refers_to) -> bytes:
    """A response, or a revisit of an identical payload: the HTTP head stays, the payload goes."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    revisit = refers_to is not None
    block = http if revisit else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {urn(page_id)}", "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Payload-Digest: sha256:{digest}"]
    if url is not None:
        head.append("WARC-Target-URI: " + "".join(c if c.isprintable() and c != " " else "%" + f"{ord(c):02X}" for c in url))
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {urn(refers_to)}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parsed(record: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    return fields, rest[: int(fields["Content-Length"])]


def write_bundles(folder: str, frame_bytes: int, bundle_bytes: int, level: int):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, n, out, written = TaskContext.get().partitionId(), 0, None, 0
        for batch in batches:
            rows: list[tuple] = []
            for page_id, url, html, digest, refers in zip(*(batch[c].to_pylist() for c in ("page_id", "url", "html", "digest", "refers_to"))):
                if out is None:
                    uri = f"{folder}/bundle-{part:06d}-{n:04d}.warc.zst"
                    out, written, n = BundleWriter(uri, frame_bytes, level), 0, n + 1
                record = record_of(page_id, url, (html or "").encode(), digest, refers)
                frame, at = out.add(record)
                rows.append((page_id, uri, frame, at, len(record)))
                written += len(record)
                if written >= bundle_bytes:
                    out.close()
                    out = None
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 5, (pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int64()))], ["page_id", "bundle", "frame", "at", "size"])
        if out is not None:
            out.close()

    return f


def read_records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import hashlib

    name, reader = None, None
    for batch in batches:
        rows: list[tuple] = []
        for page_id, bundle, frame, at, size in zip(*(batch[c].to_pylist() for c in ("page_id", "bundle", "frame", "at", "size"))):
            if bundle != name:
                name, reader = bundle, BundleReader(bundle)
            fields, block = parsed(reader.record(frame, at, size))
            if fields["WARC-Record-ID"] != urn(page_id):
                raise ValueError(f"{bundle} has another record at {frame}:{at}")
            http, _, payload = block.partition(b"\r\n\r\n")
            length = int(http.rpartition(b"Content-Length: ")[2])
            digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
            kind = fields["WARC-Type"]
            if kind == "response" and (len(payload) != length or hashlib.sha256(payload).hexdigest() != digest):
                raise ValueError(f"{bundle} holds a damaged record at {frame}:{at}")
            refers = int(fields["WARC-Refers-To"][10:-1]) if kind == "revisit" else None
            rows.append((page_id, length, digest, kind, refers))
        yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 5, (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()))], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])


def write_archives(df: DataFrame, folder: str, page_id: str = "page_id", url: str = "url", html: str = "html", least: int = 100, frame_bytes: int = 256 << 10, bundle_bytes: int = 1 << 30, level: int = 3) -> DataFrame:
    """Write one WARC record a row; return the index (page_id, bundle, frame, at, size), settled.

    Of rows with equal payloads of at least `least` bytes, those with the smallest page_id are
    responses and the others revisit it. Null html: an empty payload. Null page_id: a revisit if a
    row with an identifier has its payload, else a response. Rows that repeat the smallest page_id
    are responses each. Null url: no target URI. Other columns are left behind; an empty table
    writes no bundle.
    """
    pages = df.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), F.col(html).cast("string").alias("html")).withColumn("digest", F.sha2(F.coalesce("html", F.lit("")), 256)).withColumn("n", F.octet_length(F.coalesce("html", F.lit(""))))
    first = pages.filter(F.col("n") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("copies")).filter("copies > 1").select("digest", "first")
    told = pages.join(first, "digest", "left").withColumn("refers_to", F.when(~F.col("first").eqNullSafe(F.col("page_id")), F.col("first")))
    return settle(told.select("page_id", "url", "html", "digest", "refers_to").mapInArrow(write_bundles(folder, frame_bytes, bundle_bytes, level), INDEX))


def read_archives(index: DataFrame) -> DataFrame:
    """Read each indexed record back by seek; damaged or misplaced records raise."""
    return index.mapInArrow(read_records, FOUND)


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    return read_archives(write_archives(read(spark, sf_dir, "pages"), folder))


SQL = """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT *, CASE WHEN payload_bytes >= 100 THEN min(page_id) OVER (PARTITION BY payload_digest) ELSE page_id END AS first FROM p)
SELECT page_id, payload_bytes, payload_digest,
  CASE WHEN first IS DISTINCT FROM page_id AND first IS NOT NULL THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first IS DISTINCT FROM page_id THEN first END AS refers_to
FROM f
"""
