"""Anchored runs: how the two span deduplicators bring equal windows together.

A *window* is `width` consecutive symbols (words or bytes) of one text. Its *anchor* is the gram of
`gram` symbols in it with the smallest hash, leftmost on ties: a choice that depends on the window's
content alone, so equal windows have equal anchors at equal places. Consecutive windows that share
an anchor form a *run*. Texts are dealt to blocks by a hash of identifier and text and travel
compressed; blocks exchange messages with buckets, which are dealt by hashes of anchors:

1. a block sends the anchors of its texts, a bucket tells which of them occur again;
2. a block sends its distinct runs round repeated anchors, a bucket compares their windows (each
   operator has its own way) and tells the source of every window: the smallest place it starts at.

Anchors only choose what meets; they never decide that two windows are equal. The windows of an
anchor that occurs more than HOT times travel one by one, dealt by their own hash, so no bucket
holds all texts round a frequent passage. A bucket answers in the order it was asked, so replies
carry no keys. No group of texts meets in a task, and nothing is collected by the driver.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BYTE_CODES, IS_SPACE, MIX_1, STEP, U, mix, shuffle_width, text_buffers, words_of

#: symbols hashed at a time; bounds a worker's temporary arrays, whatever the length of a text
CHUNK = 1 << 19
#: bytes of text of a block at most on average, and bytes a task gathers before it compresses them
BLOCK_BYTES, GATHER = 64 << 20, 32 << 20
#: occurrences of an anchor from which its windows travel one by one
HOT = 4096
TEXTS = "block int, blob binary"
MESSAGE = "bucket int, block int, blob binary"
REPLY = "block int, bucket int, kind int, blob binary"
NO_DOC = np.iinfo(np.int64).max


@dataclass(frozen=True)
class Shape:
    """width: symbols of a window; gram: symbols of an anchor; unit: 'word' or 'byte'."""

    width: int
    gram: int
    unit: str


def chained(s: np.ndarray, n: int, salt: int) -> np.ndarray:
    """Identifiers of all n-grams by doubling: an identifier at double length is made of the
    identifier at a place and the one at the later offset that continues it."""
    out, done, power, size = None, 0, s, 1
    while True:
        if n & size:
            if out is None:
                out, done = power, size
            else:
                m = len(s) - done - size + 1
                if m <= 0:
                    return np.zeros(0, U)
                out = (out[:m] * STEP + U(salt)) ^ mix(power[done : done + m])
                done += size
        size *= 2
        if size > n:
            return mix(out[: max(0, len(s) - n + 1)])
        m = len(power) - size // 2
        if m <= 0:
            return np.zeros(0, U)
        power = (power[:m] * MIX_1 + U(size)) ^ (power[size // 2 :] * STEP)
        power ^= power >> U(29)


def codes8(raw: np.ndarray) -> np.ndarray:
    """The eight bytes from every place on as one number."""
    c = raw.astype(U)
    for size in (1, 2, 4):
        c = c[:-size] | c[size:] << U(8 * size)
    return c


def byte_grams(raw: np.ndarray, n: int) -> np.ndarray:
    if n < 8 or len(raw) < n:
        return chained(BYTE_CODES[raw], n, 11)
    c, m, out, scale = codes8(raw), len(raw) - n + 1, None, int(STEP)
    for at in [*range(0, n - 7, 8), *([n - 8] if n % 8 else [])]:
        part = c[at : at + m] * U(scale)
        out, scale = part if out is None else out + mix(part), scale * int(STEP) % 2**64
    return mix(out)


def sliding_least(x: np.ndarray, n: int) -> np.ndarray:
    """Minimum over every n consecutive elements."""
    size = 1
    while size * 2 <= n:
        x = np.minimum(x[:-size], x[size:])
        size *= 2
    return np.minimum(x[: len(x) - (n - size)], x[n - size :]) if n > size else x


def spread(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Indices first, first+1, ... of each run."""
    ends = np.cumsum(count)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(first - (ends - count), count)


def heads_of(*columns: np.ndarray) -> np.ndarray:
    """Where a row differs from the one before in any column."""
    out = np.ones(len(columns[0]), bool)
    out[1:] = np.any([c[1:] != c[:-1] for c in columns], 0)
    return out


@dataclass
class Runs:
    """row: text of the block; at: first window, as a place in the block; count: windows; anchor: identifiers."""

    row: np.ndarray
    at: np.ndarray
    count: np.ndarray
    anchor: np.ndarray

    def take(self, i: np.ndarray | slice) -> Runs:
        return Runs(self.row[i], self.at[i], self.count[i], self.anchor[i])


def runs_of(symbols: np.ndarray, bounds: np.ndarray, shape: Shape) -> Runs:
    """symbols: word hashes, or bytes; bounds: place of each text's first symbol, with the end."""
    w, out = shape.width, []
    for s in range(0, len(symbols) - w + 1, CHUNK):
        part = symbols[s : s + CHUNK + w - 1]
        m = len(part) - w + 1
        grams = byte_grams(part, shape.gram) if shape.unit == "byte" else chained(part, shape.gram, 11)
        bits = U(max(20, len(part).bit_length()))
        place = sliding_least((grams >> bits << bits) | np.arange(len(grams), dtype=U), w - shape.gram + 1)
        place = (place & ((U(1) << bits) - U(1))).astype(np.int64)[:m]
        inner = bounds[np.searchsorted(bounds, s, "right") : np.searchsorted(bounds, s + len(part))] - s
        crossing = np.zeros(m + 1, np.int32)  # windows must not cross into the next text
        np.add.at(crossing, np.clip(inner - w + 1, 0, m), 1)
        np.add.at(crossing, np.clip(inner, 0, m), -1)
        index = np.flatnonzero(np.cumsum(crossing[:-1]) == 0)
        if len(index):
            p = place[index]
            o = np.flatnonzero(heads_of(p, index - np.arange(len(index))))
            at = index[o] + s
            out.append(((np.searchsorted(bounds, at, "right") - 1).astype(np.int32), at, np.diff(np.append(o, len(index))).astype(np.int32), grams[p[o]]))
    return Runs(*(np.concatenate(x) for x in zip(*out))) if out else Runs(np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, U))


def block_words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(word hashes, index of each text's first word), hashed by parts cut at white space or between texts."""
    hashes, starts, a = [], [], 0
    while a < len(raw):
        z = min(a + 6 * CHUNK, len(raw))
        text = int(offsets[np.searchsorted(offsets, z)])
        while z < text and not IS_SPACE[raw[z]]:
            z += 1
        inner = offsets[np.searchsorted(offsets, a, "right") : np.searchsorted(offsets, z)]
        h, s, _, _ = words_of(raw[a:z], np.concatenate([[0], inner - a, [z - a]]))
        hashes.append(h)
        starts.append(s + a)
        a = z
    if not hashes:
        return np.zeros(0, U), np.zeros(len(offsets), np.int64)
    return np.concatenate(hashes), np.searchsorted(np.concatenate(starts), offsets)


@dataclass
class Block:
    """Texts of a block by identifier (a null one comes last and matches nothing); the order is the same whenever the block is made."""

    number: int
    shape: Shape
    ids: np.ndarray
    known: np.ndarray
    raw: np.ndarray
    offsets: np.ndarray

    @classmethod
    def of(cls, number: int, blobs: pa.ChunkedArray, shape: Shape) -> Block:
        import zstandard

        ids, known, sizes, raws = [], [], [], []
        for x in blobs:
            data = zstandard.ZstdDecompressor().decompress(x.as_py())
            n = struct.unpack_from("<q", data)[0]
            ids.append(np.frombuffer(data, np.int64, n, 8))
            sizes.append(np.frombuffer(data, np.int64, n, 8 + 8 * n))
            known.append(np.frombuffer(data, bool, n, 8 + 16 * n))
            raws.append(np.frombuffer(data, np.uint8, -1, 8 + 17 * n))
        if not ids:
            return cls(number, shape, np.zeros(0, np.int64), np.zeros(0, bool), np.zeros(0, np.uint8), np.zeros(1, np.int64))
        ids, known, sizes, raw = (np.concatenate(x) for x in (ids, known, sizes, raws))
        ends = np.cumsum(sizes)
        sums = np.array([zlib.crc32(raw[e - n : e]) for e, n in zip(ends.tolist(), sizes.tolist())], np.int64)
        order = np.lexsort((sizes, sums, ids, ~known))
        starts = ends - sizes
        del raws, data
        ordered = np.empty_like(raw)
        offsets = np.concatenate([[0], np.cumsum(sizes[order])])
        for i, (s, n) in enumerate(zip(starts[order].tolist(), sizes[order].tolist())):
            ordered[offsets[i] : offsets[i] + n] = raw[s : s + n]
        return cls(number, shape, ids[order], known[order], ordered, offsets)

    @cached_property
    def sequence(self) -> tuple[np.ndarray, np.ndarray]:
        """(symbols, place of each text's first symbol)."""
        return (self.raw, self.offsets) if self.shape.unit == "byte" else block_words(self.raw, self.offsets)

    @cached_property
    def runs(self) -> Runs:
        """Runs of texts with an identifier."""
        r = runs_of(*self.sequence, self.shape)
        return r if self.known.all() else r.take(np.flatnonzero(self.known[r.row]))

    def text(self, i: int) -> bytes:
        return self.raw[self.offsets[i] : self.offsets[i + 1]].tobytes()

    def asked(self, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Distinct anchors by bucket: (anchor, bucket, occurrences, index of each run's anchor)."""
        k, inverse, n = np.unique(self.runs.anchor, return_inverse=True, return_counts=True)
        bucket = bucket_of(k, buckets)
        order = np.lexsort((k, bucket))
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        return k[order], bucket[order], n[order], place[inverse]

    def repeated(self, replies: pa.Table, buckets: int) -> tuple[Runs, np.ndarray]:
        """Runs round repeated anchors, those of hot ones window by window, and whether their anchor is hot."""
        codes = np.concatenate([unpacked(x) for x in told(replies, 0)] or [np.zeros(0, np.uint8)])
        code = codes[self.asked(buckets)[3]] if len(self.runs.row) else np.zeros(0, np.uint8)
        some, hot = self.runs.take(np.flatnonzero(code == 1)), self.runs.take(np.flatnonzero(code == 2))
        self.__dict__.pop("runs")  # the others are not needed any more
        each = np.repeat(np.arange(len(hot.row)), hot.count)
        single = Runs(hot.row[each], spread(hot.at, hot.count), np.ones(len(each), np.int32), hot.anchor[each])
        both = Runs(*(np.concatenate([getattr(some, c), getattr(single, c)]) for c in ("row", "at", "count", "anchor")))
        return both, np.repeat([False, True], [len(some.row), len(single.row)])


def bucket_of(k: np.ndarray, buckets: int) -> np.ndarray:
    return ((k & U(0xFFFFFFFF)) % U(buckets)).astype(np.int64)


def planes(x: np.ndarray, size: int | None = None) -> bytes:
    """Byte planes, the lowest first: constant high bytes of small numbers compress to nothing. size: bytes of a number to keep."""
    x = np.ascontiguousarray(x)
    return x.view(np.uint8).reshape(len(x), x.itemsize).T[:size].tobytes()


def unplanes(b: bytes | memoryview, dtype) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.ascontiguousarray(np.frombuffer(b, np.uint8).reshape(size, -1).T).view(dtype).ravel()


def packed(code: np.ndarray) -> bytes:
    """Codes 0, 1 and 2 as two planes of bits, the number of codes before them."""
    return struct.pack("<q", len(code)) + np.packbits(code == 1).tobytes() + np.packbits(code == 2).tobytes()


def unpacked(b: bytes) -> np.ndarray:
    n, size = struct.unpack_from("<q", b)[0], (len(b) - 8) // 2
    one, two = (np.unpackbits(np.frombuffer(b, np.uint8, size, 8 + k * size), count=n) for k in (0, 1))
    return one + 2 * two


def framed(*columns: np.ndarray) -> bytes:
    """Columns of any lengths and kinds as one blob."""
    head = struct.pack(f"<{len(columns)}q", *(len(c) for c in columns))
    return head + b"".join(planes(c) for c in columns)


def unframed(blob: bytes, kinds: tuple) -> list[np.ndarray]:
    view, out = memoryview(blob), []
    at = 8 * len(kinds)
    for n, kind in zip(struct.unpack_from(f"<{len(kinds)}q", blob), kinds):
        size = n * np.dtype(kind).itemsize
        out.append(unplanes(view[at : at + size], kind))
        at += size
    return out


def parts(bucket: np.ndarray) -> Iterator[tuple[int, slice]]:
    """(bucket, its rows) of rows sorted by bucket."""
    at = np.flatnonzero(heads_of(bucket)) if len(bucket) else np.zeros(0, np.int64)
    for a, z in zip(at, np.append(at[1:], len(bucket))):
        yield int(bucket[a]), slice(int(a), int(z))


def rows_table(rows: list[tuple], schema: str) -> pa.Table:
    """Rows as an Arrow table of a schema of int, long, string and binary columns."""
    kinds = {"int": pa.int32(), "long": pa.int64(), "string": pa.string(), "binary": pa.binary(), "array<long>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32())}
    fields = [x.split() for x in schema.split(", ")]
    return pa.table([pa.array(c, kinds[k]) for c, (_, k) in zip(zip(*rows) if rows else [[]] * len(fields), fields)], names=[n for n, _ in fields])


def told(replies: pa.Table, kind: int) -> list[bytes]:
    """A block's replies of one kind, by bucket."""
    rows = [(b, x) for b, k, x in zip(*(replies[c].to_pylist() for c in ("bucket", "kind", "blob"))) if k == kind]
    return [x for _, x in sorted(rows, key=lambda r: r[0])]


def compressed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(block, doc_id, text) -> (block, blob): the texts for each block, compressed together."""
    import zstandard

    held, size = [], 0

    def out() -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        block, known = t["block"].to_numpy(), ~np.asarray(t["doc_id"].is_null())
        ids = t["doc_id"].fill_null(NO_DOC).to_numpy()
        raw, offsets = text_buffers(t["text"])
        order = np.argsort(block, kind="stable")
        rows = []
        for b, at in parts(block[order]):
            i = order[at]
            texts = [raw[offsets[j] : offsets[j + 1]].tobytes() for j in i]
            data = struct.pack("<q", len(i)) + ids[i].tobytes() + np.array([len(x) for x in texts], np.int64).tobytes() + known[i].tobytes() + b"".join(texts)
            rows.append((b, zstandard.ZstdCompressor(level=1).compress(data)))
        return rows_table(rows, TEXTS).combine_chunks().to_batches()[0]

    for batch in batches:
        if len(batch):
            held.append(batch)
            size += batch.nbytes
        if size >= GATHER:
            yield out()
            held, size = [], 0
    if held:
        yield out()


def deal_blocks(df: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(block, blob) of all texts; a block is bounded by the shuffle's width and by BLOCK_BYTES."""
    docs = df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(shuffle_width(df.sparkSession), -(-total // BLOCK_BYTES))
    return docs.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(n)).cast("int").alias("block"), "doc_id", "text").mapInArrow(compressed, TEXTS)


def send_anchors(shape: Shape, buckets: int) -> Callable:
    def f(key, table):
        import zstandard

        b = Block.of(key[0].as_py(), table["blob"], shape)
        k, bucket, n, _ = b.asked(buckets)
        k, few = (k >> U(32)).astype(np.uint32), np.minimum(n, 65535).astype(np.uint16)
        # sorted, so their steps are small numbers
        return rows_table([(i, b.number, zstandard.ZstdCompressor(level=1).compress(framed(np.diff(k[at], prepend=np.uint32(0)), few[at]))) for i, at in parts(bucket)], MESSAGE)

    return f


def answer_anchors(key, table):
    """Each block's anchors, in its order: 0 occurs once, 1 repeated, 2 hot. 32 bits besides the bucket's own tell anchors apart here; a chance meeting costs a message, not a result."""
    import zstandard

    keys, counts = zip(*(unframed(zstandard.ZstdDecompressor().decompress(x.as_py()), (np.uint32, np.uint16)) for x in table["blob"]))
    sizes = [len(x) for x in keys]
    _, inverse = np.unique(np.concatenate([np.cumsum(x, dtype=np.uint32) for x in keys]), return_inverse=True)
    total = np.bincount(inverse, np.concatenate(counts))[inverse]
    code = (total > 1).astype(np.uint8) + (total > HOT)
    ends = np.cumsum(sizes)
    return rows_table([(b, key[0].as_py(), 0, packed(code[e - n : e])) for b, e, n in zip(table["block"].to_pylist(), ends, sizes)], REPLY)


def source_runs(texts: DataFrame, shape: Shape, send: Callable, answer: Callable) -> DataFrame:
    """Replies of both rounds. send(shape, buckets) -> f(key, texts, replies); answer(key, messages) tells sources with kind 1."""
    buckets = shuffle_width(texts.sparkSession)
    first = texts.groupBy("block").applyInArrow(send_anchors(shape, buckets), MESSAGE).groupBy("bucket").applyInArrow(answer_anchors, REPLY)
    runs = texts.groupBy("block").cogroup(first.groupBy("block")).applyInArrow(send(shape, buckets), MESSAGE)
    return first.unionByName(runs.groupBy("bucket").applyInArrow(answer, REPLY))


def spans_sql(width: int) -> str:
    """CTEs over d(doc_id, n) and g(doc_id, p, k), k the window at p: s(doc_id, a, b) are the maximal removed runs, t(doc_id, a, b) what stays between them."""
    return f"""
f AS (SELECT k, min(doc_id) AS m FROM g GROUP BY k),
w AS (SELECT doc_id, p, lag(p) OVER (PARTITION BY doc_id ORDER BY p) AS q FROM g JOIN f USING (k) WHERE doc_id > m),
i AS (SELECT doc_id, p, sum((q IS NULL OR p > q + {width})::INT) OVER (PARTITION BY doc_id ORDER BY p) AS island FROM w),
s AS (SELECT doc_id, min(p) AS a, max(p) + {width} AS b FROM i GROUP BY doc_id, island),
t AS (SELECT doc_id, coalesce(lag(b) OVER o, 0) AS a, a AS b FROM s WINDOW o AS (PARTITION BY doc_id ORDER BY a)
      UNION ALL SELECT d.doc_id, coalesce(max(s.b), 0), min(d.n) FROM d LEFT JOIN s USING (doc_id) GROUP BY d.doc_id),
c AS (SELECT doc_id, count(*)::BIGINT AS n_spans, sum(b - a)::BIGINT AS n_removed FROM s GROUP BY doc_id)"""
