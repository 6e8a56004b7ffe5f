"""Best-fit packing by hierarchical residual merging.

Every input partition tokenises its documents and packs the pieces best-fit (longest first, each
into the fullest sequence that still holds it). Nearly full sequences are final where they stand.
The underfull ones climb a tree: `fan_in` neighbouring groups meet in a task, their underfull
sequences are items for another best-fit round, until one group is left. A group passes at most
`carry` sequences on, its emptiest, so no task's input grows with the data; the rest wait. After the
last round those that wait are packed best-fit over all groups at once: the driver packs the counts
of their sizes (at most `capacity` of them), and a unit finds its sequence by its rank in its size. Units
are whole sequences or their pieces, whichever come out in fewer sequences.
"""

from __future__ import annotations

import sys
import types
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import U, read, settle, shuffle_width, text_buffers, words_of

BINS = "level int, grp long, done boolean, waiting boolean, used int, sequence_id long, items array<struct<doc_id:long,piece:int,start:long,length:int,ids_crc32:long>>"
#: bytes of text tokenised at a time
CHUNK = 1 << 20
#: words a worker remembers
REMEMBER = 1 << 20


class WordIds:
    """Token ids of whole texts from the ids of their words.

    Right for tokenizers whose pre-tokenisation never joins characters across ASCII white space and
    drops that white space, as word_bpe_49k does; every other part of a word goes to the tokenizer.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.forget()
        ids = lambda x: self.tokenizer.encode(x, add_special_tokens=False).ids
        for gap in (" ", "  ", "\n", "\t", "\r\n", "\x0b", "\x0c"):
            if ids(f"{gap}Ab{gap}9c,{gap}") != ids("Ab") + ids("9c,"):
                raise ValueError(f"{path} joins words across white space or keeps it: texts can't be tokenised word by word")

    @classmethod
    def get(cls, path: str) -> WordIds:
        """One for each worker process: it outlives a task."""
        store = sys.modules.setdefault("_factorweave_worker", types.ModuleType("_factorweave_worker"))
        if path not in store.__dict__:
            store.__dict__[path] = cls(path)
        return store.__dict__[path]

    def forget(self) -> None:
        """Known words as flat arrays: sorted hashes, each one's word number, and bytes and ids by number."""
        self.hashes, self.number = np.zeros(0, U), np.zeros(0, np.int64)
        self.byte_at, self.id_at = np.zeros(1, np.int64), np.zeros(1, np.int64)
        self.bytes, self.ids = np.zeros(0, np.uint8), np.zeros(0, np.uint32)

    def learn(self, hashes: np.ndarray, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        """Tokenises new words of distinct, sorted hashes and keeps their bytes and ids."""
        encode = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        data, spans, ids, sizes = raw.tobytes(), list(zip(starts.tolist(), ends.tolist())), array("I"), []
        for i in range(0, len(spans), 5_000):
            for e in encode([data[s:e].decode() for s, e in spans[i : i + 5_000]], add_special_tokens=False):
                ids.extend(own := e.ids)
                sizes.append(len(own))
        at = np.searchsorted(self.hashes, hashes)
        self.number = np.insert(self.number, at, len(self.number) + np.arange(len(hashes)))
        self.hashes = np.insert(self.hashes, at, hashes)
        self.bytes = np.concatenate([self.bytes, raw[spread(starts, ends - starts)]])
        self.ids = np.concatenate([self.ids, np.array(ids, np.uint32)])
        self.byte_at = np.concatenate([self.byte_at, self.byte_at[-1] + np.cumsum(ends - starts)])
        self.id_at = np.concatenate([self.id_at, self.id_at[-1] + np.cumsum(sizes)])

    def numbers(self, hashes: np.ndarray) -> np.ndarray:
        """Numbers of known words, -1 for others."""
        if not len(self.hashes):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.number[at], -1)

    def unlike(self, number: np.ndarray, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> bool:
        """Whether the bytes of any word differ from those of its number."""
        size = ends - starts
        if (self.byte_at[number + 1] - self.byte_at[number] != size).any():
            return True
        return bool((self.bytes[spread(self.byte_at[number], size)] != raw[spread(starts, size)]).any())

    def of(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids, index of each text's first id)."""
        hashes, starts, ends, bounds = words_of(raw, offsets)
        distinct, at, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        starts, ends = starts[at], ends[at]
        number = self.numbers(distinct)
        known = number >= 0
        if len(self.hashes) + int((~known).sum()) > REMEMBER or self.unlike(number[known], raw, starts[known], ends[known]):
            self.forget()
            known[:] = False
        if not known.all():
            self.learn(distinct[~known], raw, starts[~known], ends[~known])
            number = self.numbers(distinct)
        first, size = self.id_at[number], self.id_at[number + 1] - self.id_at[number]
        count = size[inverse]
        return self.ids[spread(first[inverse], count)], np.concatenate([[0], np.cumsum(count)])[bounds]


def spread(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The indices first, first + 1, ... of runs of the given sizes, one run after the other."""
    done = np.cumsum(size)
    return np.arange(done[-1] if len(done) else 0) + np.repeat(first - (done - size), size)


def best_fit(sizes: list[int], capacity: int) -> list[list[int]]:
    """Indices by sequence; longest first, each into the fullest sequence that holds it."""
    room: list[list[int]] = [[] for _ in range(capacity + 1)]
    mask, bins = 0, []
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        s = sizes[i]
        fits = mask >> s
        if fits:
            r = s + (fits & -fits).bit_length() - 1
            b = room[r].pop()
            if not room[r]:
                mask &= ~(1 << r)
            bins[b].append(i)
        else:
            r, b = capacity, len(bins)
            bins.append([i])
        if left := r - s:
            room[left].append(b)
            mask |= 1 << left
    return bins


def packed(items: list[list[tuple]], used: list[int], level: int, group: int, capacity: int, slack: int, carry: int, last: bool) -> pa.RecordBatch:
    bins = best_fit(used, capacity)
    total = [sum(used[i] for i in b) for b in bins]
    open_ = sorted((i for i in range(len(bins)) if total[i] < capacity - slack), key=lambda i: total[i])
    waiting = set(open_ if last else open_[carry:])
    cols = ([level] * len(bins), [group] * len(bins), [True] * len(bins), [i in waiting for i in range(len(bins))], total, [level << 56 | group << 28 | i for i in range(len(bins))], [[dict(zip(("doc_id", "piece", "start", "length", "ids_crc32"), x)) for i in b for x in items[i]] for b in bins])
    for i in open_:
        cols[2][i] = False
    piece = pa.struct([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int32()), ("ids_crc32", pa.int64())])
    return pa.record_batch([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.bool_(), pa.bool_(), pa.int32(), pa.int64(), pa.list_(piece)))], ["level", "grp", "done", "waiting", "used", "sequence_id", "items"])


def tokenise_and_pack(path: str, end_id: int, capacity: int, slack: int, carry: int):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        words = WordIds.get(path)
        pieces: list[tuple] = []
        for batch in batches:
            ids = batch["doc_id"].to_pylist()
            raw, offsets = text_buffers(batch["text"])
            a = 0
            while a < len(ids):
                b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + CHUNK, "right")) - 1)
                tokens, bounds = words.of(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                for i in range(a, b):
                    own = np.append(tokens[bounds[i - a] : bounds[i - a + 1]], np.uint32(end_id)).astype("<u4")
                    for n, s in enumerate(range(0, len(own), capacity)):
                        part = own[s : s + capacity]
                        pieces.append((ids[i], n, s, len(part), zlib.crc32(part.tobytes())))
                a = b
        if pieces:
            pieces.sort(key=lambda x: (-x[3], x[0] is None, x[0] or 0, x[1]))
            yield packed([[x] for x in pieces], [x[3] for x in pieces], 0, TaskContext.get().partitionId(), capacity, slack, carry, False)

    return f


def merge(height: int, capacity: int, slack: int, carry: int, last: bool):
    def f(key, table):
        rows = table.sort_by("sequence_id")
        items = [[(x["doc_id"], x["piece"], x["start"], x["length"], x["ids_crc32"]) for x in r] for r in rows["items"].to_pylist()]
        return pa.Table.from_batches([packed(items, rows["used"].to_pylist(), height, key[0].as_py(), capacity, slack, carry, last)])

    return f


def best_fit_counts(counts: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, int, int]], int]:
    """`best_fit` on counts by size: stretches (size, first rank, ranks, first sequence), and the number of sequences.

    Ranks of a stretch go to sequences that follow each other, one each."""
    room: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]
    mask, out, total = 0, [], 0
    for s in sorted(counts, reverse=True):
        rank, left = 0, counts[s]
        while left:
            fits = mask >> s
            if fits:
                r = s + (fits & -fits).bit_length() - 1
                q, n = room[r].pop()
                if not room[r]:
                    mask &= ~(1 << r)
            else:
                r, q, n = capacity, total, -(-left // (capacity // s))
                total += n
            each = r // s
            full = min(n, left // each)
            some = left - full * each if full < n else 0  # units of one more sequence
            for first, width, units in ((q, full, each), (q + full, 1, some)):
                for _ in range(units if width else 0):
                    out.append((s, rank, width, first))
                    rank += width
            left -= full * each + some
            one = int(some > 0)
            for rest, first, width in ((r - each * s, q, full), (r - some * s, q + full, one), (r, q + full + one, n - full - one)):
                if rest and width:
                    room[rest].append((first, width))
                    mask |= 1 << rest
    return out, total


def pack_waiting(bins: DataFrame, capacity: int, level: int) -> DataFrame:
    """Rows (sequence_id, items) of all bins packed at once."""
    whole = bins.select(F.col("used").alias("size"), F.col("sequence_id").alias("id"), F.lit(0).alias("at"), "items")
    single = bins.select(F.col("sequence_id").alias("id"), F.posexplode("items").alias("at", "x")).select(F.col("x.length").alias("size"), "id", "at", F.array("x").alias("items"))
    plans = [(*best_fit_counts({x["size"]: x["count"] for x in u.groupBy("size").count().collect()}, capacity), u) for u in (whole, single)]  # at most `capacity` rows
    stretches, _, units = min(plans, key=lambda x: x[1])
    table = np.array(sorted(stretches), np.int64).reshape(-1, 4)
    starts, shift = table[:, 0] << 40 | table[:, 1], table[:, 3] - table[:, 1]

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size, rank = batch["size"].to_numpy().astype(np.int64), batch["rank"].to_numpy()
            sequence = rank + shift[np.searchsorted(starts, size << 40 | rank, "right") - 1]
            yield pa.record_batch([pa.array(sequence), batch["size"], batch["id"], batch["at"], batch["items"]], ["sequence", "size", "id", "at", "items"])

    units = units.withColumn("salt", F.pmod(F.xxhash64("id", "at"), F.lit(shuffle_width(bins.sparkSession))))
    before = Window.partitionBy("size").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    base = units.groupBy("size", "salt").count().select("size", "salt", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("base"))
    ranked = units.withColumn("own", F.row_number().over(Window.partitionBy("size", "salt").orderBy("id", "at")) - 1).join(base, ["size", "salt"])
    kind = units.schema["items"].dataType.simpleString()
    dealt = ranked.select("size", (F.col("own") + F.col("base")).cast("long").alias("rank"), "id", "at", "items").mapInArrow(placed, f"sequence long, size int, id long, at int, items {kind}")
    rows = F.sort_array(F.collect_list(F.struct("size", "id", "at", "items")), asc=False)
    return dealt.groupBy("sequence").agg(F.flatten(F.transform(rows, lambda x: x["items"])).alias("items")).select((F.lit(level << 56) + F.col("sequence")).alias("sequence_id"), "items")


def pack_documents(df: DataFrame, tokenizer_path: str | None = None, capacity: int = 4096, end_id: int = 1, doc_id: str = "doc_id", text: str = "text", slack: int = 2, fan_in: int = 8, carry: int = 2000) -> DataFrame:
    """Pack all texts into sequences of at most `capacity` tokens.

    A text's tokens are its ids and `end_id`; only longer ones are cut, into pieces of `capacity`.
    Returns doc_id, piece, start, length, ids_crc32, sequence_id, offset: one row a piece. Null and
    empty texts are the one token `end_id`. Rows that repeat a doc_id are packed each; null doc_ids
    stay null. Ties in length go by doc_id. Other columns are left behind. Empty table: no rows.

    slack: tokens a sequence may lack and still be final; carry: underfull sequences a group passes on; the others wait for the end.
    """
    if tokenizer_path is None:
        from factorweave import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    docs = df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    level = settle(docs.mapInArrow(tokenise_and_pack(tokenizer_path, end_id, capacity, slack, carry), BINS))
    final, waiting = level.filter("done"), level.filter("waiting")
    groups = (level.agg(F.max("grp")).first()[0] or 0) + 1
    n, height = groups, 0
    while n >= 1:
        n, height = -(-n // fan_in), height + 1
        last = n == 1

        level = settle(level.filter("NOT done AND NOT waiting").withColumn("grp", F.floor(F.col("grp") / fan_in)).groupBy("grp").applyInArrow(merge(height, capacity, slack, carry, last), BINS))
        final = final.unionByName(level.filter("done"))
        if last:
            break
        waiting = waiting.unionByName(level.filter("waiting"))
    final, open_ = final.select("sequence_id", "items"), level.filter("waiting")
    final = final.unionByName(open_.select("sequence_id", "items") if waiting.isEmpty() else pack_waiting(waiting.unionByName(open_), capacity, height + 1))
    placed = F.expr("transform(items, (x, i) -> struct(x, aggregate(slice(items, 1, i), 0L, (a, y) -> a + y.length) AS offset))")
    return final.select("sequence_id", F.explode(placed).alias("p")).select("p.x.doc_id", "p.x.piece", "p.x.start", F.col("p.x.length").cast("long").alias("length"), "p.x.ids_crc32", "sequence_id", F.col("p.offset").alias("offset"))


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(read(spark, sf_dir, "documents"))
