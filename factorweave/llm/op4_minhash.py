"""Near-dedup by order MinHash with banded alignment.

A text's items are its five-word shingles labelled with their occurrence number. One sketch takes
the `picked` items with the smallest hashes and keeps them in text order, so it is sensitive to
edits and to moves; each of `sketches` hash orders gives one. Texts that share a sketch are
candidates. A candidate pair is aligned: the longest chain of common items that rises in both texts
within the band that the threshold leaves. With m items in the chain the similarity is
m / (n1 + n2 - m), the Jaccard measure for texts in the same order.

Equal texts are one node. In every bucket of a sketch a leader is compared with the rest, and
verified pairs become components. Buckets that still hold several components are finished whole:
the members of the largest component and the others are cut into tiles, and every tile of others
meets every tile of the bucket in a task of its own. The task counts the items that all its pairs
have in common by matrix products, aligns the pairs that have enough of them and are not connected
yet, and returns links that join components. So every pair that shares a sketch is compared or known
to be of one class, and no pair is ever a row.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import MIX_1, STEP, U, components, mix, read, settle, text_buffers, words_of
from .windows import chained

#: bytes of text hashed at a time
CHUNK = 1 << 18
#: pairs of one leader that meet in a task
PAIRS = 500
#: members of a bucket that meet as many others in one task of the finish
TILE = 256
#: columns of a tile's matrix of items at a time
COLUMNS = 1 << 11
#: entries a node's items count for when their checkpoint is laid out
WIDE = 4
#: members up to which a tile's pairs are aligned without counting common items first
FEW = 6
NODES = "doc_id long, h1 long, h2 long, n int, sketch array<long>"


def labelled(words: np.ndarray, bounds: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Occurrence-labelled k-word items of texts, and the index of each text's first; texts of under k words are one item."""
    items, firsts = [], [0]
    grams = chained(words, k, 31) if len(words) >= k else np.zeros(0, U)
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
        if b - a >= k:
            g = grams[a : b - k + 1]
            order = np.argsort(g, kind="stable")
            s = g[order]
            heads = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
            if len(heads) < len(s):
                nth = np.empty(len(s), U)
                nth[order] = (np.arange(len(s)) - np.repeat(heads, np.diff(np.append(heads, len(s))))).astype(U)
                g = mix(g + nth * STEP)
            else:
                g = mix(g)
        elif b > a:
            g = mix(np.array([np.bitwise_xor.reduce(mix(words[a:b] + np.arange(b - a, dtype=U) * STEP))], U))
        else:
            g = np.zeros(0, U)
        items.append(g)
        firsts.append(firsts[-1] + len(g))
    return (np.concatenate(items) if items else np.zeros(0, U)), np.array(firsts)


def sketch_of(items: np.ndarray, factors: np.ndarray, picked: int) -> np.ndarray:
    n, out = len(items), []
    step = max(1, (1 << 18) // max(n, 1))
    for s in range(0, len(factors), step):
        f = factors[s : s + step]
        if n > picked:
            at = np.argpartition(items[None, :] * f[:, None], picked - 1, axis=1)[:, :picked]
            chosen = items[np.sort(at, axis=1)]
        else:
            chosen = np.broadcast_to(items, (len(f), n))
        h = mix(f.copy())
        for j in range(chosen.shape[1]):
            h = mix(h * STEP + chosen[:, j])
        out.append(h)
    return np.concatenate(out)


def factors_of(sketches: int, seed: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(1, 2**63, sketches, dtype=np.uint64) * U(2) + U(1)


def parts_of(batch: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, word hashes, index of each text's first word) by chunks of whole texts."""
    raw, offsets = text_buffers(batch["text"])
    a = 0
    while a < len(batch):
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + CHUNK, "right")) - 1)
        words, _, _, bounds = words_of(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
        yield a, b, words, bounds
        a = b


def sketch_texts(k: int, sketches: int, picked: int, seed: int):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        factors = factors_of(sketches, seed)
        for batch in batches:
            for a, b, words, bounds in parts_of(batch):
                items, first = labelled(words, bounds, k)
                cols = [[], [], [], []]
                for i in range(b - a):
                    w = words[bounds[i] : bounds[i + 1]]
                    n = np.arange(len(w), dtype=U)
                    own = items[first[i] : first[i + 1]]
                    cols[0].append(np.add.reduce(mix(w + n * STEP)) if len(w) else U(0))
                    cols[1].append(np.add.reduce(mix((w ^ MIX_1) - n * MIX_1)) if len(w) else U(0))
                    cols[2].append(len(own))
                    cols[3].append(sketch_of(own, factors, picked).view(np.int64) if len(own) else np.zeros(0, np.int64))
                yield pa.record_batch([batch["doc_id"][a:b], *(pa.array(np.array(c, U).view(np.int64)) for c in cols[:2]), pa.array(cols[2], pa.int32()), pa.array(cols[3], pa.list_(pa.int64()))], ["doc_id", "h1", "h2", "n", "sketch"])

    return f


def items_of(k: int):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, words, bounds in parts_of(batch):
                items, first = labelled(words, bounds, k)
                short = (items >> U(32)).astype(np.uint32)
                yield pa.record_batch([batch["node"][a:b], pa.array([short[i:j].tobytes() for i, j in zip(first[:-1], first[1:])], pa.binary())], ["node", "items"])

    return f


def chain(a: np.ndarray, b: np.ndarray, band: int) -> int:
    """Length of the longest chain of common items rising in both, within the band."""
    order = np.argsort(b, kind="stable")
    at = np.minimum(np.searchsorted(b[order], a), len(b) - 1)
    hit = b[order][at] == a
    x, y = np.flatnonzero(hit), order[at[hit]]
    near = np.abs(x - y) <= band
    y = y[near]
    if len(y) < 2 or (y[1:] > y[:-1]).all():
        return len(y)
    ends: list[int] = []
    for v in y.tolist():
        i = bisect_left(ends, v)
        if i == len(ends):
            ends.append(v)
        else:
            ends[i] = v
    return len(ends)


def similar(a: np.ndarray, b: np.ndarray, threshold: float) -> bool:
    total = len(a) + len(b)
    need = threshold / (1 + threshold) * total - 1e-9
    return bool(total) and min(len(a), len(b)) >= need and chain(a, b, int(total - 2 * need) + 1) >= need


def aligned(threshold: float):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [similar(np.frombuffer(x.as_py(), np.uint32), np.frombuffer(y.as_py(), np.uint32), threshold) for x, y in zip(batch["x"], batch["y"])]
            mask = pa.array(keep, pa.bool_())
            yield pa.record_batch([batch["a"].filter(mask), batch["b"].filter(mask)], ["a", "b"])

    return f


def verified(pairs: DataFrame, items: DataFrame, threshold: float) -> DataFrame:
    """Pairs (a, b) whose texts align; a may be hot: its items are copied once for every PAIRS partners."""
    salts = pairs.groupBy("a").count().select("a", F.ceil(F.col("count") / PAIRS).cast("int").alias("salts"))
    left = salts.join(items, F.col("a") == F.col("node")).select("a", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.col("items").alias("x"))
    dealt = pairs.join(salts, "a").withColumn("salt", F.pmod(F.xxhash64("b"), F.col("salts")).cast("int")).drop("salts")
    both = dealt.join(items.select(F.col("node").alias("b"), F.col("items").alias("y")), "b").join(left, ["a", "salt"])
    return both.select("a", "b", "x", "y").mapInArrow(aligned(threshold), "a long, b long")


def leader_pairs(live: DataFrame, threshold: float, rows: int) -> DataFrame:
    """Distinct pairs (a, b) of a bucket's leader with its members of like length: at most one for each entry.

    A leader has the smallest hash of its node, whatever the bucket, so the buckets of one family tend to share it."""
    leaders = live.groupBy("key").agg(F.min(F.struct(F.xxhash64("node", F.lit(1)).alias("o"), "node", "n")).alias("l"))
    pairs = live.join(leaders, "key").filter(F.col("node") != F.col("l.node")).filter(F.least("n", "l.n") >= threshold * F.greatest("n", "l.n") - 1e-6)
    return settle(pairs.select(F.greatest("node", "l.node").alias("b"), F.least("node", "l.node").alias("a")).distinct(), rows)


def mixed(live: DataFrame, roots: DataFrame, rows: int) -> DataFrame:
    """Entries (key, node, n, root, main) of the buckets that hold several components by roots (node, root); main: in the bucket's largest component."""
    live = live.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    parts = live.groupBy("key", "root").count()
    several = parts.groupBy("key").agg(F.count("*").alias("parts"), F.max(F.struct("count", "root")).alias("top")).filter("parts > 1").select("key", F.col("top.root").alias("top"))
    return settle(live.join(several, "key").withColumn("main", F.col("root") == F.col("top")).drop("top"), rows)


def tiled(entries: DataFrame) -> DataFrame:
    """(key, p, q, tile, node, root): entries by pairs of tiles. Tiles of a bucket's main component have numbers below 0 and don't meet each other."""
    size = entries.groupBy("key").agg(*(F.greatest(F.lit(1), F.ceil(F.count_if(c) / TILE)).cast("int").alias(name) for c, name in ((F.col("main"), "mains"), (~F.col("main"), "others"))))
    placed = entries.join(size, "key").withColumn("h", F.xxhash64("node"))
    own = F.when(F.col("main"), -1 - F.pmod("h", F.col("mains"))).otherwise(F.pmod("h", F.col("others"))).cast("int")
    other = F.explode(F.when(F.col("main"), F.sequence(F.lit(0), F.col("others") - 1)).otherwise(F.sequence(-F.col("mains"), F.col("others") - 1)))
    return placed.withColumn("tile", own).withColumn("other", other).select("key", F.least("tile", "other").alias("p"), F.greatest("tile", "other").alias("q"), "tile", "node", "root")


def common_counts(rows: list[np.ndarray], left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Items that each of the rows `left` has in common with each of the rows `right`."""
    flat = np.concatenate(rows)
    row = np.repeat(np.arange(len(rows)), [len(x) for x in rows])
    order = np.argsort(flat, kind="stable")
    flat, row = flat[order], row[order]
    heads = np.append(True, flat[1:] != flat[:-1])
    column = np.cumsum(heads) - 1
    shared = np.bincount(column)[column] > 1
    row, column = row[shared], column[shared]
    column = np.cumsum(np.append(True, column[1:] != column[:-1])) - 1 if len(column) else column
    out = np.zeros((len(left), len(right)), np.float32)
    for c in range(0, int(column[-1]) + 1 if len(column) else 0, COLUMNS):
        a, b = np.searchsorted(column, (c, c + COLUMNS))
        m = np.zeros((len(rows), min(COLUMNS, int(column[b - 1]) + 1 - c)), np.float32)
        m[row[a:b], column[a:b] - c] = 1
        out += m[left] @ m[right].T
    return out


def tile_links(nodes: list[int], roots: list[int], tiles: list[int], blobs: list[bytes], p: int, q: int, threshold: float) -> list[tuple[int, int]]:
    """Links between components of a pair of tiles; a pair whose components are joined already is not aligned."""
    rows = [np.frombuffer(x, np.uint32) for x in blobs]
    n = np.array([len(x) for x in rows])
    tile = np.array(tiles)
    left, right = np.flatnonzero(tile == p), np.flatnonzero(tile == q)
    if not len(left) or not len(right):
        return []
    _, own = np.unique(np.array(roots, np.int64), return_inverse=True)
    total = n[left][:, None] + n[right][None, :]
    near = (own[left][:, None] != own[right][None, :]) & (np.minimum(n[left][:, None], n[right][None, :]) >= threshold / (1 + threshold) * total - 1e-9)
    if p == q:
        near &= left[:, None] < right[None, :]
    if not near.any():
        return []
    if len(rows) > FEW:
        near &= common_counts(rows, left, right) >= threshold / (1 + threshold) * total - 1e-9
    over = list(range(int(own.max()) + 1))

    def top(i: int) -> int:
        while over[i] != i:
            over[i] = i = over[over[i]]
        return i

    out = []
    for i, j in zip(*np.nonzero(near)):
        x, y = left[i], right[j]
        a, b = top(own[x]), top(own[y])
        if a != b and similar(rows[x], rows[y], threshold):
            over[a] = b
            out.append((nodes[x], nodes[y]))
    return out


def tile_tasks(threshold: float):
    """Rows come by (key, p, q); only those of one pair of tiles are held."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def told() -> list[tuple[int, int]]:
            return tile_links(*(list(x) for x in zip(*held)), now[1], now[2], threshold) if len(held) > 1 else []

        def batch_of(links: list[tuple[int, int]]) -> pa.RecordBatch:
            return pa.record_batch([pa.array(c, pa.int64()) for c in (zip(*links) if links else ([], []))], ["a", "b"])

        for batch in batches:
            links = []
            columns = [batch[c].to_pylist() for c in ("key", "p", "q", "node", "root", "tile")]
            for i, (key, p, q, *row) in enumerate(zip(*columns)):
                if (key, p, q) != now:
                    links += told()
                    now, held = (key, p, q), []
                held.append([*row, batch["items"][i].as_py()])
            yield batch_of(links)
        yield batch_of(told())

    return f


def finished(entries: DataFrame, items: DataFrame, threshold: float) -> DataFrame:
    """Links (a, b) between the components of mixed buckets."""
    dealt = tiled(entries).join(items, "node").repartition("key", "p", "q").sortWithinPartitions("key", "p", "q")
    return dealt.select("key", "p", "q", "node", "root", "tile", "items").mapInArrow(tile_tasks(threshold), "a long, b long")


def near_duplicates(df: DataFrame, doc_id: str = "doc_id", text: str = "text", k: int = 5, threshold: float = 0.8, sketches: int = 32, picked: int = 5, seed: int = 3) -> DataFrame:
    """Classes of near-duplicates: doc_id, class_id (smallest doc_id of the class), kept.

    One row for each input row. Rows that repeat a doc_id are one document. Null and wordless texts
    link with nothing, texts of under k words only with equal ones; a null doc_id has class null and
    is kept. Other columns are left behind. An empty table gives no rows. At similarity 0.8 a pair
    shares no sketch with a probability of about 3 in a million; lower thresholds want more sketches.
    """
    docs = df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    rows = settle(docs.mapInArrow(sketch_texts(k, sketches, picked, seed), NODES))
    known = rows.filter("doc_id IS NOT NULL AND n > 0")
    equal = known.groupBy("h1", "h2").agg(F.min("doc_id").alias("node"))
    copies = known.select("doc_id", "h1", "h2").join(equal, ["h1", "h2"]).select(F.col("doc_id").alias("a"), F.col("node").alias("b")).filter("a <> b")
    heads = known.join(equal, (known.h1 == equal.h1) & (known.h2 == equal.h2) & (known.doc_id == equal.node)).select("node", "n", "sketch")
    entries = heads.select("node", "n", F.explode("sketch").alias("key")).distinct()
    several = entries.groupBy("key").agg(F.min("node").alias("lo"), F.max("node").alias("hi")).filter("lo < hi").select("key")
    live = settle(entries.join(several, "key"), rows.count() * sketches)
    rows_live = live.count()
    items = settle(docs.join(live.select("node").distinct(), F.col("doc_id") == F.col("node")).select("node", "text").mapInArrow(items_of(k), "node long, items binary"), WIDE * rows_live)
    first = verified(leader_pairs(live, threshold, rows_live), items, threshold)
    roots = components(copies.unionByName(first), rows_live)
    links = settle(finished(mixed(live, roots, rows_live), items, threshold).distinct(), rows_live)
    if not links.isEmpty():
        of = lambda name: roots.select(F.col("node").alias(name), F.col("root").alias(f"r{name}"))
        between = links.join(of("a"), "a", "left").join(of("b"), "b", "left")
        over = components(between.select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b")), rows_live).select("node", F.col("root").alias("top"))
        alone = over.join(roots, "node", "left_anti").select("node", F.col("top").alias("root"))
        roots = roots.join(over.withColumnRenamed("node", "root"), "root", "left").select("node", F.coalesce("top", "root").alias("root")).unionByName(alone)
    return rows.select("doc_id").join(roots, F.col("doc_id") == F.col("node"), "left").select("doc_id", F.coalesce("root", "doc_id").alias("class_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("class_id"), F.lit(True)))


def op4_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "documents"))
