"""Substring dedup over words by de Bruijn compaction.

Windows of 13 words are the edges of a graph whose nodes are the 12-word grams they begin and end
with. Blocks of texts first sort out the runs of windows whose 7-word anchor occurs nowhere else
(`windows`); the others go to buckets as sequences of nodes, and a bucket tells the source of each
edge: the smallest document and place it starts at. From there on the unit is a stretch:

* edges at their sources make the graph. Degrees of nodes are Spark aggregates over distinct edges;
  stretches are cut at branching nodes, and the segments that meet at a nonbranching node compact to
  paths by joins on nodes and pointer doubling;
* a document's span is a stretch of edges whose sources follow each other in one earlier document.
  Each distinct span is looked up at its source's coordinates: its edges must lie on paths, and the
  words there are digested (128 bits). A copy loses its words only if its own words have that digest.

So hashes choose what is compared, and no word goes whose text wasn't found at its source.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import MIX_1, STEP, WORD_PATTERN, U, mix, read, settle, shuffle_width
from .windows import CHUNK, MESSAGE, NO_DOC, REPLY, Block, Shape, bucket_of, chained, deal_blocks, framed, heads_of, parts, rows_table, source_runs, spans_sql, spread, told, unframed

SCHEMA = "doc_id long, n_words long, n_removed long, n_spans long, kept_sha256 string, kept string"
#: kind 0: edges at their source, as nodes; kind 1: a span of copies of edges at (sblock, srow, sstart)
STRETCH = "kind int, block int, row int, doc_id long, start int, n int, sblock int, srow int, sstart int, nodes array<long>"
FOUND = "block int, sblock int, srow int, sstart int, n int, digest binary"
#: segments a task of the pointer doubling takes
SEGMENTS = 200_000
RUN = (np.uint8, np.int64, np.int32, np.int32, np.uint8, U)  # windows; document, row and place of the first copy; whether other documents have it; nodes
SOURCE = (np.uint8, np.int64, np.int32, np.int32, np.int32)  # windows; document, block, row and place of their source


def nodes_of(words: np.ndarray, size: int) -> np.ndarray:
    """Identifiers of all grams of `size` words."""
    out = [chained(words[s : s + CHUNK + size - 1], size, 29) for s in range(0, len(words) - size + 1, CHUNK)]
    return np.concatenate(out) if out else np.zeros(0, U)


class Entries:
    """A block's distinct runs by bucket: `of` says which entry each occurrence is, `first` one occurrence of each, in its smallest document."""

    def __init__(self, b: Block, replies: pa.Table, buckets: int):
        self.runs, hot = b.repeated(replies, buckets)
        words, _ = b.sequence
        self.nodes = nodes_of(words, b.shape.width - 1)
        r = self.runs
        key = mix(mix(self.nodes[r.at] * STEP + r.count.astype(U)) + self.nodes[r.at + r.count] * MIX_1) if len(r.row) else np.zeros(0, U)
        bucket = bucket_of(np.where(hot, key, r.anchor), buckets)
        order = np.lexsort((r.at, key, bucket))
        heads = heads_of(key[order], bucket[order]) if len(order) else np.zeros(0, bool)
        self.of = np.empty(len(order), np.int64)
        self.of[order] = np.cumsum(heads) - 1
        at = np.flatnonzero(heads)
        last = order[np.append(at[1:], len(order)) - 1] if len(at) else at
        self.first, self.bucket = order[at], bucket[order[at]]
        self.several = b.ids[r.row[last]] != b.ids[r.row[self.first]]


def send_nodes(shape: Shape, buckets: int):
    def f(key, texts, replies):
        b = Block.of(key[0].as_py(), texts["blob"], shape)
        e = Entries(b, replies, buckets)
        r, (_, bounds) = e.runs.take(e.first), b.sequence
        rows = []
        for i, s in parts(e.bucket):
            nodes = e.nodes[spread(r.at[s], r.count[s] + 1)]
            rows.append((i, b.number, framed(r.count[s].astype(np.uint8), b.ids[r.row[s]], r.row[s].astype(np.int32), (r.at[s] - bounds[r.row[s]]).astype(np.int32), e.several[s].astype(np.uint8), nodes)))
        return rows_table(rows, MESSAGE)

    return f


def answer_sources(key, table):
    """The smallest (document, block, row, place) of every edge that occurs in several documents, by stretches of a run."""
    numbers = table["block"].to_pylist()
    blobs = [unframed(x.as_py(), RUN) for x in table["blob"]]
    count, doc, row, place, several, nodes = (np.concatenate(x) for x in zip(*blobs))
    origin = np.repeat(np.arange(len(blobs)), [len(x[0]) for x in blobs])
    count = count.astype(np.int64)
    entry = np.repeat(np.arange(len(count)), count)
    first = np.cumsum(count + 1) - (count + 1)
    at = spread(first, count)
    u, v = nodes[at], nodes[at + 1]
    d, b, r, p = doc[entry], np.array(numbers, np.int32)[origin][entry], row[entry], place[entry] + (at - first[entry]).astype(np.int32)
    order = np.lexsort((p, r, b, d, v, u))
    heads = heads_of(u[order], v[order])
    group = np.cumsum(heads) - 1
    cut = np.flatnonzero(heads)
    ends = np.append(cut[1:], len(order)) - 1
    repeated = np.logical_or.reduceat(several[entry][order] > 0, cut) | (d[order][cut] != d[order][ends])
    source = np.empty(len(order), np.int64)
    source[order] = order[cut][group]
    fine = np.empty(len(order), bool)
    fine[order] = repeated[group]
    sd, sb, sr, sp = np.where(fine, d[source], NO_DOC), np.where(fine, b[source], 0), np.where(fine, r[source], 0), np.where(fine, p[source], 0)
    heads = heads_of(entry, sd, sb, sr, np.where(fine, sp - (at - first[entry]), 0))
    cut = np.flatnonzero(heads)
    size = np.diff(np.append(cut, len(heads))).astype(np.uint8)
    ends = np.searchsorted(origin[entry[cut]], np.arange(len(blobs) + 1))
    rows = []
    for i, number in enumerate(numbers):
        s = cut[ends[i] : ends[i + 1]]
        rows.append((number, key[0].as_py(), 1, framed(size[ends[i] : ends[i + 1]], sd[s], sb[s].astype(np.int32), sr[s].astype(np.int32), sp[s].astype(np.int32))))
    return rows_table(rows, REPLY)


def stretches(shape: Shape, buckets: int):
    """A block's stretches: of edges at their source, and distinct spans of copies."""

    def f(key, texts, replies):
        b = Block.of(key[0].as_py(), texts["blob"], shape)
        e = Entries(b, replies, buckets)
        r, (words, bounds) = e.runs, b.sequence
        answers = [unframed(x, SOURCE) for x in told(replies, 1)]
        if not answers:
            return rows_table([], STRETCH)
        size, doc, block, row, place = (np.concatenate(x) for x in zip(*answers))
        size = size.astype(np.int64)
        place = spread(place.astype(np.int64), size)
        doc, block, row = (np.repeat(x, size) for x in (doc, block, row))
        count = r.count[e.first]
        window = spread((np.cumsum(count) - count)[e.of], r.count)  # of the answers, for every occurrence
        at, own = spread(r.at, r.count), np.repeat(r.row, r.count)
        order = np.argsort(at)
        window, at, own = window[order], at[order], own[order]
        sd, sb, sr, sp = doc[window], block[window], row[window], place[window]
        here = at - bounds[own]
        source = (sb == b.number) & (sr == own) & (sp == here) & (sd != NO_DOC)
        rows = []
        i = np.flatnonzero(source)
        for s, z in zip(*ends_of(heads_of(at[i] - np.arange(len(i)), own[i]))):
            j, n = i[s], int(z - s)
            rows.append((0, b.number, int(own[j]), int(b.ids[own[j]]), int(here[j]), n, None, None, None, e.nodes[at[j] : at[j] + n + 1].view(np.int64)))
        i = np.flatnonzero(sd < b.ids[own])
        for s, z in zip(*ends_of(heads_of(at[i] - np.arange(len(i)), own[i], sb[i], sr[i], sp[i] - here[i]))):
            j = i[s]
            rows.append((1, b.number, int(own[j]), None, int(here[j]), int(z - s), int(sb[j]), int(sr[j]), int(sp[j]), None))
        return rows_table(rows, STRETCH)

    return f


def ends_of(heads: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.flatnonzero(heads)
    return at, np.append(at[1:], len(heads)) if len(at) else at


def segments(pieces: DataFrame) -> DataFrame:
    """Stretches cut at branching nodes: (id, block, row, doc_id, start, n, head, tail).

    An edge is a pair of neighbouring nodes, and every distinct edge is in one stretch only. A node
    branches if several edges enter or leave it."""
    pieces = pieces.withColumn("piece", F.monotonically_increasing_id())
    step = F.transform("nodes", lambda x, i: F.struct(x.alias("node"), i.alias("i"), F.hash(F.get("nodes", i - 1)).alias("before"), F.hash(F.get("nodes", i + 1)).alias("after"), (i == 0).alias("opens"), (i == F.size("nodes") - 1).alias("closes")))
    steps = pieces.select("piece", F.explode(step).alias("s")).select("s.node", "piece", F.col("s.i").alias("i"), F.when(~F.col("s.opens"), F.col("s.before")).alias("before"), F.when(~F.col("s.closes"), F.col("s.after")).alias("after")).repartition("node")
    degrees = steps.groupBy("node").agg(*(f(c).alias(f"{c}_{f.__name__}") for c in ("before", "after") for f in (F.min, F.max)))
    branching = degrees.filter("before_min <> before_max OR after_min <> after_max").select("node")
    cuts = steps.join(branching, "node").groupBy("piece").agg(F.collect_set("i").alias("cuts"))
    bounds = F.array_sort(F.array_union(F.coalesce("cuts", F.array().cast("array<int>")), F.array(F.lit(0), F.size("nodes") - 1)))
    cut = pieces.join(cuts, "piece", "left").withColumn("bounds", bounds)
    pair = F.explode(F.transform(F.slice("bounds", 1, F.size("bounds") - 1), lambda x, i: F.struct(x.alias("a"), F.get("bounds", i + 1).alias("b")))).alias("p")
    out = cut.select("block", "row", "doc_id", "start", "nodes", pair).select("block", "row", "doc_id", (F.col("start") + F.col("p.a")).alias("start"), (F.col("p.b") - F.col("p.a")).alias("n"), F.get("nodes", F.col("p.a")).alias("head"), F.get("nodes", F.col("p.b")).alias("tail"))
    return settle(out.withColumn("id", F.monotonically_increasing_id()))


def doubled(state: DataFrame, *more: Column) -> DataFrame:
    """Every pointer that isn't done moves on to where its target points. more: further columns, made of a row's own and, with a 2, of its target's."""
    there = state.select(F.col("id").alias("key"), *(F.col(c).alias(f"{c}2") for c in state.columns if c not in ("id", "moved")))
    step = state.withColumn("key", F.when(F.col("done"), -1 - F.col("id")).otherwise(F.col("to"))).join(there, "key", "left")
    return step.select("id", F.coalesce("to2", "to").alias("to"), F.coalesce("done2", "done").alias("done"), *more)


def pointers(ids: DataFrame, link: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """Pointer doubling over links (id, to, offset): (rows (id, path, offset), ids on closed paths, if any).

    A pointer that has met a path's start joins with nothing; the others meet each row once. A round
    reaches the next rows of every open path that isn't finished, so the rows left by a round that
    finishes none lie on closed paths."""
    total = ids.count()
    small = -(-total // SEGMENTS) or 1
    state = settle(ids.join(link, "id", "left").select("id", F.coalesce("to", "id").alias("to"), F.col("to").isNull().alias("done"), F.coalesce("offset", F.lit(0)).cast("long").alias("offset")).coalesce(small))
    left, before = state.filter("NOT done").count(), None
    while left and left != before:
        state = settle(doubled(state, (F.col("offset") + F.coalesce("offset2", F.lit(0))).alias("offset")).coalesce(small))
        left, before = state.filter("NOT done").count(), left
    return state.filter("done").select("id", F.col("to").alias("path"), "offset"), state.filter("NOT done").select("id") if left else None


def least_of_closed(link: DataFrame, small: int) -> DataFrame:
    """The smallest id of each closed path, from its links (id, to).

    Once no row's least id moves when its reach doubles, the least is the same all round a path."""
    state = settle(link.select("id", "to", F.lit(False).alias("done"), F.least("id", "to").alias("low"), F.lit(True).alias("moved")).coalesce(small))
    while not state.filter("moved").isEmpty():
        state = settle(doubled(state, F.least("low", "low2").alias("low"), (F.col("low2") < F.col("low")).alias("moved")).coalesce(small))
    return state.filter("id = low").select("id")


def paths_of(ids: DataFrame, link: DataFrame) -> DataFrame:
    """(id, path, offset): the first row of each path and the way from it. A closed path starts at its smallest row."""
    link = settle(link)
    alone = link.filter("id = to").select("id")  # a closed path of one row
    found, closed = pointers(ids, link.join(alone, "id", "left_anti"))
    if closed is None:
        return found
    round_, small = link.join(closed, "id", "left_semi"), -(-closed.count() // SEGMENTS)
    more, _ = pointers(closed, round_.join(least_of_closed(round_, small), "id", "left_anti"))
    return found.unionByName(more)


def compacted(segs: DataFrame) -> DataFrame:
    """Segments with path (the id of its first segment) and offset in it, in edges.

    Where one segment ends and one begins at a node, they are parts of one path. A closed path starts
    at its smallest segment."""
    once = lambda c: segs.groupBy(c).agg(F.count("*").alias("c"), F.min("id").alias("id"), F.min("n").alias("n")).filter("c = 1").drop("c")
    link = once("tail").join(once("head").select(F.col("head").alias("tail"), F.col("id").alias("next")), "tail").select(F.col("next").alias("id"), F.col("id").alias("to"), F.col("n").cast("long").alias("offset"))
    return segs.join(paths_of(segs.select("id"), link), "id")


def looked_up(shape: Shape):
    """Digests of the words of asked spans whose edges lie on paths, for every block that asked."""

    def f(key, texts, asks):
        b, rows = Block.of(key[0].as_py(), texts["blob"], shape), []
        by_row: dict[int, tuple[list, list]] = {}
        for kind, row, start, n, who in zip(*(asks[c].to_pylist() for c in ("kind", "row", "start", "n", "who"))):
            by_row.setdefault(row, ([], []))[kind].append((start, n, who))
        for row, (spans, paths) in by_row.items():
            if not spans:
                continue
            words = b.text(row).split()
            on_path = np.zeros(len(words) + 1, np.int64)
            for start, n, _ in paths:
                on_path[start + 1 : start + n + 1] = 1
            on_path = np.cumsum(on_path)
            for start, n, who in spans:
                if on_path[start + n] - on_path[start] == n:
                    d = digest(words, start, n, shape)
                    rows += [(x, b.number, row, start, n, d) for x in who]
        return rows_table(rows, FOUND)

    return f


def digest(words: list[bytes], start: int, n: int, shape: Shape) -> bytes:
    return hashlib.blake2b(b" ".join(words[start : start + n + shape.width - 1]), digest_size=16).digest()


def finisher(shape: Shape, with_text: bool):
    """spans (row set) and digests at their sources (row null) -> the result's rows."""

    def f(key, texts, told_):
        b, rows = Block.of(key[0].as_py(), texts["blob"], shape), []
        found, spans = {}, {}
        for row, start, n, *source, d in zip(*(told_[c].to_pylist() for c in ("row", "start", "n", "sblock", "srow", "sstart", "digest"))):
            if row is None:
                found[*source, n] = d
            else:
                spans.setdefault(row, []).append((start, n, *source))
        for i in range(len(b.ids)):
            words = b.text(i).split()
            dead = np.zeros(len(words), bool)
            for start, n, *source in spans.get(i, ()):
                if found.get((*source, n)) == digest(words, start, n, shape):
                    dead[start : start + n + shape.width - 1] = True
            kept = b" ".join(words if not dead.any() else [w for w, x in zip(words, dead.tolist()) if not x])
            rows.append((int(b.ids[i]) if b.known[i] else None, len(words), int(dead.sum()), int(dead[:1].sum() + (dead[1:] & ~dead[:-1]).sum()), hashlib.sha256(kept).hexdigest(), kept.decode() if with_text else None))
        return rows_table(rows, SCHEMA)

    return f


def graph(df: DataFrame, shape: Shape, doc_id: str, text: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(texts by block, spans of copies, segments of paths with their sources)."""
    texts = deal_blocks(df, doc_id, text)
    replies = source_runs(texts, shape, send_nodes, answer_sources)
    found = settle(texts.groupBy("block").cogroup(replies.groupBy("block")).applyInArrow(stretches(shape, shuffle_width(df.sparkSession)), STRETCH))
    return texts, found.filter("kind = 1"), compacted(segments(found.filter("kind = 0").select("block", "row", "doc_id", "start", "nodes")))


def repeated_paths(df: DataFrame, width: int = 13, minimiser: int = 7, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Nonbranching paths of repeated windows: path, offset, doc_id, start, n, one row for each segment of a path.

    doc_id and start (a word's number) are the segment's source, the smallest place its n windows start at."""
    return graph(df, Shape(width, minimiser, "word"), doc_id, text)[2].select("path", "offset", "doc_id", "start", "n")


def substring_dedup(df: DataFrame, width: int = 13, minimiser: int = 7, doc_id: str = "doc_id", text: str = "text", with_text: bool = True) -> DataFrame:
    """Remove every word covered by a window of `width` words that also starts in a smaller document.

    Returns doc_id, n_words, n_removed, n_spans (maximal removed runs), kept_sha256, kept (text of
    the kept words joined by one space; null without `with_text`), one row for each input row.
    Null text: no words. Null doc_id: kept as it is, and no source for others. Rows that repeat a
    doc_id: not sources of each other. Texts under `width` words are kept. Other columns are left
    behind, so clashing names don't matter. An empty table gives an empty result.
    """
    shape = Shape(width, minimiser, "word")
    texts, spans, paths = graph(df, shape, doc_id, text)
    wanted = spans.groupBy("sblock", "srow", "sstart", "n").agg(F.collect_set("block").alias("who"))  # at most all blocks
    asks = wanted.select(F.lit(0).alias("kind"), F.col("sblock").alias("block"), F.col("srow").alias("row"), F.col("sstart").alias("start"), "n", "who").unionByName(paths.select(F.lit(1).alias("kind"), "block", "row", "start", "n", F.array().cast("array<int>").alias("who")))
    digests = texts.groupBy("block").cogroup(asks.groupBy("block")).applyInArrow(looked_up(shape), FOUND)
    source = ["sblock", "srow", "sstart"]
    both = spans.select("block", "row", "start", "n", *source, F.lit(None).cast("binary").alias("digest")).unionByName(digests.select("block", F.lit(None).cast("int").alias("row"), F.lit(None).cast("int").alias("start"), "n", *source, "digest"))
    return texts.groupBy("block").cogroup(both.groupBy("block")).applyInArrow(finisher(shape, with_text), SCHEMA)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(read(spark, sf_dir, "documents"), with_text=False).select("doc_id", "n_words", "n_removed", "kept_sha256", "n_spans")


SQL = f"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{WORD_PATTERN}') AS x, len(x)::BIGINT AS n FROM documents),
u AS (SELECT doc_id, x, unnest(range(n - 12)) AS p FROM d WHERE n >= 13),
g AS (SELECT doc_id, p, array_to_string(x[p + 1:p + 13], ' ') AS k FROM u),
{spans_sql(13)},
k AS (SELECT doc_id, string_agg(array_to_string(x[t.a + 1:t.b], ' '), ' ' ORDER BY t.a) FILTER (t.b > t.a) AS kept FROM t JOIN d USING (doc_id) GROUP BY doc_id)
SELECT d.doc_id, d.n AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256, coalesce(n_spans, 0)::BIGINT AS n_spans
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN k USING (doc_id)
"""
