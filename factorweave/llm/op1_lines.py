"""Line dedup by a suffix array over line identifiers, built by distributed prefix doubling.

Every line that isn't blank gets an identifier (two 64-bit hashes), every document is a sequence of
them. Suffixes whose first line occurs nowhere else share nothing; the others are ranked by their
first 1, 2, 4, ... lines until every rank is a suffix's own. A rank is the number of suffixes before
its group, so ranks of all rounds compare: a suffix that got its own leaves the next rounds, and the
last ranks are the places in the suffix array. Lines without a copy, and the ends of documents, sort
last and by where they are. From the ranks of all rounds follows how many lines a suffix has in
common with the one before it in the array (LCP). Places where that falls below a length bound the
LCP intervals of that length; in every interval the first position of the corpus stays, later
copies, not overlapping it, are deleted, and deleted windows merge to the maximal repeated runs.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import WORD_PATTERN, read, settle, word_count

PLACE = ["doc_id", "th", "q"]
#: neighbours in the suffix array that one window runs over; the driver holds a number for each
CHUNK = 1 << 12
SCHEMA = "doc_id long, n_lines long, n_removed long, kept string"


def line_table(docs: DataFrame, min_words: int) -> DataFrame:
    """(doc_id, th, q, i, k1, k2, alone): lines that aren't blank; q counts them, i counts all lines."""
    numbered = F.transform(F.split("text", "\n"), lambda x, i: F.struct(i.alias("i"), x.alias("x")))
    solid = F.filter(numbered, lambda s: F.regexp_like(s["x"], F.lit(WORD_PATTERN)))
    rows = docs.select("doc_id", "th", F.posexplode(solid).alias("q", "l"))
    return rows.select("doc_id", "th", "q", F.col("l.i").alias("i"), F.xxhash64("l.x").alias("k1"), F.xxhash64(F.lit(17), "l.x").alias("k2"), (word_count(F.col("l.x")) >= min_words).alias("alone"))


def fresh(x: np.ndarray, last: int | None) -> tuple[np.ndarray, np.ndarray]:
    """Rows of sorted keys that begin a group of equal keys, and a group of equal first keys. A row whose second key is `last` is a group of its own."""
    new = np.append(True, (x[1:] != x[:-1]).any(1))
    return new if last is None else new | (x[:, 1] == last), np.append(True, x[1:, 0] != x[:-1, 0])


def parts_of(batches: Iterator[pa.RecordBatch], keys: list[str]) -> tuple[pa.Table, np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None:
    """A checkpoint file by `at`: (rows, their keys, number of each range partition in it, its first row, its end)."""
    batches = [x for x in batches if x.num_rows]
    if not batches:
        return None
    rows = pa.Table.from_batches(batches).sort_by("at")
    part = rows["at"].to_numpy() >> 33
    starts = np.flatnonzero(np.append(True, part[1:] != part[:-1]))
    return rows, np.column_stack([rows[k].to_numpy() for k in keys]), part[starts], starts, np.append(starts[1:], len(part))


def ranked(df: DataFrame, keys: list[str], rows: int, last: int | None = None) -> DataFrame:
    """(doc_id, th, q, rank, tied) of df (PLACE, keys): its ranks, `keys[0]`, split by the other keys. tied: another row has the same keys.

    Rows are sorted once, by range; a group's first row is found where the keys change. A few numbers for each range partition
    go over the driver, for groups that go on in the next one, and nothing is dealt out again."""
    order = settle(df.select(*PLACE, *keys).repartitionByRange(*keys, *PLACE).sortWithinPartitions(*keys, *PLACE).withColumn("at", F.monotonically_increasing_id()), rows)

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := parts_of(batches, keys):
            _, x, part, starts, stops = got
            new = fresh(x, last)
            inner = (np.maximum.accumulate(np.where(n, np.arange(len(x)), 0))[stops - 1] - starts for n in new)
            yield pa.record_batch([part, stops - starts, *(np.maximum(i, 0) for i in inner), pa.array(x[starts].tolist(), pa.list_(pa.int64())), pa.array(x[stops - 1].tolist(), pa.list_(pa.int64()))], names)

    names = ["part", "n", "low", "base", "first", "final"]
    before, low, base, final, told = 0, 0, 0, None, []
    for part, n, inner_low, inner_base, first, end in sorted(order.mapInArrow(ends, "part long, n long, low long, base long, first array<long>, final array<long>").collect()):
        if final is None or first != final or first[1] == last:
            low = before
        if final is None or first[0] != final[0]:
            base = before
        told.append((part, before, low, base))
        low, base = (before + i if i else x for i, x in ((inner_low, low), (inner_base, base)))
        before, final = before + n, end
    number, begin, lows, bases = np.array(told, np.int64).reshape(-1, 4).T
    onward = np.append(lows[1:] < begin[1:], False)

    def ranks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := parts_of(batches, keys):
            table, x, part, starts, stops = got
            at = np.searchsorted(number, part)
            place = np.arange(len(x)) + np.repeat(begin[at] - starts, stops - starts)
            found = []
            for new, carried in zip(fresh(x, last), (lows, bases)):
                head = np.where(new, place, 0)
                head[starts] = carried[at]
                found.append(np.maximum.accumulate(head))
            same = found[0] < place
            more = np.append(same[1:], False)
            more[stops - 1] = onward[at]
            table = table.select(PLACE).append_column("rank", pa.array(x[:, 0] + found[0] - found[1])).append_column("tied", pa.array(same | more))
            yield from table.to_batches(10_000)

    return settle(order.mapInArrow(ranks, "doc_id long, th long, q int, rank long, tied boolean"), rows)


def shared_lines(lines: DataFrame) -> DataFrame:
    """Lines that occur at several positions."""
    place = F.struct(*PLACE)
    groups = lines.groupBy("k1", "k2").agg(F.min(place).alias("first"), F.max(place).alias("final")).filter("first < final")
    return settle(lines.join(groups.select("k1", "k2"), ["k1", "k2"]))


def by_line(shared: DataFrame, rows: int) -> DataFrame:
    """(doc_id, th, q, rank, tied): ranks by one line."""
    return ranked(shared.select(*PLACE, F.lit(0).cast("long").alias("rank"), "k1", "k2"), ["rank", "k1", "k2"], rows)


def refined(tied: DataFrame, known: DataFrame, step: int, rows: int, last: int) -> DataFrame:
    """One doubling: the groups of `tied` split by the rank `step` lines later. Suffixes without one get a rank of their own, after the rest.

    known: the present ranks of all suffixes; last: a number above all ranks."""
    later = known.select("doc_id", "th", (F.col("q") - step).alias("q"), F.col("rank").alias("next"))
    pairs = tied.select(*PLACE, "rank").join(later, PLACE, "left").withColumn("next", F.coalesce("next", F.lit(last).cast("long")))
    return ranked(pairs, ["rank", "next"], rows, last)


def doubled(shared: DataFrame, rows: int, depth: int | None = None) -> tuple[list[tuple[int, DataFrame]], DataFrame]:
    """Suffixes (doc_id, th, q, rank) by depth that share their first 1, 2, 4, ... lines with another, and the last rank of every suffix.

    Goes on until all ranks differ, or to `depth`."""
    order, at, left, levels = by_line(shared, rows), 1, [], []
    while True:
        tied = order.filter("tied").select(*PLACE, "rank")
        n = tied.count()
        levels.append((at, tied))
        known = tied
        for x in left:
            known = known.unionByName(x)
        if not n or (depth is not None and at >= depth):
            return levels, known
        order = refined(tied, known, at, n, rows)
        left.append(order.filter("NOT tied").select(*PLACE, "rank"))
        at *= 2


def suffix_ranks(df: DataFrame, depth: int | None = None, doc_id: str = "doc_id", text: str = "text") -> list[tuple[int, DataFrame]]:
    """Groups of suffixes by depth: (depth, (doc_id, th, q, rank) of those that share so many lines with another). Depths are powers of 2."""
    shared = shared_lines(line_table(cleaned(df, doc_id, text).filter("doc_id IS NOT NULL AND text IS NOT NULL"), 0).select(*PLACE, "k1", "k2").distinct())
    return doubled(shared, shared.count(), depth)[0]


def suffix_array(shared: DataFrame, rows: int) -> DataFrame:
    """(doc_id, th, q, rank, lcp): rank is the place in the suffix array, lcp the number of lines in common with the suffix before it.

    A suffix and the one before it are in one group up to the last round in which its rank wasn't its final one; from there
    the ranks of the rounds before that, taken at the end of what is known to be common, tell the rest by halves."""
    levels, order = doubled(shared, rows)
    path = order.select(*PLACE, F.lit(-1).alias("k"), "rank")
    for k, (_, tied) in enumerate(levels):
        path = path.unionByName(tied.select(*PLACE, F.lit(k).alias("k"), "rank"))
    ends = path.groupBy(*PLACE).agg(F.max("rank").alias("rank"), F.collect_list(F.struct("k", F.col("rank").alias("r"))).alias("path"))
    top = F.array_max(F.transform(F.filter("path", lambda x: x["r"] < F.col("rank")), lambda x: x["k"]))
    ends = settle(ends.select(*PLACE, "rank", F.coalesce(top, F.lit(-1)).alias("top")), rows)
    before = ends.select(F.col("doc_id").alias("doc_id2"), F.col("th").alias("th2"), F.col("q").alias("q2"), (F.col("rank") + 1).alias("rank"))
    deep = settle(ends.filter("top > 0").join(before, "rank").withColumn("lcp", F.pow(F.lit(2), "top").cast("int")), rows)
    out = deep.limit(0)
    for k in reversed(range(len(levels) - 1)):
        tied = levels[k][1]
        out = out.unionByName(deep.filter(F.col("top") == k + 1))
        for n in ("", "2"):
            at = tied.select(F.col("doc_id").alias(f"doc_id{n}"), F.col("th").alias(f"th{n}"), F.col("q").alias(f"end{n}"), F.col("rank").alias(f"r{n or 1}"))
            out = out.withColumn(f"end{n}", F.col(f"q{n}") + F.col("lcp")).join(at, [f"doc_id{n}", f"th{n}", f"end{n}"], "left")
        out = settle(out.withColumn("lcp", F.col("lcp") + F.when(F.col("r1") == F.col("r2"), 1 << k).otherwise(0)).select(*deep.columns), rows)  # one plan of all rounds fills the driver
    flat = ends.filter("top < 1").select(*PLACE, "rank", (F.col("top") + 1).alias("lcp"))
    return settle(out.select(*PLACE, "rank", "lcp").unionByName(flat), rows)


def intervals(array: DataFrame, lengths: Sequence[int]) -> DataFrame:
    """`array` with interval_<length>: the first rank of the LCP interval of that length. The last head of each chunk is carried to the next ones."""
    head = {m: F.when(F.col("lcp") < m, F.col("rank")) for m in lengths}
    array = array.withColumn("chunk", F.floor(F.col("rank") / CHUNK))
    carried, held = [], [0] * len(lengths)
    for chunk, *last in sorted(tuple(r) for r in array.groupBy("chunk").agg(*(F.coalesce(F.max(head[m]), F.lit(-1)) for m in lengths)).collect()):
        carried.append((chunk, *held))
        held = [max(x) for x in zip(held, last)]
    told = array.sparkSession.createDataFrame(carried, ", ".join(["chunk long", *(f"held_{m} long" for m in lengths)]))
    run = Window.partitionBy("chunk").orderBy("rank")
    return array.join(F.broadcast(told), "chunk").select(*PLACE, *(F.coalesce(F.max(head[m]).over(run), F.col(f"held_{m}")).alias(f"interval_{m}") for m in lengths))


def later_copies(array: DataFrame, length: int) -> DataFrame:
    """Lines (doc_id, th, q) covered by copies that start after the first one of their interval ends."""
    array = array.select(*PLACE, F.col(f"interval_{length}").alias("interval"))
    place = F.struct(*PLACE)
    firsts = array.groupBy("interval").agg(F.min(place).alias("first"), F.max(place).alias("final")).filter("first < final").drop("final")
    apart = (F.col("doc_id") != F.col("first.doc_id")) | (F.col("th") != F.col("first.th")) | (F.col("q") >= F.col("first.q") + length)
    return array.join(firsts, "interval").filter(apart).select("doc_id", "th", F.explode(F.sequence(F.col("q"), F.col("q") + length - 1)).alias("q"))


def cleaned(df: DataFrame, doc_id: str, text: str, *more: Column) -> DataFrame:
    return df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"), *more).withColumn("th", F.xxhash64("text"))


def without(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        more = [c for c in batch.schema.names if c.startswith("keep_")]
        total, gone, kept = [], [], []
        for text, dead in zip(batch["text"].to_pylist(), batch["dead"].to_pylist()):
            lines = [] if text is None else text.split("\n")
            total.append(len(lines))
            gone.append(len(dead or ()))
            dead = set(dead or ())
            kept.append(None if text is None else "\n".join([x for i, x in enumerate(lines) if i not in dead]) if dead else text)
        yield pa.record_batch([batch["doc_id"], pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string()), *(batch[c] for c in more)], ["doc_id", "n_lines", "n_removed", "kept", *more])


def line_dedup(df: DataFrame, min_lines: int = 2, min_words: int = 10, doc_id: str = "doc_id", text: str = "text", keep: Sequence[str] = ()) -> DataFrame:
    """Delete later copies of repeated runs of lines.

    A run counts if it has `min_lines` lines, blank ones left out, or one line of `min_words` words.
    Its first copy, in the order of doc_id and line, stays; copies that don't overlap it go. Returns
    doc_id, n_lines, n_removed, kept (text): one row for each input row. Blank lines stay. Null
    text: no lines, kept null. Null doc_id: kept whole, and no source. Rows with equal doc_id and
    text are one document. Other columns are left behind, but for those in `keep`, which come along as
    keep_0, keep_1 and so on. An empty table gives no rows.
    """
    docs = cleaned(df, doc_id, text, *(F.col(c).alias(f"keep_{i}") for i, c in enumerate(keep)))
    shared = shared_lines(line_table(docs.select("doc_id", "text", "th").filter("doc_id IS NOT NULL AND text IS NOT NULL"), min_words).distinct())
    rows = shared.count()
    array = settle(intervals(suffix_array(shared, rows), sorted({1, min_lines})), rows)
    dead = later_copies(array, min_lines).withColumn("run", F.lit(True)).unionByName(later_copies(array, 1).withColumn("run", F.lit(min_lines == 1)))
    named = dead.groupBy(*PLACE).agg(F.max("run").alias("run")).join(shared.select(*PLACE, "i", "alone"), PLACE).filter("run OR alone")
    told = named.groupBy("doc_id", "th").agg(F.collect_list("i").alias("dead"))
    more = [f"keep_{i}" for i in range(len(keep))]
    schema = ", ".join([SCHEMA, *(f"{c} {kind}" for c, kind in docs.select(*more).dtypes)]) if more else SCHEMA
    return docs.join(told, ["doc_id", "th"], "left").select("doc_id", "text", "dead", *more).mapInArrow(without, schema)


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup(read(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("kept", F.lit("")), 256).alias("kept_sha256"))


def dedup_sql(table: str) -> str:
    """CTEs l (lines) and gone (doc_id, i) of `table`."""
    return f"""
l0 AS (SELECT doc_id, string_split(text, chr(10)) AS a FROM {table} WHERE text IS NOT NULL),
l AS (SELECT doc_id, unnest(a) AS x, unnest(range(len(a))) AS i FROM l0),
b AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS q FROM l WHERE regexp_matches(x, '{WORD_PATTERN}')),
n AS (SELECT *, lead(x) OVER p AS y, lead(i) OVER p AS j FROM b WINDOW p AS (PARTITION BY doc_id ORDER BY q)),
f AS (SELECT *, first_value(doc_id) OVER s AS sd, first_value(q) OVER s AS sq, first_value(doc_id) OVER t AS td, first_value(q) OVER t AS tq,
        len(regexp_extract_all(x, '{WORD_PATTERN}')) AS words
      FROM n WINDOW s AS (PARTITION BY x ORDER BY doc_id, q), t AS (PARTITION BY x, y ORDER BY doc_id, q)),
gone AS (SELECT doc_id, i FROM f WHERE words >= 10 AND (doc_id, q) <> (sd, sq)
         UNION SELECT doc_id, unnest([i, j]) FROM f WHERE y IS NOT NULL AND (doc_id <> td OR q >= tq + 2))"""


SQL = f"""
WITH {dedup_sql('documents')},
k AS (SELECT l.doc_id, count(*) AS n_lines, count(gone.i) AS n_removed, coalesce(string_agg(x, chr(10) ORDER BY l.i) FILTER (gone.i IS NULL), '') AS kept
      FROM l LEFT JOIN gone ON gone.doc_id = l.doc_id AND gone.i = l.i GROUP BY l.doc_id)
SELECT d.doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM documents d LEFT JOIN k USING (doc_id)
"""
