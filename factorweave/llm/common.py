"""Hashing, block layout and result conventions shared by the operators of this subpackage."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

U = np.uint64
#: odd multipliers of the finaliser and of the sequence hash (fixed values)
MIX_1, MIX_2, STEP = U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB), U(0x9E3779B97F4A7C15)
BYTE_CODES = np.random.Generator(np.random.PCG64(20240229)).integers(1, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
#: the bytes that separate words: space and 0x09-0x0D
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: the same word rule for Spark's and DuckDB's regular expressions
WORD_PATTERN = "[^\\x20\\x09-\\x0D]+"
#: narrow rows a checkpoint file holds, and files that the smallest table has
ROWS_A_FILE, FEWEST_FILES = 200_000, 8


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser, elementwise."""
    x = (x ^ (x >> U(30))) * MIX_1
    x = (x ^ (x >> U(27))) * MIX_2
    return x ^ (x >> U(31))


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, set here only where it is unset in local mode (tests)."""
    told = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not told:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        import tempfile

        told = f"file://{tempfile.gettempdir()}/factorweave-checkpoints"
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(told)
    return told


def settle(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Cut the lineage by a reliable checkpoint in the shared folder.

    rows: about how many rows of a few numbers there are. They then go to files of `ROWS_A_FILE`, not to a file for each
    shuffle partition: every file costs the file system a call or more, a local one even a process."""
    shared_dir(df.sparkSession)
    if rows is not None:
        df = df.coalesce(max(FEWEST_FILES, -(-rows // ROWS_A_FILE)))
    return df.checkpoint(eager=True)


def word_count(text: Column) -> Column:
    """Number of words of a text; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def text_buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """An Arrow string column as (bytes, offsets), null as empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays([c.cast(pa.large_string()) for c in column.chunks]) if column.num_chunks else pa.array([], pa.large_string())
    column = pc.fill_null(column.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = column.buffers()[2] if len(column) else None
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def words_of(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes of concatenated texts: (hash, first byte, end byte, index of each text's first word, n+1 long)."""
    n = len(raw)
    if not n:
        z = np.zeros(0, np.int64)
        return np.zeros(0, U), z, z, np.zeros(len(offsets), np.int64)
    gap = IS_SPACE[raw]
    cut = np.zeros(n + 1, bool)
    cut[offsets] = True
    first = ~gap
    first[1:] &= gap[:-1] | cut[1:n]
    starts = np.flatnonzero(first)
    if not len(starts):
        z = np.zeros(0, np.int64)
        return np.zeros(0, U), z, z, np.zeros(len(offsets), np.int64)
    last = ~gap
    last[:-1] &= gap[1:] | cut[1:n]
    ends = np.flatnonzero(last) + 1
    longest = int((ends - starts).max())
    scale = np.multiply.accumulate(np.full(longest, STEP, U))
    in_word = ~gap
    place = np.arange(n, dtype=np.int64)[in_word] - np.repeat(starts, ends - starts)
    parts = BYTE_CODES[raw[in_word]] * scale[place]
    at = np.zeros(len(starts), np.int64)
    np.cumsum((ends - starts)[:-1], out=at[1:])
    hashed = mix(np.add.reduceat(parts, at) + (ends - starts).astype(U))
    return hashed, starts, ends, np.searchsorted(starts, offsets)


def components(edges: DataFrame, rows: int | None = None) -> DataFrame:
    """Connected components of edges (a, b): rows (node, root) with root the smallest node, for all nodes of edges.

    Alternating large-star and small-star rounds: every round is aggregation and equi-joins, edges
    never outnumber the input, and rounds grow with the logarithm of a component's size.
    rows: about how many edges there are at most.
    """
    e = settle(edges.select("a", "b").filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), rows)
    seen = None
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        e = settle(small.filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v"))).filter("u <> v").distinct(), rows)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(now) == seen:
            break
        seen, rows = tuple(now), now[0]
    roots = e.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
