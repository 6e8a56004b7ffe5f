"""Exact top-k inner-product search by MaxScore over quantised vectors.

A component is a term, its values over a shard of candidates the term's postings (dense, in
candidate order). Contributions are made non-negative by measuring a value from the shard's
smallest (query weight > 0) or largest (< 0) one, so a term's score bound is |weight| times the
spread of its values. The terms of a query are taken in falling order of bounds; once the bounds of
the rest add up to less than the current k-th score, the terms before are the essential ones: their
postings are traversed, and the others are probed for candidates that are still competitive only.

Queries go against all rows in blocks: candidates are dealt to shards and meet each block of
queries once; the shards' lists are merged in two steps.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import read, settle

HITS = "shard int, query_id long, vec_id long, score long"
#: bound within which float64 sums of integer products are exact
EXACT = 2.0**53


def finite_vectors(df: DataFrame, vec_id: str, embedding: str) -> DataFrame:
    """(vec_id, v array<double>) of rows that are usable: no null, NaN or infinite component, not null."""
    v = F.transform(F.col(embedding), lambda x: x.cast("double"))
    fine = F.forall("v", lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) < float("inf")), F.lit(False)))
    return df.select(F.col(vec_id).cast("long").alias("vec_id"), v.alias("v")).filter(F.col("v").isNotNull() & fine)


def matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = column.combine_chunks()
    width = len(flat[0]) if len(flat) else 0
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), width)


def maxscore(q: np.ndarray, postings: np.ndarray, low: np.ndarray, high: np.ndarray, k: int, own: int = -1) -> tuple[np.ndarray, np.ndarray]:
    """(candidates, scores) that may be among the k best of one query: all with a score >= the k-th best."""
    n = postings.shape[1]
    bound = np.abs(q) * (high - low)
    order = np.argsort(-bound, kind="stable")
    base = float((q * np.where(q > 0, low, high)).sum())
    rest = np.append(np.cumsum(bound[order][::-1])[::-1], 0.0)  # of the terms from here on
    start = min(n, 4 * k + 1)
    sample = q @ postings[:, :start]
    if own >= 0 and own < start:
        sample = np.delete(sample, own)
    theta = np.partition(sample, len(sample) - k)[len(sample) - k] if len(sample) > k else -np.inf
    essential = int(np.searchsorted(-rest, -(theta - base), "left")) if theta > -np.inf else len(order)
    essential = min(len(order), max(essential, 1))
    head = order[:essential]
    partial = q[head] @ postings[head]
    tail = lambda i: float((q[order[i:]] * np.where(q[order[i:]] > 0, low[order[i:]], high[order[i:]])).sum())
    alive = np.arange(n)
    at = essential
    while at < len(order):
        keep = partial + tail(at) + rest[at] >= theta
        alive, partial = alive[keep], partial[keep]
        step = order[at : at + 8]
        partial = partial + q[step] @ postings[step][:, alive]
        at += 8
    keep = (partial >= theta) & (alive != own)
    return alive[keep], partial[keep]


def search(k: int):
    def f(key, rows):
        shard, _ = key
        is_query = rows["is_query"].to_numpy(zero_copy_only=False)
        ids = rows["vec_id"].to_numpy()
        m = matrix(rows["v"])
        qs, cs = np.flatnonzero(is_query), np.flatnonzero(~is_query)
        out: list[list] = [[], [], []]
        if len(qs) and len(cs):
            cand, cid = m[cs], ids[cs]
            o = np.argsort(cid, kind="stable")
            cand, cid = cand[o], cid[o]
            top = float(np.abs(cand).max()) * float(np.abs(m[qs]).max()) * m.shape[1]
            exact = top < EXACT
            postings = np.ascontiguousarray((cand if exact else cand.astype(np.int64)).T)
            low, high = postings.min(1), postings.max(1)
            for i in qs:
                q = m[i] if exact else m[i].astype(np.int64)
                place = int(np.searchsorted(cid, ids[i]))
                own = place if place < len(cid) and cid[place] == ids[i] else -1
                if exact:
                    a, s = maxscore(q, postings, low, high, k, own)
                else:
                    s = q @ postings
                    a = np.flatnonzero(np.arange(len(cid)) != own)
                    s = s[a]
                a = a[cid[a] != ids[i]] if own >= 0 else a
                s = s[: len(a)] if len(s) == len(a) else (q @ postings[:, a])
                best = np.lexsort((cid[a], -s))[:k]
                out[0].append(np.full(len(best), ids[i]))
                out[1].append(cid[a][best])
                out[2].append(s[best].astype(np.int64))
        cols = [np.concatenate(x) if x else np.zeros(0, np.int64) for x in out]
        return pa.table([pa.array(np.full(len(cols[0]), shard.as_py(), np.int32)), *(pa.array(c.astype(np.int64)) for c in cols)], names=["shard", "query_id", "vec_id", "score"])

    return f


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, shard_rows: int = 8192, query_block: int = 4096) -> DataFrame:
    """The k best candidates of each query by inner product, ties to the smaller vec_id; a query's own row is left out.

    vectors, queries: (vec_id long, v array<double> of whole numbers). Vectors of other lengths than
    the query's don't meet it. Returns query_id, rank, vec_id, score; fewer rows where candidates are
    fewer. Rows that repeat a vec_id are candidates each (a query's own identifier never). Null
    vec_ids are left out. Empty tables: no rows.
    """
    v = settle(vectors.filter("vec_id IS NOT NULL").withColumn("is_query", F.lit(False)).unionByName(queries.filter("vec_id IS NOT NULL").withColumn("is_query", F.lit(True))).withColumn("n", F.size("v")).filter("n > 0"))
    counts = v.groupBy("is_query").count().collect()
    n = {r["is_query"]: r["count"] for r in counts}
    shards, blocks = max(1, -(-n.get(False, 0) // shard_rows)), max(1, -(-n.get(True, 0) // query_block))
    place = F.pmod(F.xxhash64("vec_id"), F.when(F.col("is_query"), blocks).otherwise(shards)).cast("int")
    every = lambda m: F.explode(F.sequence(F.lit(0), F.lit(m - 1)))
    q = v.filter("is_query").withColumn("block", place).withColumn("shard", every(shards))
    c = v.filter("NOT is_query").withColumn("shard", place).withColumn("block", every(blocks))
    dealt = q.unionByName(c).withColumn("place", F.struct("block", "n"))
    hits = dealt.groupBy("shard", "place").applyInArrow(search(k), HITS)
    for keys in (["query_id", F.floor(F.col("shard") / 64)], ["query_id"]):
        w = Window.partitionBy(*keys).orderBy(F.desc("score"), "vec_id")
        hits = hits.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    return hits.select("query_id", "rank", "vec_id", "score")


def op8_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = finite_vectors(read(spark, sf_dir, "embeddings"), "vec_id", "embedding").withColumn("v", F.transform("v", lambda x: F.floor(64 * x).cast("double")))
    return top_k(v, v.filter("vec_id % 20 = 0"))


SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e::DOUBLE[], c.e::DOUBLE[])::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 20
"""
