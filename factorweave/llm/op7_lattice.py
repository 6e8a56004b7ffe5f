"""Embedding near-dedup by E8 lattice hashing.

A table projects a unit vector on 8 * blocks random orthonormal directions and decodes each eight
coordinates to the nearest point of the scaled E8 lattice; the points together are the cell. A
vector is entered in its own cell and, for each block, in the cell with the second-nearest point
there (the neighbouring cells that are probed). Vectors that share an entry are compared by cosine
in double precision. A pair that shares several entries counts in its smallest one only.

More rows get more blocks, so cells keep about the same number of vectors; the number of tables is
then set from simulated pairs at the threshold, for the wanted recall. Equal vectors are one node
with a count. Large cells are cut into tiles, and every pair of tiles is a task of its own; tasks
return counts of links and local components, never pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import STEP, U, components, mix, read, settle, shuffle_width
from .op8_search import finite_vectors, matrix

PARTS = "node long, links long, root long"
#: vectors of a cell that meet in a task at most (twice: two tiles)
TILE = 1024
#: lengths of vectors that one call takes; more raise
MAX_LENGTHS = 1000


def e8(x: np.ndarray) -> np.ndarray:
    """Nearest points of E8, rows of 8: the better of the nearest in D8 and in D8 + 1/2."""

    def d8(y):
        r = np.rint(y)
        odd = (r.sum(1).astype(np.int64) & 1).astype(bool)
        gap = y - r
        worst = np.abs(gap).argmax(1)
        rows = np.flatnonzero(odd)
        r[rows, worst[rows]] += np.where(gap[rows, worst[rows]] >= 0, 1.0, -1.0)
        return r

    a, b = d8(x), d8(x - 0.5) + 0.5
    return np.where((((x - a) ** 2).sum(1) <= ((x - b) ** 2).sum(1))[:, None], a, b)


def roots() -> np.ndarray:
    """The 240 shortest vectors of E8, by rule."""
    out = []
    for i in range(8):
        for j in range(i):
            for s in (1, -1):
                for t in (1, -1):
                    v = np.zeros(8)
                    v[i], v[j] = s, t
                    out.append(v)
    signs = np.array([[1 if n >> i & 1 else -1 for i in range(8)] for n in range(256)])
    return np.array(out + list(signs[(signs < 0).sum(1) % 2 == 0] / 2.0))


def projections(dim: int, tables: int, blocks: int, seed: int) -> np.ndarray:
    """tables x dim x 8*blocks with orthonormal columns as far as dim allows."""
    rng = np.random.Generator(np.random.PCG64(seed))
    out = []
    for _ in range(tables):
        parts = []
        while sum(p.shape[1] for p in parts) < 8 * blocks:
            parts.append(np.linalg.qr(rng.standard_normal((dim, dim)))[0])
        out.append(np.concatenate(parts, 1)[:, : 8 * blocks])
    return np.array(out)


def entries(unit: np.ndarray, proj: np.ndarray, scale: float) -> np.ndarray:
    """Cell identifiers, rows x (tables * (1 + blocks)): a table's own cell and its neighbours by block."""
    n, (tables, _, width) = len(unit), proj.shape
    blocks, shortest, out = width // 8, roots(), []
    for t in range(tables):
        y = (unit @ proj[t]) / scale
        own, alt = [], []
        for b in range(blocks):
            x = y[:, 8 * b : 8 * b + 8]
            p = e8(x)
            near = p + shortest[((x - p) @ shortest.T).argmax(1)]
            for q, to in ((p, own), (near, alt)):
                codes = np.rint(2 * q).astype(np.int64).astype(U)
                h = np.full(n, U(b + 1))
                for j in range(8):
                    h = mix(h * STEP + codes[:, j])
                to.append(h)
        whole = sum(own) if blocks else np.zeros(n, U)
        salt = mix(np.array([t + 1], U))
        out.append(mix(whole + salt))
        out += [mix(whole - own[b] + alt[b] + salt) for b in range(blocks)]
    return np.stack(out, 1)


def tables_for(dim: int, blocks: int, scale: float, threshold: float, recall: float, seed: int) -> int:
    """Tables that find `recall` of pairs right at the threshold, from simulated pairs."""
    rng = np.random.Generator(np.random.PCG64(seed + 1))
    x = rng.standard_normal((2000, dim))
    x /= np.linalg.norm(x, axis=1)[:, None]
    z = rng.standard_normal((2000, dim))
    z -= (z * x).sum(1)[:, None] * x
    z /= np.maximum(np.linalg.norm(z, axis=1), 1e-300)[:, None]
    y = threshold * x + np.sqrt(1 - threshold**2) * z
    proj = projections(dim, 4, blocks, seed)
    a, b = entries(x, proj, scale), entries(y, proj, scale)
    hit = 0.0
    for t in range(4):
        s = slice(t * (1 + blocks), (t + 1) * (1 + blocks))
        hit += (a[:, s, None] == b[:, None, s]).any((1, 2)).mean() / 4
    return int(np.ceil(np.log(1 - recall) / np.log(1 - min(max(hit, 1e-3), 0.999))))


def compare(threshold: float):
    def f(table):
        cell = table["cell"].to_numpy()
        tile = table["tile"].to_numpy()
        a, b = table["a"].to_numpy(), table["b"].to_numpy()
        node, count = table["node"].to_numpy(), table["copies"].to_numpy()
        unit, own = matrix(table["unit"]), matrix(table["entries"])
        order = np.lexsort((node, b, a, cell))
        heads = np.flatnonzero(np.append(True, np.any([x[order][1:] != x[order][:-1] for x in (cell, a, b)], 0)))
        links = np.zeros(len(node), np.int64)
        root = node.copy()
        for s, e in zip(heads, np.append(heads[1:], len(order))):
            if e - s < 2:
                continue
            i = order[s:e]
            same = a[i[0]] == b[i[0]]
            left, right = (i, i) if same else (i[tile[i] == a[i[0]]], i[tile[i] == b[i[0]]])
            if not len(left) or not len(right):
                continue
            x, y = np.nonzero(unit[left] @ unit[right].T >= threshold)
            if same:
                x, y = x[x < y], y[x < y]
            if not len(x):
                continue
            p, q = left[x], right[y]
            first = np.full(len(p), np.iinfo(np.int64).max)
            for c in range(own.shape[1]):  # the pair's smallest common entry
                shared = (own[q] == own[p, c][:, None]).any(1)
                first[shared] = np.minimum(first[shared], own[p, c][shared])
            mine = first == cell[i[0]]
            np.add.at(links, p[mine], count[q[mine]])
            np.add.at(links, q[mine], count[p[mine]])
            while True:  # smallest node reached through this task's links
                least = np.minimum(root[p], root[q])
                before = root.copy()
                np.minimum.at(root, p, least)
                np.minimum.at(root, q, least)
                if (before == root).all():
                    break
        told = (links > 0) | (root != node)
        return pa.table([pa.array(node[told]), pa.array(links[told]), pa.array(root[told])], names=["node", "links", "root"])

    return f


def near_vectors(df: DataFrame, threshold: float = 0.9, recall: float = 0.97, scale: float = 0.4, cell_rows: int = 100, seed: int = 5, vec_id: str = "vec_id", embedding: str = "embedding") -> DataFrame:
    """Link vectors with cosine >= threshold; returns vec_id, n_links, component_id, kept, one row a vector.

    Null, zero, null-holding or non-finite vectors link with nothing, and vectors of different
    length don't link. Rows that repeat a vec_id are vectors each. A null vec_id links with nothing.
    An empty table gives no rows. scale: lattice scale for unit vectors of 64 components; it follows
    the square root of 64 / length.
    """
    spark = df.sparkSession
    rows = df.select(F.col(vec_id).cast("long").alias("vec_id"))
    # the largest component is scaled out by a power of two, so squares neither overflow nor vanish
    power = F.pow(F.lit(2.0), F.floor(F.log2("most")))
    usable = finite_vectors(df, vec_id, embedding).filter("vec_id IS NOT NULL").withColumn("most", F.array_max(F.transform("v", F.abs))).filter("most > 0")
    usable = usable.withColumn("v", F.when(F.col("most").between(1e-100, 1e100), F.col("v")).otherwise(F.transform("v", lambda x: x / power)))
    usable = usable.withColumn("norm", F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x)))
    usable = usable.withColumn("key", F.sha2(F.concat_ws(",", F.transform("v", lambda x: x.cast("string"))), 256))
    nodes = settle(usable.groupBy("key").agg(F.min("vec_id").alias("node"), F.count("*").alias("copies"), F.first("v").alias("v"), F.first("norm").alias("norm")))
    sizes = {r["n"]: r["count"] for r in nodes.groupBy(F.size("v").alias("n")).count().limit(MAX_LENGTHS + 1).collect()}
    if len(sizes) > MAX_LENGTHS:
        raise ValueError(f"vectors of more than {MAX_LENGTHS} lengths")
    found = []
    for dim, n in sorted(sizes.items()):
        blocks = max(1, min(round(np.log(max(n, 1) / cell_rows) / np.log(8)), 8))
        width = scale * float(np.sqrt(64 / dim))
        tables = tables_for(dim, blocks, width, threshold, recall, seed)
        found.append(links_of(nodes.filter(F.size("v") == dim), dim, tables, blocks, width, threshold, seed))
    if not found:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    parts = found[0]
    for p in found[1:]:
        parts = parts.unionByName(p)
    parts = settle(parts)
    roots_ = components(parts.filter("root <> node").select(F.col("node").alias("a"), F.col("root").alias("b")))
    total = parts.groupBy("node").agg(F.sum("links").alias("links"))
    told = nodes.select("key", "node", "copies").join(total, "node", "left").join(roots_, "node", "left")
    out = usable.select("vec_id", "key").join(told.select("key", "copies", "node", "links", "root"), "key").select("vec_id", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("root", "node").alias("component_id"))
    left = df.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).alias("embedding"))
    fine = F.forall("embedding", lambda x: F.coalesce(~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")), F.lit(False)))
    zero = ~F.exists("embedding", lambda x: x.cast("double") != 0)
    odd = left.filter(F.col("vec_id").isNull() | F.col("embedding").isNull() | ~fine | zero)
    out = out.unionByName(odd.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def links_of(nodes: DataFrame, dim: int, tables: int, blocks: int, width: float, threshold: float, seed: int) -> DataFrame:
    groups = 4 * shuffle_width(nodes.sparkSession)

    def enter(batches):
        proj = projections(dim, tables, blocks, seed)
        for batch in batches:
            t = pa.Table.from_batches([batch])
            unit = matrix(t["v"]) / t["norm"].to_numpy()[:, None]
            cells = entries(unit, proj, width).view(np.int64)
            as_list = lambda m: pa.ListArray.from_arrays(pa.array(np.arange(0, m.size + 1, m.shape[1], dtype=np.int32)), pa.array(m.ravel()))
            yield pa.record_batch([batch["node"], batch["copies"], as_list(unit), as_list(cells)], ["node", "copies", "unit", "entries"])

    entered = settle(nodes.select("node", "copies", "v", "norm").mapInArrow(enter, "node long, copies long, unit array<double>, entries array<long>"))
    cells = entered.select("node", F.explode(F.array_distinct("entries")).alias("cell"))
    several = cells.groupBy("cell").count().filter("count > 1").withColumn("tiles", F.ceil(F.col("count") / TILE).cast("int")).drop("count")
    placed = cells.join(several, "cell").withColumn("tile", F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int"))
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).select("node", "cell", "tile", F.least("tile", "other").alias("a"), F.greatest("tile", "other").alias("b"))
    task = F.pmod(F.xxhash64("cell", "a", "b"), F.lit(groups)).cast("int")
    return pairs.join(entered, "node").withColumn("task", task).groupBy("task").applyInArrow(compare(threshold), PARTS)


def op7_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(read(spark, sf_dir, "embeddings"))


SQL = """
WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
u AS MATERIALIZED (SELECT vec_id, e, sqrt(list_inner_product(e, e)) AS n FROM v WHERE list_inner_product(e, e) > 0),
l AS MATERIALIZED (SELECT a.vec_id AS x, b.vec_id AS y FROM u a JOIN u b ON a.vec_id <> b.vec_id AND list_inner_product(a.e, b.e) >= 0.9 * a.n * b.n),
r AS (SELECT vec_id AS x, vec_id AS y FROM embeddings UNION SELECT r.x, l.y FROM r JOIN l ON r.y = l.x),
c AS (SELECT x, min(y) AS component_id FROM r GROUP BY x),
n AS (SELECT x, count(*) AS n FROM l GROUP BY x)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, component_id, e.vec_id = component_id AS kept
FROM embeddings e JOIN c ON e.vec_id = c.x LEFT JOIN n ON e.vec_id = n.x
"""
