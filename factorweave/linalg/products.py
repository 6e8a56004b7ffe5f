"""Distributed products: matricised tensor times Khatri-Rao, Gram matrices, inner products."""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.factors import row_arrays, wide

#: bytes of factor rows up to which a mode is broadcast; sizes are checked, not assumed
BROADCAST_BYTES = 64 << 20
#: grid parts of each large mode in the `cells` strategy
PARTS = 8


def factor_columns(n: int, rank: int) -> list[str]:
    return [f"m{n}_{k}" for k in range(rank)]


def sums(rank: int, value: str = "p") -> list:
    return [F.sum(f"{value}{k}").alias(f"{value}{k}") for k in range(rank)]


def mttkrp(cells: DataFrame, factors: Mapping[int, DataFrame], mode: int, rank: int, order: int, by: Sequence[str] = (), strategy: str = "auto", sizes: Mapping[int, int] | None = None) -> DataFrame:
    """(by.., idx, p0..): for each index of `mode` the sum over its cells of v times the other modes' rows.

    factors: mode -> (by.., idx, f0..). strategy: broadcast (all others), shuffle (joins on the large
    ones), fiber (sum over fibres before each wide join), cells (send factor rows to grid cells, the
    tensor stays), auto (broadcast what a checked size allows, then fibers).
    sizes: rows of each factor, for the check; without them auto leaves the choice to Spark.
    """
    others = [m for m in range(order) if m != mode]
    small = lambda m: sizes is not None and sizes.get(m, 1 << 60) * rank * 8 <= BROADCAST_BYTES
    if strategy == "cells":
        return by_cells(cells, factors, mode, rank, others, by)
    others.sort(key=lambda m: (sizes or {}).get(m, m))
    out = cells.select(*by, *(f"i{n}" for n in range(order)), "v")
    seen = False
    for at, m in enumerate(others):
        right = factors[m].select(*by, F.col("idx").alias(f"i{m}"), *(F.col(f"f{k}").alias(f"g{k}") for k in range(rank)))
        if strategy == "broadcast" or strategy in ("auto", "fiber") and small(m):
            right = F.broadcast(right)
        elif strategy == "fiber" and at:
            rest = [f"i{x}" for x in (mode, *others[at:])]
            out = out.groupBy(*by, *rest).agg(*sums(rank))
        left = out.columns
        out = out.join(right, [*by, f"i{m}"])
        keep = [c for c in left if c != f"i{m}" and c != "v" and not (c[0] == "p" and c[1:].isdigit())]
        out = out.select(*keep, *((F.col(f"p{k}" if seen else "v") * F.col(f"g{k}")).alias(f"p{k}") for k in range(rank)))
        seen = True
    return out.groupBy(*by, F.col(f"i{mode}").alias("idx")).agg(*sums(rank))


def by_cells(cells: DataFrame, factors: Mapping[int, DataFrame], mode: int, rank: int, others: list[int], by: Sequence[str]) -> DataFrame:
    """Every non-zero has a grid cell; a factor row goes to the cells of its part only, and partial sums leave a cell."""
    parts = [F.pmod(F.xxhash64(f"i{m}"), F.lit(PARTS)).cast("int") for m in others]
    code = parts[0]
    for p in parts[1:]:
        code = code * PARTS + p
    out = cells.withColumn("g", code.cast("long"))
    total = PARTS ** len(others)
    for at, m in enumerate(others):
        step = PARTS ** (len(others) - 1 - at)
        own = F.pmod(F.xxhash64("idx"), F.lit(PARTS)).cast("long")
        cell = F.explode(F.filter(F.sequence(F.lit(0).cast("long"), F.lit(total - 1).cast("long")), lambda c: F.pmod(F.floor(c / step), F.lit(PARTS)) == F.col("own")))
        right = factors[m].withColumn("own", own).withColumn("g", cell).select(*by, "g", F.col("idx").alias(f"i{m}"), *(F.col(f"f{k}").alias(f"m{m}_{k}") for k in range(rank)))
        out = out.join(right, [*by, "g", f"i{m}"])
    terms = [F.col("v") for _ in range(rank)]
    for m in others:
        terms = [t * F.col(f"m{m}_{k}") for k, t in enumerate(terms)]
    out = out.select(*by, "g", F.col(f"i{mode}").alias("idx"), *(t.alias(f"p{k}") for k, t in enumerate(terms)))
    return out.groupBy(*by, "g", "idx").agg(*sums(rank)).groupBy(*by, "idx").agg(*sums(rank))


def gram_rows(rows: DataFrame, rank: int, by: Sequence[str]) -> DataFrame:
    """SQL form: (by.., g{i}_{j} for i <= j) of f0.. columns."""
    return rows.groupBy(*by).agg(*(F.sum(F.col(f"f{i}") * F.col(f"f{j}")).alias(f"g{i}_{j}") for i in range(rank) for j in range(i, rank)))


def grams(rows: DataFrame, rank: int, by: Sequence[str]) -> dict:
    """{key: r x r} on the driver; r(r+1)/2 numbers a key."""
    out = {}
    for x in gram_rows(rows, rank, by).collect():
        g = np.empty((rank, rank))
        for i in range(rank):
            for j in range(i, rank):
                g[i, j] = g[j, i] = x[f"g{i}_{j}"]
        key = tuple(x[b] for b in by)
        out[key if len(by) > 1 else key[0]] = g
    return out


def cross_grams(rows: DataFrame, by: Sequence[str], left: str, right: str, ranks: tuple[int, int]) -> dict:
    """{key: left' right} of two array columns, null rows counting nothing: partial products by BLAS in Arrow batches, summed by Spark."""
    by = list(by)

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        acc: dict = {}
        for b in batches:
            b = pa.Table.from_batches([b])
            b = b.filter(pc.and_kleene(pc.is_valid(b["l_"]), pc.is_valid(b["r_"])))
            if not b.num_rows:
                continue
            x, y = row_arrays(b["l_"].combine_chunks(), ranks[0]), row_arrays(b["r_"].combine_chunks(), ranks[1])
            code = np.zeros(b.num_rows, np.int64)
            for c in by:
                e = b[c].combine_chunks().dictionary_encode()
                code = code * len(e.dictionary) + e.indices.to_numpy()
            for n in np.unique(code):
                i = np.flatnonzero(code == n)
                k = tuple(b[c][int(i[0])].as_py() for c in by)
                acc[k] = acc.get(k, 0) + x[i].T @ y[i]
        if acc:
            out = [(*k, p, float(v)) for k, g in acc.items() for p, v in enumerate(g.ravel())]
            cols = list(zip(*out))
            yield pa.record_batch([pa.array([str(v) for v in c], pa.string()) for c in cols[:-2]] + [pa.array(cols[-2], pa.int32()), pa.array(cols[-1], pa.float64())], [*by, "p", "s"])

    schema = ", ".join(f"{c} string" for c in by) + ", p int, s double"
    total = rows.select(*by, F.col(left).alias("l_"), F.col(right).alias("r_")).mapInArrow(f, schema).groupBy(*by, "p").agg(F.sum("s").alias("s"))
    out: dict = {}
    for x in total.collect():
        key = tuple(x[c] for c in by)
        out.setdefault(key if len(by) > 1 else key[0], np.zeros(ranks)).ravel()[x["p"]] = x["s"]
    return out


def pseudo_inverse(w: np.ndarray, cut: float = 1e-12) -> np.ndarray:
    return np.linalg.pinv(w, rcond=cut, hermitian=True)


def hadamard(ms: Sequence[np.ndarray]) -> np.ndarray:
    out = np.array(ms[0], float)
    for m in ms[1:]:
        out = out * m
    return out


def predicted(coords: DataFrame, factors: DataFrame, weights: np.ndarray, order: int, name: str = "x") -> DataFrame:
    """Model values at coordinates; a coordinate outside the model has 0."""
    rank, out = len(weights), coords
    for n in range(order):
        rows = wide(factors.filter(F.col("mode") == n).select("idx", "row"), rank, f"m{n}_").withColumnRenamed("idx", f"i{n}")
        out = out.join(rows, f"i{n}", "left")
    total = F.lit(0.0)
    for k in range(rank):
        term = F.lit(float(weights[k]))
        for n in range(order):
            term = term * F.coalesce(f"m{n}_{k}", F.lit(0.0))
        total = total + term
    return out.select(*coords.columns, total.alias(name))


def recompose(factors: DataFrame, weights: np.ndarray, sizes: Sequence[int], min_value: float = 0.0, most: int = 10**8, name: str = "x") -> DataFrame:
    """All cells (i0.., x) of a model over the box 0 <= i_n < sizes[n] whose absolute value is at least min_value; boxes of over `most` cells raise."""
    total = 1
    for s in sizes:
        total *= int(s)
    if total > most:
        raise ValueError(f"{total} cells: a box of at most {most} can be recomposed")
    coords, step = factors.sparkSession.range(total), 1
    for n in reversed(range(len(sizes))):
        coords, step = coords.withColumn(f"i{n}", F.pmod(F.floor(F.col("id") / step), F.lit(int(sizes[n]))).cast("long")), step * int(sizes[n])
    return predicted(coords.drop("id").select(*(f"i{n}" for n in range(len(sizes)))), factors, weights, len(sizes), name).filter(F.abs(name) >= min_value)


def top_cells(factors: DataFrame, weights: np.ndarray, sizes: Sequence[int], k: int) -> DataFrame:
    """The k cells of the box with the largest values, ties by coordinates."""
    return recompose(factors, weights, sizes).orderBy(F.desc("x"), *(f"i{n}" for n in range(len(sizes)))).limit(k)


def inner(cells: DataFrame, factors: DataFrame, weights: np.ndarray, order: int) -> float:
    """<tensor, model> over the non-zeros."""
    row = predicted(cells, factors, weights, order).agg(F.sum(F.col("v") * F.col("x"))).first()
    return float(row[0] or 0.0)


def model_norm2(mode_grams: Sequence[np.ndarray], weights: np.ndarray) -> float:
    return float(weights @ hadamard(mode_grams) @ weights)
