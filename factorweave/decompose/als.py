"""CP by alternating least squares, for several tensors at once."""

from __future__ import annotations

from collections.abc import Iterator, Mapping

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io.session import settle
from ..linalg.products import grams, hadamard, mttkrp, pseudo_inverse
from ..model.factors import CpModel, hashed
from ..model.tensor import CooTensor


def solved(numerators: DataFrame, maps: Mapping[int, np.ndarray], rank: int) -> DataFrame:
    """(t, idx, f0..): each numerator row times its tensor's r x r matrix."""
    cols = [f"p{k}" for k in range(rank)]

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            t = b["t"].to_numpy()
            x = np.column_stack([b[c].to_numpy(zero_copy_only=False) for c in cols])
            for k in np.unique(t):
                x[t == k] = x[t == k] @ maps[int(k)]
            yield pa.record_batch([b["t"], b["idx"], *(pa.array(x[:, k]) for k in range(rank))], ["t", "idx", *(f"f{k}" for k in range(rank))])

    return numerators.select("t", "idx", *cols).mapInArrow(f, "t int, idx long, " + ", ".join(f"f{k} double" for k in range(rank)))


def cp_als_batched(tensors: Mapping[str, CooTensor], rank: int = 10, max_sweeps: int = 50, tol: float = 1e-4, seed: int = 0, strategy: str = "auto") -> dict[str, CpModel]:
    """Decompose all tensors together: every step is one Spark job whatever their number.

    A tensor's number is part of every key. Columns are kept at unit length by scaling the r x r
    matrices, so no pass over the factors is spent on it; the fit follows from the Gram matrices
    (the residual's square is |X|^2 - sum(W * G)). A tensor that gains less than `tol` of fit in a
    sweep leaves the next jobs; tol=0 runs all sweeps. A tensor without cells has no model.
    """
    names = list(tensors)
    if not names:
        return {}
    order = tensors[names[0]].order
    parts = [tensors[n].cells.select(F.lit(t).alias("t"), *tensors[n].coords, "v") for t, n in enumerate(names)]
    cells = parts[0]
    for p in parts[1:]:
        cells = cells.unionByName(p)
    cells = settle(cells)
    stats = cells.groupBy("t").agg(F.sum(F.col("v") * F.col("v")).alias("n2"), *(F.count_distinct(f"i{n}").alias(f"s{n}") for n in range(order))).collect()
    norm2 = {r["t"]: r["n2"] for r in stats if r["n2"]}
    sizes = {n: sum(r[f"s{n}"] for r in stats) for n in range(order)}
    live = sorted(norm2)
    columns = [f"f{k}" for k in range(rank)]
    factors, gram, scale = {}, {}, {}
    for n in range(1, order):
        domain = cells.select("t", F.col(f"i{n}").alias("idx")).distinct()
        factors[n] = domain.select("t", "idx", *(hashed(F.col("idx"), k, n, seed).alias(f"f{k}") for k in range(rank)))
        factors[n] = settle(factors[n])
        gram[n] = grams(factors[n], rank, ["t"])
        scale[n] = {t: lengths(gram[n][t]) for t in live}
    fits = dict.fromkeys(live, -np.inf)
    out: dict[str, CpModel] = {}
    for sweep in range(1, max_sweeps + 1):
        if not live:
            break
        now = {}
        for n in range(order):
            use = cells if len(live) == len(norm2) else cells.filter(F.col("t").isin(live))
            num = mttkrp(use, factors, n, rank, order, ["t"], strategy, sizes)
            others = [m for m in range(order) if m != n]
            unit = {t: hadamard([gram[m][t] / np.outer(scale[m][t], scale[m][t]) for m in others]) for t in live}
            maps = {t: np.diag(1 / np.prod([scale[m][t] for m in others], axis=0)) @ pseudo_inverse(unit[t]) for t in live}
            factors[n] = settle(solved(num, maps, rank))
            gram[n] = grams(factors[n], rank, ["t"])
            scale[n] = {t: lengths(gram[n][t]) for t in live}
            if n == order - 1:
                now = {t: 1 - float(np.sqrt(max(0.0, norm2[t] - (unit[t] * gram[n][t]).sum()) / norm2[t])) for t in live}
        done = [t for t in live if sweep == max_sweeps or abs(now[t] - fits[t]) < tol]
        fits = now
        for t in done:
            rows = [factors[n].filter(F.col("t") == t).select(F.lit(n).alias("mode"), "idx", F.array(*(F.col(c) / float(scale[n][t][k]) for k, c in enumerate(columns))).alias("row")) for n in range(order)]
            model = rows[0]
            for r in rows[1:]:
                model = model.unionByName(r)
            dead = np.diag(gram[order - 1][t]) == 0
            out[names[t]] = CpModel(model, np.where(dead, 0.0, scale[order - 1][t]), order, now[t], sweep)
        live = [t for t in live if t not in done]
    return out


def lengths(g: np.ndarray) -> np.ndarray:
    n = np.sqrt(np.maximum(np.diag(g), 0))
    return np.where(n > 0, n, 1.0)


def cp_als(t: CooTensor, rank: int = 10, max_sweeps: int = 50, tol: float = 1e-4, seed: int = 0, strategy: str = "auto") -> CpModel:
    return cp_als_batched({"t": t}, rank, max_sweeps, tol, seed, strategy)["t"]
