"""CP models: factor rows in a DataFrame, weights and r x r algebra on the driver."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROWS = "mode int, idx long, row array<double>"


@dataclass(frozen=True)
class CpModel:
    """factors: (mode int, idx long, row array<double>); weights: one number a component."""

    factors: DataFrame
    weights: np.ndarray
    order: int
    fit: float | None = None
    sweeps: int = 0

    @property
    def rank(self) -> int:
        return len(self.weights)

    def of_mode(self, n: int) -> DataFrame:
        return self.factors.filter(F.col("mode") == n).select("idx", "row")


def hashed(idx: Column, k: int, mode: int, seed: int) -> Column:
    """Deterministic start value in [0, 1): the same on any partitioning and in SQL."""
    return F.pmod(F.lit(7919) * idx + F.lit(104729 * k + 1299709 * mode + seed), F.lit(10007)) / F.lit(10007.0)


def wide(rows: DataFrame, rank: int, prefix: str = "f") -> DataFrame:
    return rows.select(*(c for c in rows.columns if c != "row"), *(F.col("row")[k].alias(f"{prefix}{k}") for k in range(rank)))


def row_arrays(column, rank: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, rank)


def as_list(m: np.ndarray) -> pa.Array:
    m = np.ascontiguousarray(m, float)
    return pa.ListArray.from_arrays(pa.array(np.arange(0, m.size + 1, m.shape[1], dtype=np.int32)), pa.array(m.ravel()))


def map_rows(factors: DataFrame, by_mode: Callable[[int], np.ndarray], order: int) -> DataFrame:
    """row @ matrix of the row's mode, in Arrow batches."""
    matrices = [np.asarray(by_mode(n), float) for n in range(order)]

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            rows, mode = row_arrays(b["row"], matrices[0].shape[0]), b["mode"].to_numpy()
            out = np.empty((len(rows), matrices[0].shape[1]))
            for n in np.unique(mode):
                out[mode == n] = rows[mode == n] @ matrices[n]
            yield pa.record_batch([b["mode"], b["idx"], as_list(out)], ["mode", "idx", "row"])

    return factors.select("mode", "idx", "row").mapInArrow(f, ROWS)


def absorb(model: CpModel, how: str = "even") -> CpModel:
    """Weights into the factors: an equal share for each mode, or all into mode 0 ("mode0")."""
    w = np.maximum(model.weights, 0) ** (1 / model.order)
    share = (lambda n: np.diag(w)) if how == "even" else (lambda n: np.diag(model.weights if n == 0 else np.ones(model.rank)))
    return replace(model, factors=map_rows(model.factors, share, model.order), weights=np.ones(model.rank))


def normalize(model: CpModel) -> CpModel:
    """Unit columns, lengths in the weights."""
    r = model.rank
    sums = model.factors.groupBy("mode").agg(*(F.sum(F.col("row")[k] * F.col("row")[k]).alias(f"s{k}") for k in range(r))).collect()
    norms = {x["mode"]: np.sqrt([x[f"s{k}"] for k in range(r)]) for x in sums}
    inverse = lambda n: np.diag(np.where(norms[n] > 0, 1 / np.where(norms[n] > 0, norms[n], 1), 0))
    weights = model.weights * np.prod([norms[n] for n in range(model.order)], axis=0)
    return replace(model, factors=map_rows(model.factors, inverse, model.order), weights=weights)


def slice_model(model: CpModel, mode: int, predicate: Column) -> CpModel:
    """A selection on a decomposed tensor: the factor rows of the slice."""
    return replace(model, factors=model.factors.filter((F.col("mode") != mode) | predicate), fit=None)


def hash_model(domains: list[DataFrame], rank: int, seed: int = 0) -> CpModel:
    """Factors of the start values; domains: (idx) by mode."""
    parts = [d.select(F.lit(n).alias("mode"), F.col("idx").cast("long").alias("idx"), F.array(*(hashed(F.col("idx"), k, n, seed) for k in range(rank))).alias("row")) for n, d in enumerate(domains)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return CpModel(out, np.ones(rank), len(domains))
