"""Merge-first and grid: the two ways to which factor-first is compared."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..decompose.als import cp_als, cp_als_batched
from ..io.session import settle
from ..linalg.products import cross_grams, hadamard, pseudo_inverse
from ..model.factors import ROWS, CpModel, absorb, as_list, row_arrays
from ..model.tensor import CooTensor
from ..relational.ops import union
from .blocks import block_map, grid_partition


def merge_first(left: CooTensor, right: CooTensor, rank: int = 10, combine: str = "or", **als) -> CpModel:
    """Union of the cells, then one decomposition."""
    return cp_als(union(left, right, combine), rank, **als)


def grid_models(left: CooTensor, right: CooTensor, rank: int = 10, **als) -> dict[str, CpModel]:
    """A decomposition for every block of the partition that has cells, all in one batch."""
    cells = settle(grid_partition(left, right, settle(block_map(left, right))))
    found = sorted(r[0] for r in cells.select("block").distinct().collect())  # 2^(N+1)-1 labels at most
    parts = {b: CooTensor(cells.filter(F.col("block") == b).drop("block"), left.names) for b in found}
    return cp_als_batched(parts, rank, **als)


def grid_blocks(left: CooTensor, right: CooTensor, rank: int = 10, models: dict[str, CpModel] | None = None, max_sweeps: int = 50, tol: float = 1e-5, **als) -> CpModel:
    """The same update rule, but every block brings its own factors; it starts from the block with most energy in each part."""
    models = grid_models(left, right, rank, **als) if models is None else models
    if not models:
        raise ValueError("both sources are empty")
    order, names = left.order, sorted(models)
    rows = None
    for k, b in enumerate(names):
        part = absorb(models[b]).factors.withColumn("src", F.lit(k)).withColumn("block", F.element_at(F.array(*(F.lit(c) for c in b)), F.col("mode") + 1))
        rows = part if rows is None else rows.unionByName(part)
    rows = settle(rows)
    wide_ = settle(rows.groupBy("mode", "idx", "block").agg(*(F.any_value(F.when(F.col("src") == k, F.col("row")), True).alias(f"s{k}") for k in range(len(names)))))
    zero = np.zeros((rank, rank))
    pairs = {}
    for i in range(len(names)):
        for j in range(i, len(names)):
            shared = [n for n in range(order) if names[i][n] == names[j][n]]
            if shared:
                got = cross_grams(wide_.filter(F.col("mode").isin(shared)), ["mode", "block"], f"s{i}", f"s{j}", (rank, rank))
                for n in shared:
                    g = got.get((str(n), names[i][n]), zero)
                    pairs[n, i, j], pairs[n, j, i] = g, g.T
    energy = {k: float(hadamard([pairs[n, k, k] for n in range(order)]).sum()) for k in range(len(names))}
    x = [{k: zero for k in range(len(names))} for _ in range(order)]
    for n in range(order):
        for b in {v[n] for v in names}:
            x[n][max((k for k, v in enumerate(names) if v[n] == b), key=lambda k: energy[k])] = np.eye(rank)

    def given(n: int, k: int) -> np.ndarray:
        return sum((pairs[n, k, j] @ x[n][j] for j, v in enumerate(names) if v[n] == names[k][n]), zero)

    def whole(n: int) -> np.ndarray:
        return sum((x[n][k].T @ given(n, k) for k in range(len(names))), zero)

    last, sweeps = np.inf, 0
    target = sum(energy.values())
    for sweeps in range(1, max_sweeps + 1):
        for n in range(order):
            rest = [m for m in range(order) if m != n]
            inverse = pseudo_inverse(hadamard([whole(m) for m in rest]))
            x[n] = {k: hadamard([given(m, k) for m in rest]) @ inverse for k in range(len(names))}
        now = target - 2 * sum(float(hadamard([given(n, k) for n in range(order)]).sum()) for k in range(len(names))) + float(hadamard([whole(n) for n in range(order)]).sum())
        if tol and last - now <= tol * max(target, 1e-300):
            break
        last = now

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            r, mode, src = row_arrays(b["row"], rank), b["mode"].to_numpy(), b["src"].to_numpy()
            out = np.zeros_like(r)
            for n in range(order):
                for k in range(len(names)):
                    at = (mode == n) & (src == k)
                    out[at] = r[at] @ x[n][k]
            yield pa.record_batch([b["mode"], b["idx"], as_list(out)], ["mode", "idx", "row"])

    images = rows.select("mode", "idx", "row", "src").mapInArrow(f, ROWS)
    total = images.groupBy("mode", "idx").agg(*(F.sum(F.col("row")[k]).alias(f"f{k}") for k in range(rank)))
    return CpModel(settle(total.select("mode", "idx", F.array(*(F.col(f"f{k}") for k in range(rank))).alias("row"))), np.ones(rank), order, None, sweeps)
