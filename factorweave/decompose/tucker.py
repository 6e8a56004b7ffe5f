"""Tucker by higher-order orthogonal iteration; the core is small and lives on the driver."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io.session import settle
from ..linalg.products import grams
from ..model.factors import hashed, map_rows, wide
from ..model.tensor import CooTensor


@dataclass(frozen=True)
class TuckerModel:
    factors: DataFrame
    core: np.ndarray
    fit: float


def projected(cells: DataFrame, factors: dict[int, DataFrame], keep: int | None, order: int, ranks: tuple[int, ...]) -> DataFrame:
    """(idx, f0..): the unfolding on `keep` of the tensor times the other modes' factors (keep=None: the core, one row)."""
    out, width = cells.withColumn("w", F.array("v")), 1
    for m in range(order):
        if m == keep:
            continue
        rows = factors[m].select(F.col("idx").alias(f"i{m}"), F.col("row").alias("r"))
        out = out.join(rows, f"i{m}").withColumn("w", F.flatten(F.transform("w", lambda a: F.transform("r", lambda b: a * b)))).drop("r")
        width *= ranks[m]
    key = [F.col(f"i{keep}").alias("idx")] if keep is not None else [F.lit(0).cast("long").alias("idx")]
    return out.groupBy(*key).agg(*(F.sum(F.col("w")[k]).alias(f"f{k}") for k in range(width)))


def tucker_hooi(t: CooTensor, ranks: tuple[int, ...], sweeps: int = 5, seed: int = 0) -> TuckerModel:
    """Each update takes the leading left singular vectors of the projected unfolding from its Gram matrix."""
    cells, order = settle(t.cells), t.order
    factors = {}
    for n, c in enumerate(t.coords):
        rows = cells.select(F.col(c).alias("idx")).distinct()
        factors[n] = settle(rows.select(F.lit(n).alias("mode"), "idx", F.array(*(hashed(F.col("idx"), k, n, seed) for k in range(ranks[n]))).alias("row")))
        g = grams(wide(factors[n], ranks[n]), ranks[n], ["mode"])[n]
        factors[n] = settle(map_rows(factors[n], lambda _, g=g: np.linalg.inv(np.linalg.cholesky(g + 1e-12 * np.eye(len(g)))).T, n + 1))
    for _ in range(sweeps):
        for n in range(order):
            width = int(np.prod([ranks[m] for m in range(order) if m != n]))
            y = settle(projected(cells, factors, n, order, ranks))
            values, vectors = np.linalg.eigh(grams(y.withColumn("mode", F.lit(n)), width, ["mode"])[n])
            top = np.argsort(-values)[: ranks[n]]
            basis = vectors[:, top] / np.sqrt(np.maximum(values[top], 1e-300))
            rows = y.select(F.lit(n).alias("mode"), "idx", F.array(*(F.col(f"f{k}") for k in range(width))).alias("row"))
            factors[n] = settle(map_rows(rows, lambda _, b=basis: b, n + 1))
    size = int(np.prod(ranks))
    row = projected(cells, factors, None, order, ranks).first()
    core = np.array([row[f"f{k}"] for k in range(size)]).reshape(ranks)
    n2 = float(cells.agg(F.sum(F.col("v") * F.col("v"))).first()[0])
    whole = factors[0]
    for n in range(1, order):
        whole = whole.unionByName(factors[n])
    return TuckerModel(whole, core, 1 - float(np.sqrt(max(0.0, n2 - (core**2).sum()) / n2)))
