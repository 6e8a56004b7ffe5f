"""Relational algebra on tensors: each operator is at most one shuffle."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model.tensor import AGGREGATES, CooTensor

COMBINE = {"or": F.max, "sum": F.sum, "and": F.min, "max": F.max}


def select(t: CooTensor, predicate: Column | str) -> CooTensor:
    """A slice or sub-tensor; the predicate is on i0.., v and reaches the scan where it can."""
    return t.with_cells(t.cells.filter(predicate))


def project(t: CooTensor, modes: Sequence[str | int], agg: str = "or") -> CooTensor:
    """Fewer modes: or for occurrence, sum for values."""
    keep = [t.mode(m) for m in modes]
    cells = t.cells.groupBy(*keep).agg(COMBINE[agg]("v").alias("v"))
    return CooTensor(cells.select(*(F.col(c).alias(f"i{n}") for n, c in enumerate(keep)), "v"), tuple(t.names[int(c[1:])] for c in keep))


def join(t: CooTensor, u: CooTensor, on: Sequence[str]) -> CooTensor:
    """Equi-join on shared modes: cells multiply; t's modes, then u's others."""
    rest = [n for n in u.names if n not in on]
    right = u.cells.select(*(F.col(u.mode(n)).alias(f"r_{n}") for n in u.names), F.col("v").alias("w"))
    cells = t.cells.join(right, [F.col(t.mode(n)) == F.col(f"r_{n}") for n in on])
    names = (*t.names, *rest)
    cols = [F.col(c) for c in t.coords] + [F.col(f"r_{n}").alias(f"i{t.order + k}") for k, n in enumerate(rest)]
    return CooTensor(cells.select(*cols, (F.col("v") * F.col("w")).alias("v")), names)


def cross(t: CooTensor, u: CooTensor, most_cells: int = 10_000_000) -> CooTensor:
    """Cartesian product. The result is |t| * |u| cells by definition; more than `most_cells` raise before anything runs."""
    n = t.cells.count() * u.cells.count()
    if n > most_cells:
        raise ValueError(f"the product has {n} cells")
    cells = t.cells.crossJoin(u.cells.select(*(F.col(c).alias(f"i{t.order + k}") for k, c in enumerate(u.coords)), F.col("v").alias("w")))
    return CooTensor(cells.select(*(f"i{n}" for n in range(t.order + u.order)), (F.col("v") * F.col("w")).alias("v")), (*t.names, *u.names))


def union(t: CooTensor, u: CooTensor, combine: str = "or") -> CooTensor:
    return t.with_cells(t.cells.unionByName(u.cells).groupBy(*t.coords).agg(COMBINE[combine]("v").alias("v")))


def intersect(t: CooTensor, u: CooTensor) -> CooTensor:
    right = u.cells.withColumnRenamed("v", "w")
    return t.with_cells(t.cells.join(right, t.coords).withColumn("v", F.least("v", "w")))


def difference(t: CooTensor, u: CooTensor) -> CooTensor:
    return t.with_cells(t.cells.join(u.cells.select(*u.coords), t.coords, "left_anti"))


def marginals(t: CooTensor, agg: str = "sum") -> DataFrame:
    """Projections onto all subsets of modes at once; a mode that is summed over is null."""
    return t.cells.cube(*t.coords).agg(AGGREGATES[agg]("v").alias("v"))
