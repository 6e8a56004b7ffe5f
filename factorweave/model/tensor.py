"""Sparse tensors as DataFrames of coordinates."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

AGGREGATES = {"sum": F.sum, "avg": F.avg, "max": F.max, "min": F.min, "count": F.count}


@dataclass(frozen=True)
class CooTensor:
    """One row for each non-zero: i0 .. i{N-1} long, v double; unique on the coordinates."""

    cells: DataFrame
    names: tuple[str, ...]

    @property
    def order(self) -> int:
        return len(self.names)

    @property
    def coords(self) -> list[str]:
        return [f"i{n}" for n in range(self.order)]

    def with_cells(self, cells: DataFrame) -> CooTensor:
        return CooTensor(cells.select(*self.coords, "v"), self.names)

    def mode(self, name: str | int) -> str:
        return f"i{name if isinstance(name, int) else self.names.index(name)}"

    def stats(self) -> tuple[int, list[int]]:
        """(non-zeros, active size of each mode) in one job; a few numbers reach the driver."""
        row = self.cells.agg(F.count("*"), *(F.count_distinct(c) for c in self.coords)).first()
        return row[0], list(row[1:])


def chosen(df: DataFrame, modes: Mapping[str, Column] | Sequence[str]) -> tuple[list[Column], tuple[str, ...]]:
    named = modes if isinstance(modes, Mapping) else {m: F.col(m) for m in modes}
    return [c.cast("long").alias(f"i{n}") for n, c in enumerate(named.values())], tuple(named)


def occurrence_tensor(df: DataFrame, modes: Mapping[str, Column] | Sequence[str]) -> CooTensor:
    """1 where a tuple with these values exists. Rows with a null key are no cells; keys are whole numbers (see `domain.encode` for others)."""
    cols, names = chosen(df, modes)
    return CooTensor(df.select(*cols).dropna().distinct().withColumn("v", F.lit(1.0)), names)


def value_tensor(df: DataFrame, modes: Mapping[str, Column] | Sequence[str], measure: Column | str, agg: str = "sum") -> CooTensor:
    """An aggregate of a measure in every cell that occurs; a cell without any measured value is left out."""
    cols, names = chosen(df, modes)
    keys = [f"i{n}" for n in range(len(names))]
    m = F.col(measure) if isinstance(measure, str) else measure
    cells = df.select(*cols, m.cast("double").alias("m")).dropna(subset=keys).groupBy(*keys).agg(AGGREGATES[agg]("m").cast("double").alias("v"))
    return CooTensor(cells.dropna(), names)


def density(t: CooTensor) -> float:
    n, sizes = t.stats()
    box = 1.0
    for s in sizes:
        box *= s
    return n / box if box else 0.0
