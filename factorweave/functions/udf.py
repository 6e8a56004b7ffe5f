"""SQL and Python functions around tensors: cell values, row maps, Gram aggregates, unfoldings."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, LongType, StructField, StructType

ROW = ArrayType(DoubleType())


def longs(*names: str) -> StructType:
    return StructType([StructField(n, LongType()) for n in names])


def cp_cell(*rows: Column) -> Column:
    """Value of a cell from its modes' rows, in the JVM: the sum over components of their product."""
    out = rows[0]
    for r in rows[1:]:
        out = F.zip_with(out, r, lambda x, y: x * y)
    return F.aggregate(out, F.lit(0.0), lambda s, x: s + x)


def register_sql(spark: SparkSession) -> None:
    """cp_cell(a, b, c) as an SQL function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cp_cell(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, c ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(zip_with(a, b, (x, y) -> x * y), c, (x, y) -> x * y), 0D, (s, x) -> s + x)")
    spark.udtf.register("block_cells", BlockCells)
    spark.udtf.register("unfold", Unfold)


def apply_map(matrix: np.ndarray):
    """Vectorised row @ matrix."""

    @pandas_udf(ROW)
    def f(rows: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(rows.to_numpy()) @ matrix)) if len(rows) else rows

    return f


@pandas_udf(ROW)
def gram(rows: pd.Series) -> np.ndarray:
    """Gram matrix of a group's rows, flattened. A group must fit a task: use linalg.grams for whole modes."""
    m = np.stack(rows.to_numpy())
    return (m.T @ m).ravel()


@udtf(returnType=longs("i0", "i1", "i2"))
class BlockCells:
    """Coordinates of a small box."""

    def eval(self, a: int, b: int, c: int):
        for i in range(a):
            for j in range(b):
                for k in range(c):
                    yield i, j, k


@udtf(returnType=longs("r", "c"))
class Unfold:
    """(row, column) of a cell in an unfolding: mode, coordinates, sizes."""

    def eval(self, mode: int, coords: list, sizes: list):
        column, step = 0, 1
        for n, (i, s) in enumerate(zip(coords, sizes)):
            if n != mode:
                column += i * step
                step *= s
        yield coords[mode], column
