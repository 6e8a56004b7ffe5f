"""Accuracy measures. Nothing here densifies: norms come from Gram matrices."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..linalg.products import grams, inner, model_norm2
from ..model.factors import CpModel, wide
from ..model.tensor import CooTensor


def mode_grams(model: CpModel) -> list[np.ndarray]:
    by = grams(wide(model.factors, model.rank), model.rank, ["mode"])
    return [by.get(n, np.zeros((model.rank, model.rank))) for n in range(model.order)]


def fit_of(tensor_norm2: float, product: float, norm2: float) -> float:
    """1 - |X - M| / |X|."""
    return 1.0 - float(np.sqrt(max(0.0, tensor_norm2 - 2 * product + norm2)) / np.sqrt(tensor_norm2)) if tensor_norm2 > 0 else float("nan")


def fit(t: CooTensor, model: CpModel) -> float:
    n2 = float(t.cells.agg(F.sum(F.col("v") * F.col("v"))).first()[0] or 0.0)
    return fit_of(n2, inner(t.cells, model.factors, model.weights, model.order), model_norm2(mode_grams(model), model.weights))


def relative_drop(reference: float, value: float) -> float:
    return (reference - value) / reference


def time_ratio(runs: DataFrame, by: list[str], of: str = "factor_first", to: str = "merge_first") -> DataFrame:
    """runs: plan, seconds. Seconds of one plan over those of another; smaller is better."""
    mean = lambda plan: F.avg(F.when(F.col("plan") == plan, F.col("seconds")))
    return runs.groupBy(*by).agg(F.try_divide(mean(of), mean(to)).alias("time_ratio"))


def balance(left: CooTensor, right: CooTensor) -> float:
    """Non-zeros of left over those of right."""
    n = right.stats()[0]
    return left.stats()[0] / n if n else float("inf")


def plan_counters(plan: str, order: int, blocks: int | None = None, nnz: tuple[int, int, int] = (0, 0, 0), sweeps: int = 1) -> dict[str, int]:
    """Machine-independent work of a union plan. nnz: cells of left, right and the union; blocks: non-empty blocks of the grid.

    decompositions: intermediate models; cells: non-zeros scanned by all updates; updates: mode updates
    that need a job; rounds: trips of r x r matrices to the driver."""
    made = {"factor_first": 2, "merge_first": 1, "grid_blocks": 2 * (2**order - 1) + 1 if blocks is None else blocks}[plan]
    scanned = nnz[2] if plan == "merge_first" else nnz[0] + nnz[1]
    return {"decompositions": made, "cells": scanned * order * sweeps, "updates": order * sweeps, "rounds": order * sweeps + (plan != "merge_first")}


def success_rate(runs: DataFrame, by: list[str]) -> DataFrame:
    """runs: fit_left, fit_right, choice. Share of runs whose choice has the better fit; equal fits count."""
    right = F.when(F.col("choice") == "left", F.col("fit_left") >= F.col("fit_right")).otherwise(F.col("fit_right") >= F.col("fit_left"))
    return runs.groupBy(*by).agg(F.avg(right.cast("double")).alias("success_rate"), F.avg(F.when(F.col("choice") == "left", F.col("fit_left")).otherwise(F.col("fit_right"))).alias("average_fit"))
