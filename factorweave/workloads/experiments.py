"""The experiments: time and fit of the three union plans, selection measures, balance and overlap sweeps, the three plans of a union-join-decompose query, re-use and parallel decomposition."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..combine import baselines, factor_first, selection
from ..decompose.als import cp_als, cp_als_batched
from ..io.session import settle
from ..joinpush.factor_join import complex_query
from ..measure.fit import fit
from ..model.tensor import CooTensor
from ..relational.ops import join, union
from .fixtures import overlapping_pair, random_pair, settled, tensor, thinned, words

RUNS = "workload string, tensor string, overlap double, plan string, measure string, choice string, reuse boolean, seconds double, fit double, decompositions long"


def timed(f: Callable):
    at = time.perf_counter()
    out = f()
    return out, time.perf_counter() - at


def table_of(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RUNS)


def pair_of(spark: SparkSession, d: str, name: str, degree: float) -> tuple[CooTensor, CooTensor]:
    t = tensor(spark, d, name)
    return settled(overlapping_pair(t.with_cells(settle(t.cells)), degree))


def whole_of(a: CooTensor, b: CooTensor) -> CooTensor:
    w = union(a, b)
    return w.with_cells(settle(w.cells))


def union_plans(spark: SparkSession, d: str, tensors=("T1", "T2", "T4", "T5"), overlaps=(0.1, 0.2, 0.4, 0.6), rank: int = 10, sweeps: int = 10, tol: float = 1e-4) -> DataFrame:
    """W1: factor-first, merge-first and grid; with re-use the sources' models are there already."""
    rows, als = [], {"max_sweeps": sweeps, "tol": tol}
    for name in tensors:
        for o in overlaps:
            a, b = pair_of(spark, d, name, o)
            w = whole_of(a, b)
            m, decompose = timed(lambda: cp_als_batched({"l": a, "r": b}, rank, **als))
            f, merge = timed(lambda: factor_first.factor_first(a, b, rank, m["l"], m["r"]))
            ff = fit(w, f)
            rows += [("W1", name, o, "factor_first", "density", "", r, merge + (0 if r else decompose), ff, 0 if r else 2) for r in (True, False)]
            g, parts = timed(lambda: baselines.grid_models(a, b, rank, **als))
            f, merge = timed(lambda: baselines.grid_blocks(a, b, rank, models=g))
            gf = fit(w, f)
            rows += [("W1", name, o, "grid_blocks", "", "", r, merge + (0 if r else parts), gf, 0 if r else len(g)) for r in (True, False)]
            f, s = timed(lambda: baselines.merge_first(a, b, rank, **als))
            rows += [("W1", name, o, "merge_first", "", "", r, s, f.fit, 1) for r in (True, False)]
    return table_of(spark, rows)


def measure_rows(label: str, name: str, o: float, a: CooTensor, b: CooTensor, rank: int, als: dict) -> list[tuple]:
    """Each measure's time, choice and the fit it leads to; `forced` rows are both sides' fits."""
    m = cp_als_batched({"l": a, "r": b}, rank, **als)
    w = whole_of(a, b)
    fits = {side: fit(w, factor_first.merged(m["l"], m["r"], side)[0]) for side in ("left", "right")}
    rows = [(label, name, o, "factor_first", "forced", side, True, 0.0, f, 0) for side, f in fits.items()]
    for measure in selection.MEASURES:
        (choice, _, _), s = timed(lambda measure=measure: selection.choose_common(a, b, m["l"], m["r"], measure))
        rows.append((label, name, o, "factor_first", measure, choice, True, s, fits[choice], 0))
    return rows


def measures(spark: SparkSession, d: str, tensors=("T1", "T2", "T4", "T5"), overlaps=(0.1, 0.2, 0.4, 0.6), rank: int = 10, sweeps: int = 10) -> DataFrame:
    """W2."""
    return table_of(spark, [x for n in tensors for o in overlaps for x in measure_rows("W2", n, o, *pair_of(spark, d, n, o), rank, {"max_sweeps": sweeps})])


def balance(spark: SparkSession, ratios=(1.0, 2.0, 4.0, 8.0), seeds=range(10), dims=(5000, 5000, 10), rank: int = 10, sweeps: int = 10) -> DataFrame:
    """W3a: the balance of the sources' non-zeros grows, overlap stays at 4 %."""
    return table_of(spark, [x for r in ratios for s in seeds for x in measure_rows("W3a", f"ratio {r:g} seed {s}", 0.04, *settled(random_pair(spark, dims, 1e-4, r, 0.04, s)), rank, {"max_sweeps": sweeps})])


def overlap(spark: SparkSession, overlaps=(0.01, 0.04, 0.16, 0.36), seeds=range(10), dims=(5000, 5000, 10), rank: int = 10, sweeps: int = 10) -> DataFrame:
    """W3b: the overlap grows, the sources stay balanced."""
    return table_of(spark, [x for o in overlaps for s in seeds for x in measure_rows("W3b", f"seed {s}", o, *settled(random_pair(spark, dims, 1e-4, 1.0, o, s)), rank, {"max_sweeps": sweeps})])


def table_balance(spark: SparkSession, d: str, ratios=(1, 2, 4, 8), rank: int = 10, sweeps: int = 10, tensor_name: str = "T1") -> DataFrame:
    """W3a on a tensor of the tables: one side's own cells are thinned."""
    a, b = pair_of(spark, d, tensor_name, 0.2)
    return table_of(spark, [x for r in ratios for x in measure_rows("W3a", f"{tensor_name} ratio {r}", 0.2, *settled((a, thinned(b, r, a.cells))), rank, {"max_sweeps": sweeps})])


def table_overlap(spark: SparkSession, d: str, overlaps=(0.01, 0.04, 0.16, 0.36), rank: int = 10, sweeps: int = 10, tensor_name: str = "T6") -> DataFrame:
    """W3b on a tensor of the tables: the sources share more and more indices of the first mode."""
    return table_of(spark, [x for o in overlaps for x in measure_rows("W3b", tensor_name, o, *pair_of(spark, d, tensor_name, o), rank, {"max_sweeps": sweeps})])


def join_plans(spark: SparkSession, d: str, degree: float = 0.2, rank: int = 10, sweeps: int = 10, tensor_name: str = "T1") -> DataFrame:
    """W4: three plans of Decompose((left union right) join words)."""
    a, b = pair_of(spark, d, tensor_name, degree)
    u = words(spark, d)
    u = u.with_cells(settle(u.cells))
    w = whole_of(a, b)
    target = join(w, u, ["part"])
    target = target.with_cells(settle(target.cells))
    rows = []
    for plan, n in (("merge_join_decompose", 1), ("join_first+factor_first", 2), ("factor_join+factor_first", 3)):
        m, s = timed(lambda plan=plan: complex_query(a, b, u, ["part"], plan, rank, als_sweeps=sweeps))
        rows.append(("W4", tensor_name, degree, plan, "", "", False, s, fit(target, m), n))
    return table_of(spark, rows)


def reuse(spark: SparkSession, d: str, rank: int = 10, sweeps: int = 10) -> DataFrame:
    """W5: one stored source united with three others; the second and later unions don't decompose it again."""
    base, _ = pair_of(spark, d, "T1", 0.2)
    stored, rows = cp_als(base, rank, max_sweeps=sweeps), []
    for o in (0.1, 0.2, 0.4):
        _, b = pair_of(spark, d, "T1", o)
        m, s = timed(lambda b=b: factor_first.factor_first(base, b, rank, left_model=stored, als_sweeps=sweeps))
        rows.append(("W5", "T1", o, "factor_first", "density", "", True, s, fit(whole_of(base, b), m), 1))
    return table_of(spark, rows)


def parallel(spark: SparkSession, d: str, rank: int = 10, sweeps: int = 5) -> DataFrame:
    """W6: two sources in one batch, against one after the other."""
    a, b = pair_of(spark, d, "T1", 0.2)
    m, s = timed(lambda: cp_als_batched({"l": a, "r": b}, rank, sweeps, 0))
    rows = [("W6", "T1", 0.2, "batched", "", "", False, s, m["l"].fit, 2)]
    m, s = timed(lambda: [cp_als(t, rank, sweeps, 0) for t in (a, b)])
    return table_of(spark, [*rows, ("W6", "T1", 0.2, "one by one", "", "", False, s, m[0].fit, 2)])
