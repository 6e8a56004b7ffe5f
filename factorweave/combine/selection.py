"""Which source's common sub-factors stand for the intersection: five measures, and the better of both runs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..io.session import settle
from ..linalg.products import hadamard, inner
from ..measure.fit import fit, fit_of
from ..model.factors import CpModel, absorb, normalize
from ..model.tensor import CooTensor, density
from ..relational.ops import intersect, union
from .blocks import split_factors
from .factor_first import assembled, block_grams, Merge, merged

MEASURES = ("overlap_fit", "overlap_norm", "overlap_weighted_norm", "merged_fit", "density")


def common_norm(g: list[dict[str, np.ndarray]], key: str, weights: np.ndarray, columns: str) -> float:
    """Norm of the common sub-model. columns="common" scales its columns to unit length first."""
    grams = [m[key] for m in g]
    if columns == "common":
        size = [np.sqrt(np.maximum(np.diag(m), 0)) for m in grams]
        grams = [m / np.where(np.outer(s, s) > 0, np.outer(s, s), 1) for m, s in zip(grams, size)]
        if not (weights == 1).all():
            weights = weights * np.prod(size, axis=0)
    return float(np.sqrt(max(0.0, weights @ hadamard(grams) @ weights)))


def choose_common(left: CooTensor, right: CooTensor, p: CpModel, q: CpModel, measure: str = "density", columns: str = "full") -> tuple[str, float | None, float | None]:
    """("left" or "right", score of each). Equal scores: left. overlap_fit on an empty intersection has no score and falls back to density."""
    if measure == "density":
        a, b = density(left), density(right)
    elif measure == "best":
        a, b = best_fits(left, right, p, q)
    else:
        if measure != "merged_fit":  # models of any scale: unit columns, weights apart
            p, q = normalize(p), normalize(q)
        rows = settle(split_factors(p, q))
        g = block_grams(rows, p.order, p.rank)
        one = np.ones(p.rank)
        if measure == "overlap_norm":
            a, b = common_norm(g, "PC", one, columns), common_norm(g, "QC", one, columns)
        elif measure == "overlap_weighted_norm":
            a, b = common_norm(g, "PC", p.weights, columns), common_norm(g, "QC", q.weights, columns)
        elif measure == "overlap_fit":
            both = settle(intersect(left, right).cells)
            n2 = float(both.agg(F.sum(F.col("v") * F.col("v"))).first()[0] or 0.0)
            if not n2:
                return choose_common(left, right, p, q, "density")
            score = []
            for side, key, m in (("p", "PC", p), ("q", "QC", q)):
                part = rows.filter("block = 'C'").select("mode", "idx", F.col(side).alias("row"))
                score.append(fit_of(n2, inner(both, part, m.weights, m.order), common_norm(g, key, m.weights, "full") ** 2))
            a, b = score
        elif measure == "merged_fit":
            a, b = initial_fits(left, right, p, q)
        else:
            raise ValueError(f"unknown measure {measure}")
    return ("left" if a >= b else "right"), a, b


def initial_fits(left: CooTensor, right: CooTensor, p: CpModel, q: CpModel) -> tuple[float, float]:
    """Fit to the union of the merged model before any update, with left's and with right's common factors."""
    p, q = absorb(p), absorb(q)
    rows = settle(split_factors(p, q))
    g = block_grams(rows, p.order, p.rank)
    whole = settle(union(left, right).cells)
    n2 = float(whole.agg(F.sum(F.col("v") * F.col("v"))).first()[0] or 0.0)
    out = []
    for side in ("left", "right"):
        start = Merge(g, side)
        norm2 = float(hadamard([start.whole(n) for n in range(p.order)]).sum())
        out.append(fit_of(n2, inner(whole, assembled(rows, start.x), np.ones(p.rank), p.order), norm2))
    return out[0], out[1]


def best_fits(left: CooTensor, right: CooTensor, p: CpModel, q: CpModel, **options) -> tuple[float, float]:
    whole = union(left, right)
    whole = whole.with_cells(settle(whole.cells))
    return tuple(fit(whole, merged(p, q, side, **options)[0]) for side in ("left", "right"))
