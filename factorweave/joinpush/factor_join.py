"""Decomposition below a join: models of the inputs composed to a model of the join."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import functions as F

from ..decompose.als import cp_als, cp_als_batched
from ..io.session import settle
from ..linalg.products import cross_grams, hadamard, pseudo_inverse
from ..measure.fit import fit
from ..model.factors import CpModel, absorb, map_rows, normalize
from ..model.tensor import CooTensor
from ..relational.ops import join


def join_first(t: CooTensor, u: CooTensor, on: Sequence[str], rank: int = 10, **als) -> CpModel:
    return cp_als(join(t, u, on), rank, **als)


def composed(a: CpModel, b: CpModel, t: CooTensor, u: CooTensor, on: Sequence[str]) -> CpModel:
    """Rank r_t * r_u, exact for exact inputs. A shared mode's rows are the products of both rows on keys
    that both have; another mode's rows repeat along the other model's components."""
    a, b = absorb(a), absorb(b)
    left = lambda r: F.flatten(F.transform(r, lambda x: F.array_repeat(x, b.rank)))
    right = lambda r: F.flatten(F.array_repeat(r, a.rank))
    parts = []
    for n, name in enumerate(t.names):
        rows = a.of_mode(n).select("idx", left(F.col("row")).alias("row"))
        if name in on:
            other = b.of_mode(u.names.index(name)).select("idx", right(F.col("row")).alias("other"))
            rows = rows.join(other, "idx").select("idx", F.zip_with("row", "other", lambda x, y: x * y).alias("row"))
        parts.append(rows)
    parts += [b.of_mode(k).select("idx", right(F.col("row")).alias("row")) for k, name in enumerate(u.names) if name not in on]
    out = None
    for n, rows in enumerate(parts):
        rows = rows.select(F.lit(n).alias("mode"), "idx", "row")
        out = rows if out is None else out.unionByName(rows)
    return CpModel(out, np.ones(a.rank * b.rank), len(parts))


def compressed(model: CpModel, rank: int, max_sweeps: int = 50, tol: float = 1e-6, seed: int = 0) -> CpModel:
    """A rank-`rank` model of the model: its updates are linear images too, so one Gram pass and one apply pass.

    It starts from components chosen by pivots of their inner products, so that equal ones are not taken twice."""
    if model.rank <= rank:
        return model
    rows = settle(model.factors)
    by = cross_grams(rows, ["mode"], "row", "row", (model.rank, model.rank))  # BLAS partials: rank^2 numbers a task and mode
    g = [by.get(str(n), np.zeros((model.rank, model.rank))) for n in range(model.order)]
    rest, first = hadamard(g), []  # components by what the ones before leave of them: no two of a kind
    for _ in range(rank):
        i = int(np.argmax(np.diag(rest)))
        first.append(i)
        if rest[i, i] > 0:
            rest = rest - np.outer(rest[:, i], rest[i]) / rest[i, i]
    rng = np.random.Generator(np.random.PCG64(seed))
    x = []
    for _ in range(model.order):
        start = np.zeros((model.rank, rank))
        start[first, np.arange(rank)] = 1
        x.append(start + 1e-3 * rng.standard_normal(start.shape))
    target, last = float(hadamard(g).sum()), np.inf
    for _ in range(max_sweeps):
        for n in range(model.order):
            rest = [m for m in range(model.order) if m != n]
            x[n] = hadamard([g[m] @ x[m] for m in rest]) @ pseudo_inverse(hadamard([x[m].T @ g[m] @ x[m] for m in rest]))
        now = target - float(hadamard([x[n].T @ g[n] @ x[n] for n in range(model.order)]).sum())
        if last - now <= tol * max(target, 1e-300):
            break
        last = now
    return CpModel(settle(map_rows(rows, lambda n: x[n], model.order)), np.ones(rank), model.order)


def factor_join(model_t: CpModel, model_u: CpModel, t: CooTensor, u: CooTensor, on: Sequence[str], rank_mode: str = "compress", rank: int = 10) -> CpModel:
    """product: all pairs of components; compress: brought back to `rank`."""
    m = composed(model_t, model_u, t, u, on)
    return m if rank_mode == "product" else compressed(m, rank)


def factored_join(t: CooTensor, u: CooTensor, on: Sequence[str], rank: int = 10, **als) -> tuple[CpModel, tuple[int, int]]:
    """All (r_t, r_u) with r_t * r_u = rank are tried; the best fit to the join stays."""
    whole = join(t, u, on)
    whole = whole.with_cells(settle(whole.cells))
    best = None
    for a in [d for d in range(1, rank + 1) if rank % d == 0]:
        left, right = cp_als(t, a, **als), cp_als(u, rank // a, **als)
        m = composed(left, right, t, u, on)
        f = fit(whole, m)
        if best is None or f > best[0]:
            best = (f, m, (a, rank // a))
    return best[1], best[2]


def complex_query(left: CooTensor, right: CooTensor, dim: CooTensor, on: Sequence[str], plan: str = "join_first+factor_first", rank: int = 10, models: dict[str, CpModel] | None = None, chooser: str = "density", max_sweeps: int = 50, tol: float = 1e-5, als_sweeps: int = 50, als_tol: float = 1e-4, seed: int = 0) -> CpModel:
    """Decompose((left union right) join dim) by one of three plans; `models` may hold left, right, dim for re-use."""
    from ..combine.factor_first import factor_first, merged
    from ..combine.selection import choose_common

    als = {"max_sweeps": als_sweeps, "tol": als_tol, "seed": seed}
    if plan == "merge_join_decompose":
        from ..relational.ops import union

        return join_first(union(left, right), dim, on, rank, **als)
    if plan == "join_first+factor_first":
        a, b = join(left, dim, on), join(right, dim, on)
        a, b = a.with_cells(settle(a.cells)), b.with_cells(settle(b.cells))
        return factor_first(a, b, rank, chooser=chooser, max_sweeps=max_sweeps, tol=tol, als_sweeps=als_sweeps, als_tol=als_tol, seed=seed)
    if plan == "factor_join+factor_first":
        models = dict(models or {})
        todo = {k: t for k, t in (("left", left), ("right", right)) if k not in models}
        models |= cp_als_batched(todo, rank, **als)
        if "dim" not in models:
            models["dim"] = cp_als(dim, rank, **als)
        p = normalize(factor_join(models["left"], models["dim"], left, dim, on, "compress", rank))
        q = normalize(factor_join(models["right"], models["dim"], right, dim, on, "compress", rank))
        side = chooser if chooser in ("left", "right") else choose_common(join(left, dim, on), join(right, dim, on), p, q, chooser)[0]
        return merged(p, q, side, max_sweeps=max_sweeps, tol=tol)[0]
    raise ValueError(f"unknown plan {plan}")
