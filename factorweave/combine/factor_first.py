"""Factor-first union: decompose each source, merge the factors.

All updates of the merged sub-factors are linear images of the given ones, so the loop runs on r x r
matrices on the driver: one pass over the factors collects five Gram matrices a mode, one pass
applies the result. No cell is touched, whatever the number of updates.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..decompose.als import cp_als_batched
from ..io.session import settle
from ..linalg.products import cross_grams, hadamard, pseudo_inverse
from ..model.factors import ROWS, CpModel, absorb, as_list, row_arrays
from ..model.tensor import CooTensor
from .blocks import split_factors

#: (left side, right side, block) of the five Gram matrices
PAIRS = {"PL": ("p", "p", "L"), "PC": ("p", "p", "C"), "PQ": ("p", "q", "C"), "QC": ("q", "q", "C"), "QR": ("q", "q", "R")}


def block_grams(rows: DataFrame, order: int, rank: int) -> list[dict[str, np.ndarray]]:
    """By mode the five Gram matrices, zero where a block is empty."""
    zero = np.zeros((rank, rank))
    got = {}
    for a, b in (("p", "p"), ("q", "q"), ("p", "q")):
        sides = rows.select("mode", "block", F.col(a).alias("a"), F.col(b).alias("b"))
        got[a + b] = cross_grams(sides, ["mode", "block"], "a", "b", (rank, rank))
    return [{k: got[a + b].get((str(n), block), zero) for k, (a, b, block) in PAIRS.items()} for n in range(order)]


@dataclass
class Merge:
    """State of the updates. x[n]: coefficients XL, XP, XQ, XR with U_L = P_L XL, U_C = P_C XP + Q_C XQ, U_R = Q_R XR."""

    g: list[dict[str, np.ndarray]]
    choice: str
    x: list[dict[str, np.ndarray]] = field(default_factory=list)
    history: list[float] = field(default_factory=list)

    def __post_init__(self):
        r = len(self.g[0]["PL"])
        one, none = np.eye(r), np.zeros((r, r))
        left = self.choice == "left"
        if not self.x:
            self.x = [{"L": one, "P": one if left else none, "Q": none if left else one, "R": one} for _ in self.g]

    @property
    def order(self) -> int:
        return len(self.g)

    def with_given(self, n: int, side: str, block: str) -> np.ndarray:
        """F_b' U_b for F the left (P) or right (Q) model."""
        g, x = self.g[n], self.x[n]
        if block == "C":
            return g["PC"] @ x["P"] + g["PQ"] @ x["Q"] if side == "P" else g["PQ"].T @ x["P"] + g["QC"] @ x["Q"]
        return g["PL"] @ x["L"] if side == "P" else g["QR"] @ x["R"]

    def own(self, n: int, block: str) -> np.ndarray:
        """U_b' U_b."""
        x = self.x[n]
        if block == "C":
            return x["P"].T @ self.with_given(n, "P", "C") + x["Q"].T @ self.with_given(n, "Q", "C")
        return x[block].T @ self.with_given(n, "P" if block == "L" else "Q", block)

    def whole(self, n: int) -> np.ndarray:
        return sum(self.own(n, b) for b in "LCR")

    def parts(self, n: int) -> tuple[np.ndarray, ...]:
        """W and the coefficients of left, right, and their common blocks, all modes but n."""
        rest = [m for m in range(self.order) if m != n]
        w = hadamard([self.whole(m) for m in rest])
        hp = hadamard([self.with_given(m, "P", "L") + self.with_given(m, "P", "C") for m in rest])
        hq = hadamard([self.with_given(m, "Q", "R") + self.with_given(m, "Q", "C") for m in rest])
        kp = hadamard([self.with_given(m, "P", "C") for m in rest])
        kq = hadamard([self.with_given(m, "Q", "C") for m in rest])
        return w, hp, hq, kp, kq

    def parts_enumerated(self, n: int) -> tuple[np.ndarray, ...]:
        """The same, block by block: the literal sums, 3^(N-1) terms."""
        rest = [m for m in range(self.order) if m != n]
        r = len(self.g[0]["PL"])
        w, hp, hq = (np.zeros((r, r)) for _ in range(3))
        for blocks in product("LCR", repeat=len(rest)):
            w += hadamard([self.own(m, b) for m, b in zip(rest, blocks)])
            if "R" not in blocks:
                hp += hadamard([self.with_given(m, "P", b) for m, b in zip(rest, blocks)])
            if "L" not in blocks:
                hq += hadamard([self.with_given(m, "Q", b) for m, b in zip(rest, blocks)])
        return w, hp, hq, hadamard([self.with_given(m, "P", "C") for m in rest]), hadamard([self.with_given(m, "Q", "C") for m in rest])

    def update(self, n: int, engine: str = "coefficients") -> None:
        w, hp, hq, kp, kq = self.parts_enumerated(n) if engine == "enumerate" else self.parts(n)
        inverse = pseudo_inverse(w)
        left = self.choice == "left"
        self.x[n] = {"L": hp @ inverse, "R": hq @ inverse, "P": (hp if left else hp - kp) @ inverse, "Q": (hq - kq if left else hq) @ inverse}

    def target_norm2(self) -> float:
        g = self.g
        total = lambda ms: float(hadamard(ms).sum())
        other = "QC" if self.choice == "left" else "PC"
        return total([m["PL"] + m["PC"] for m in g]) + total([m["QC"] + m["QR"] for m in g]) - total([m[other] for m in g])

    def objective(self) -> float:
        """|Y - U|^2 with Y put together from the given models."""
        cross = lambda side, blocks: float(hadamard([sum(self.with_given(n, side, b) for b in blocks) for n in range(self.order)]).sum())
        other = "Q" if self.choice == "left" else "P"
        product_ = cross("P", "LC") + cross("Q", "CR") - cross(other, "C")
        return self.target_norm2() - 2 * product_ + float(hadamard([self.whole(n) for n in range(self.order)]).sum())

    def run(self, max_sweeps: int, tol: float, engine: str = "coefficients") -> Merge:
        self.history = [self.objective()]
        for _ in range(max_sweeps):
            for n in range(self.order):
                self.update(n, engine)
            self.history.append(self.objective())
            if tol and self.history[-2] - self.history[-1] <= tol * max(self.target_norm2(), 1e-300):
                break
        return self


def assembled(rows: DataFrame, x: list[dict[str, np.ndarray]]) -> DataFrame:
    """Full factors: every row mapped by its block's matrices; the three blocks of a mode together."""
    rank = len(x[0]["L"])

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            mode, block = b["mode"].to_numpy(), np.asarray(b["block"].cast("string"))
            p, q = (np.zeros((b.num_rows, rank)) for _ in range(2))
            for c, m in (("p", p), ("q", q)):
                there = np.flatnonzero(np.asarray(b[c].is_valid()))
                m[there] = row_arrays(b[c].take(pa.array(there)), rank)
            out = np.zeros((b.num_rows, rank))
            for n in np.unique(mode):
                for k, (u, w) in {"L": ("L", None), "C": ("P", "Q"), "R": (None, "R")}.items():
                    at = (mode == n) & (block == k)
                    if at.any():
                        out[at] = (p[at] @ x[n][u] if u else 0) + (q[at] @ x[n][w] if w else 0)
            yield pa.record_batch([b["mode"], b["idx"], as_list(out)], ["mode", "idx", "row"])

    return rows.select("mode", "idx", "block", "p", "q").mapInArrow(f, ROWS)


def by_rows(rows: DataFrame, merge: Merge, order: int, rank: int, max_sweeps: int) -> Merge:
    """The `rows` engine: merged factors are written after each update and all products come from them."""
    for _ in range(max_sweeps):
        for n in range(order):
            full = settle(assembled(rows, merge.x).join(rows.select("mode", "idx", "block", "p", "q"), ["mode", "idx"]))
            own = cross_grams(full, ["mode", "block"], "row", "row", (rank, rank))
            with_p = cross_grams(full, ["mode", "block"], "p", "row", (rank, rank))
            with_q = cross_grams(full, ["mode", "block"], "q", "row", (rank, rank))
            zero = np.zeros((rank, rank))
            rest = [str(m) for m in range(order) if m != n]
            w = hadamard([sum(own.get((m, b), zero) for b in "LCR") for m in rest])
            hp = hadamard([with_p.get((m, "L"), zero) + with_p.get((m, "C"), zero) for m in rest])
            hq = hadamard([with_q.get((m, "R"), zero) + with_q.get((m, "C"), zero) for m in rest])
            kp, kq = hadamard([with_p.get((m, "C"), zero) for m in rest]), hadamard([with_q.get((m, "C"), zero) for m in rest])
            inverse, left = pseudo_inverse(w), merge.choice == "left"
            merge.x[n] = {"L": hp @ inverse, "R": hq @ inverse, "P": (hp if left else hp - kp) @ inverse, "Q": (hq - kq if left else hq) @ inverse}
        merge.history.append(merge.objective())
    return merge


def aligned(left: CpModel, right: CpModel, g: list[dict[str, np.ndarray]]) -> np.ndarray:
    """Order of right's components that matches left's on the common rows, best cosine first."""
    score = np.ones((left.rank, right.rank))
    for m in g:
        size = np.sqrt(np.outer(np.diag(m["PC"]), np.diag(m["QC"])))
        score *= np.where(size > 0, m["PQ"] / np.where(size > 0, size, 1), 0)
    order, free = np.zeros(left.rank, int), np.abs(score)
    for _ in range(left.rank):
        i, j = np.unravel_index(free.argmax(), free.shape)
        order[i] = j
        free[i, :], free[:, j] = -1, -1
    return order


def factor_first(left: CooTensor, right: CooTensor, rank: int = 10, left_model: CpModel | None = None, right_model: CpModel | None = None, chooser: str = "density", engine: str = "coefficients", max_sweeps: int = 50, tol: float = 1e-5, als_sweeps: int = 50, als_tol: float = 1e-4, seed: int = 0, align: str = "none") -> CpModel:
    """Decomposition of left union right from the sources' decompositions (computed together where not given)."""
    from .selection import choose_common

    missing = {k: t for k, t, m in (("left", left, left_model), ("right", right, right_model)) if m is None}
    fresh = cp_als_batched(missing, rank, als_sweeps, als_tol, seed)
    p, q = left_model or fresh.get("left"), right_model or fresh.get("right")
    if p is None or q is None:  # one source has no cells: the other's model is the union's
        return q if p is None else p
    side = chooser if chooser in ("left", "right") else choose_common(left, right, p, q, chooser)[0]
    if side == "best":
        raise ValueError("best is a measure of selection, see selection.best_side")
    return merged(p, q, side, engine, max_sweeps, tol, align)[0]


def merged(p: CpModel, q: CpModel, side: str, engine: str = "coefficients", max_sweeps: int = 50, tol: float = 1e-5, align: str = "none") -> tuple[CpModel, Merge]:
    p, q = absorb(p), absorb(q)
    rows = settle(split_factors(p, q))
    g = block_grams(rows, p.order, p.rank)
    if align == "common":
        o = aligned(p, q, g)
        rows = rows.withColumn("q", F.when(F.col("q").isNotNull(), F.array(*(F.col("q")[int(j)] for j in o))))
        g = [{"PL": m["PL"], "PC": m["PC"], "PQ": m["PQ"][:, o], "QC": m["QC"][np.ix_(o, o)], "QR": m["QR"][np.ix_(o, o)]} for m in g]
    m = Merge(g, side)
    m = by_rows(rows, m, p.order, p.rank, max_sweeps) if engine == "rows" else m.run(max_sweeps, tol, engine)
    return CpModel(settle(assembled(rows, m.x)), np.ones(p.rank), p.order, None, len(m.history) - 1), m


def fold_sources(tensors: list[CooTensor], rank: int = 10, chooser: str = "density", **options) -> CpModel:
    """Many sources by repeated union: the merged model is the left one of the next step, cells stay where they are."""
    from ..relational.ops import union

    if not tensors:
        raise ValueError("no sources")
    if len(tensors) == 1:
        return cp_als_batched({"only": tensors[0]}, rank, options.get("als_sweeps", 50), options.get("als_tol", 1e-4), options.get("seed", 0)).get("only")
    model, so_far = None, tensors[0]
    for t in tensors[1:]:
        model = factor_first(so_far, t, rank, left_model=model, chooser=chooser, **options)
        so_far = union(so_far, t)
        so_far = so_far.with_cells(settle(so_far.cells))  # the next step starts from it, not from all sources
    return model
