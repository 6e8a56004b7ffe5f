"""Logical plans to DataFrame programs; every loop step is an ordinary Spark query that Catalyst plans."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from ..combine.factor_first import merged
from ..combine.selection import choose_common
from ..decompose.als import cp_als_batched
from ..io.session import settle
from ..joinpush.factor_join import factor_join
from ..model.factors import CpModel
from ..model.tensor import CooTensor
from ..relational import ops
from .nodes import Combine, ComposeJoin, Decompose, Intersect, Join, Node, Project, Reuse, Scan, Slice, Union


@dataclass
class Run:
    """Execution of a plan: decompositions of one batch, each distinct subtree once, counters on the way."""

    tensors: Mapping[str, CooTensor]
    catalog: object | None = None
    als: dict = field(default_factory=dict)
    max_sweeps: int = 50
    tol: float = 1e-5
    chooser: str | None = None
    made: dict[Node, CpModel] = field(default_factory=dict)
    cells: dict[Node, CooTensor] = field(default_factory=dict)
    decompositions: int = 0

    def tensor(self, n: Node) -> CooTensor:
        if n not in self.cells:
            self.cells[n] = self._tensor(n)
        return self.cells[n]

    def _tensor(self, n: Node) -> CooTensor:
        if isinstance(n, Scan):
            return self.tensors[n.name]
        if isinstance(n, Slice):
            return ops.select(self.tensor(n.child), n.predicate)
        if isinstance(n, Project):
            return ops.project(self.tensor(n.child), n.modes, n.agg)
        if isinstance(n, Join):
            return ops.join(self.tensor(n.left), self.tensor(n.right), n.on)
        if isinstance(n, Union):
            return ops.union(self.tensor(n.left), self.tensor(n.right), n.combine)
        if isinstance(n, Intersect):
            return ops.intersect(self.tensor(n.left), self.tensor(n.right))
        if isinstance(n, (Decompose, Reuse)):
            return self.tensor(n.child if isinstance(n, Decompose) else n.of.child)
        if isinstance(n, Combine):
            return ops.union(self.tensor(n.left), self.tensor(n.right))
        if isinstance(n, ComposeJoin):
            return ops.join(self.tensor(n.left), self.tensor(n.right), n.on)
        raise TypeError(n)

    def pending(self, n: Node) -> set[Node]:
        own = {n} if isinstance(n, Decompose) and n not in self.made else set()
        return own if isinstance(n, (Decompose, Reuse)) else own.union(*(self.pending(x) for x in n.inputs)) if n.inputs else own

    def model(self, n: Node) -> CpModel:
        groups: dict[tuple, list[Node]] = {}
        for x in sorted(self.pending(n), key=lambda x: x.fingerprint()):
            groups.setdefault((x.rank, x.seed, self.tensor(x).order), []).append(x)
        for (rank, seed, _), nodes in groups.items():
            batch = {}
            for x in nodes:
                t = self.tensor(x)
                self.cells[x] = self.cells[x.child] = t.with_cells(settle(t.cells))
                batch[x.fingerprint()] = self.cells[x]
            for x, m in zip(nodes, (got := cp_als_batched(batch, rank, seed=seed, **self.als)).values()):
                self.made[x] = got[x.fingerprint()]
                self.decompositions += 1
                if self.catalog is not None:
                    self.made[x] = self.catalog.put(x.fingerprint(), self.made[x], self.cells[x].names)
        return self._model(n)

    def _model(self, n: Node) -> CpModel:
        if n in self.made:
            return self.made[n]
        if isinstance(n, Reuse):
            self.made[n] = self.catalog.get(n.key)
        elif isinstance(n, Combine):
            p, q = self._model(n.left), self._model(n.right)
            a, b = self.tensor(n.left), self.tensor(n.right)
            how = self.chooser or n.chooser
            side = how if how in ("left", "right") else choose_common(a, b, p, q, how)[0]
            self.made[n] = merged(p, q, side, max_sweeps=self.max_sweeps, tol=self.tol)[0]
        elif isinstance(n, ComposeJoin):
            self.made[n] = factor_join(self._model(n.left), self._model(n.right), self.tensor(n.left), self.tensor(n.right), n.on, "compress", n.rank)
        return self.made[n]
