"""Cost models.  Costs are kept as whole numbers of a quantum, so that every lane gives exactly equal results."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np


def _whole(costs, quantum: int) -> np.ndarray:
    return np.rint(np.asarray(costs, dtype=float) * quantum).astype(np.int64)


class CostModel:
    """deletions and insertions per node of a batch; renames per pair of nodes."""

    quantum = 1
    #: The least cost of an insertion or deletion, and of a rename to another label: scale of the lower bounds (0: none hold).
    least_indel, least_rename = 0.0, 0.0
    symmetric = False

    def deletions(self, batch) -> np.ndarray:
        raise NotImplementedError

    def insertions(self, batch) -> np.ndarray:
        raise NotImplementedError

    def renames(self, batch, gx: np.ndarray, gy: np.ndarray) -> np.ndarray:
        raise NotImplementedError


class UnitCost(CostModel):
    """Every operation costs 1; equal labels are free."""

    least_indel, least_rename, symmetric = 1.0, 1.0, True

    def deletions(self, batch):
        return np.ones(len(batch.sx), np.int64)

    def insertions(self, batch):
        return np.ones(len(batch.sy), np.int64)

    def renames(self, batch, gx, gy):
        return (batch.lx[gx] != batch.ly[gy]).astype(np.int64)


@dataclass
class WeightedCost(CostModel):
    """One constant for each kind of operation."""

    insert: float = 1.0
    delete: float = 1.0
    rename: float = 1.0
    quantum: int = 1_000_000

    def __post_init__(self):
        self.least_indel, self.least_rename = min(self.insert, self.delete), self.rename
        self.symmetric = self.insert == self.delete

    def deletions(self, batch):
        return np.full(len(batch.sx), _whole(self.delete, self.quantum))

    def insertions(self, batch):
        return np.full(len(batch.sy), _whole(self.insert, self.quantum))

    def renames(self, batch, gx, gy):
        return np.where(batch.lx[gx] != batch.ly[gy], _whole(self.rename, self.quantum), 0)


@dataclass
class MatrixCost(CostModel):
    """Costs by label: {(left key or None, right key or None): cost}; None stands for "no node".  Others cost ``default``."""

    costs: dict[tuple[int | None, int | None], float]
    default: float = 1.0
    quantum: int = 1_000_000
    _codes: dict[int, int] = field(default_factory=dict, init=False)

    def __post_init__(self):
        keys = sorted({k for pair in self.costs for k in pair if k is not None})
        self._codes = {k: i + 1 for i, k in enumerate(keys)}  # 0: any other label
        size = len(keys) + 1
        d = _whole(self.default, self.quantum)
        self._ren, self._del, self._ins = np.full((size, size), d), np.full(size, d), np.full(size, d)
        for (a, b), cost in self.costs.items():
            c = _whole(cost, self.quantum)
            if a is None:
                self._ins[self._codes[b]] = c
            elif b is None:
                self._del[self._codes[a]] = c
            else:
                self._ren[self._codes[a], self._codes[b]] = c
        self._keys = np.array(keys, dtype=np.int64)

    def _code(self, labels: np.ndarray) -> np.ndarray:
        if not len(self._keys):
            return np.zeros(len(labels), np.int64)
        at = np.minimum(np.searchsorted(self._keys, labels), len(self._keys) - 1)
        return np.where(self._keys[at] == labels, at + 1, 0)

    def deletions(self, batch):
        return self._del[self._code(batch.lx)]

    def insertions(self, batch):
        return self._ins[self._code(batch.ly)]

    def renames(self, batch, gx, gy):
        a, b = batch.lx[gx], batch.ly[gy]
        given = self._ren[self._code(a), self._code(b)]
        same = (a == b) & ~np.isin(a, [k for k in self._codes if (k, k) in self.costs])
        return np.where(same, 0, given)


def by_label(spark, costs: dict[tuple[str | None, str | None], float], default: float = 1.0, quantum: int = 1_000_000) -> MatrixCost:
    """A cost matrix from label texts; Spark hashes them as it hashes the labels of trees."""
    from pyspark.sql import functions as F

    names = sorted({x for pair in costs for x in pair if x is not None})
    keys = dict(zip(names, spark.range(1).select(*[F.xxhash64(F.lit(x)).alias(f"k{i}") for i, x in enumerate(names)]).first(), strict=True)) if names else {}
    return MatrixCost({(keys.get(a), keys.get(b)): c for (a, b), c in costs.items()}, default, quantum)


@dataclass
class NodeCost(CostModel):
    """Costs by node position: functions of (tree, node numbers) and of (left tree, i, right tree, j).

    ``of_shapes``: the functions look at shapes alone, not at labels; they are then asked once per shape and per pair of shapes.
    """

    delete: Callable[..., np.ndarray]
    insert: Callable[..., np.ndarray]
    rename: Callable[..., np.ndarray] | None = None
    quantum: int = 1_000_000
    of_shapes: bool = False

    def _nodes(self, ask: Callable[..., np.ndarray], trees: list) -> np.ndarray:
        known: dict[bytes, np.ndarray] = {}
        out = []
        for t in trees:
            key = t.sizes.tobytes() if self.of_shapes else None
            cost = known.get(key) if self.of_shapes else None
            if cost is None:
                cost = np.broadcast_to(_whole(ask(t, np.arange(t.n)), self.quantum), t.n)
                if self.of_shapes:
                    known[key] = cost
            out.append(cost)
        return np.concatenate(out) if out else np.zeros(0, np.int64)

    def deletions(self, batch):
        return self._nodes(self.delete, [x for x, _ in batch.pairs])

    def insertions(self, batch):
        return self._nodes(self.insert, [y for _, y in batch.pairs])

    def renames(self, batch, gx, gy):
        if self.rename is None:
            return np.where(batch.lx[gx] != batch.ly[gy], self.quantum, 0)
        p = np.searchsorted(batch.x0, gx, side="right") - 1
        every = batch.renames_by_node(lambda x, i, y, j: _whole(self.rename(x, i, y, j), self.quantum), self.of_shapes)
        return every[batch.d0[p] + (gx - batch.x0[p]) * batch.ny[p] + gy - batch.y0[p]]
