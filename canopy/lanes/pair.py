"""A batch of tree pairs laid out for the lanes: node arrays end to end, all distance matrices in one flat array."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from canopy.costs import CostModel, UnitCost
from canopy.model import Tree


@dataclass
class Counters:
    cells: int = 0
    case1: int = 0
    tables: int = 0
    steps: int = 0
    barriers: int = 0
    edges: int = 0
    peak_cells: int = 0
    lanes: dict[str, list[int]] = field(default_factory=dict)  # lane: [tables, cells]

    def add(self, lane: str, r: np.ndarray, c: np.ndarray) -> None:
        cells = int((r * c).sum())
        self.tables += len(r)
        self.cells += cells
        mine = self.lanes.setdefault(lane, [0, 0])
        mine[0] += len(r)
        mine[1] += cells


class Batch:
    """Pairs (left, right); costs are whole numbers of the cost model's quantum."""

    def __init__(self, pairs: list[tuple[Tree, Tree]], cost: CostModel | None = None):
        self.pairs, self.cost = pairs, cost or UnitCost()
        self.nx = np.array([x.n for x, _ in pairs], dtype=np.int64)
        self.ny = np.array([y.n for _, y in pairs], dtype=np.int64)
        ends = lambda a: np.concatenate(([0], np.cumsum(a)))
        self.x0, self.y0, self.d0 = ends(self.nx), ends(self.ny), ends(self.nx * self.ny)
        cat = lambda parts: np.concatenate(parts).astype(np.int64) if parts else np.zeros(0, np.int64)
        self.sx, self.sy = cat([x.sizes for x, _ in pairs]), cat([y.sizes for _, y in pairs])
        self.lx, self.ly = cat([x.labels for x, _ in pairs]), cat([y.labels for _, y in pairs])
        self.dele, self.ins = self.cost.deletions(self), self.cost.insertions(self)
        self.D = np.full(int(self.d0[-1]), -1, dtype=np.int64)
        self.counters = Counters()
        self.filled = np.zeros(len(pairs), np.int64)  # cells of each pair, where the strategy chooses them
        self._renames: np.ndarray | None = None

    def rename(self, gx: np.ndarray, gy: np.ndarray) -> np.ndarray:
        """Cost of renaming left nodes gx (places in the batch) to right nodes gy."""
        return self.cost.renames(self, gx, gy)

    def matrix(self, p: int) -> np.ndarray:
        """Distances of all subtree pairs of pair p."""
        return self.D[self.d0[p] : self.d0[p + 1]].reshape(int(self.nx[p]), int(self.ny[p]))

    def distance(self, p: int) -> float:
        return float(self.D[self.d0[p]]) / self.cost.quantum

    def levels(self) -> list[int]:
        """Levels of each pair: the two trees' heights and one."""
        tall: dict[bytes, int] = {}

        def height(t: Tree) -> int:
            key = t.sizes.tobytes()
            if key not in tall:
                tall[key] = int(t.heights.max())
            return tall[key]

        return [height(x) + height(y) + 1 for x, y in self.pairs]

    def tables(self) -> np.ndarray:
        """Six rows (pair, k, l, rows, columns, depth), a column for each table of each pair."""
        known: dict[tuple[bytes, bytes], np.ndarray] = {}  # pairs of one shape have the same tables
        out = []
        for x, y in self.pairs:
            shape = x.sizes.tobytes(), y.sizes.tobytes()
            if shape not in known:
                kx, ky = x.keyroots, y.keyroots
                k, l = np.repeat(kx, len(ky)), np.tile(ky, len(kx))  # noqa: E741
                known[shape] = np.stack([k, l, x.sizes[k], y.sizes[l], np.repeat(x.heights, len(ky)) + np.tile(y.heights, len(kx))])
            out.append(known[shape])
        if not out:
            return np.zeros((6, 0), np.int64)
        pair = np.repeat(np.arange(len(out)), [t.shape[1] for t in out])
        return np.concatenate((pair[None], np.concatenate(out, axis=1)))

    def renames_by_node(self, rename, of_shapes: bool = False) -> np.ndarray:
        """What ``rename`` - a function of (left tree, i, right tree, j) - gives for all pairs of nodes of each pair, laid out as D; asked once per pair (of shapes)."""
        if self._renames is None:
            known: dict[tuple[bytes, bytes], np.ndarray] = {}
            out = []
            for x, y in self.pairs:
                shape = (x.sizes.tobytes(), y.sizes.tobytes()) if of_shapes else None
                costs = known.get(shape) if of_shapes else None
                if costs is None:
                    i, j = np.indices((x.n, y.n)).reshape(2, -1)
                    costs = np.broadcast_to(rename(x, i, y, j), i.shape)
                    if of_shapes:
                        known[shape] = costs
                out.append(costs)
            self._renames = np.concatenate(out)
        return self._renames
