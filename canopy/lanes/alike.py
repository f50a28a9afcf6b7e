"""Pairs of one shape side by side: the plain program, cell by cell, in which a cell holds the values of all these pairs.

Which tables there are, in which order they are filled and what a cell reads depend on the shapes of the two trees alone, so many small pairs share every
step.  Costs, labels and distances stay each pair's own.
"""

from __future__ import annotations

from collections.abc import Iterator
from copy import copy

import numpy as np

from canopy.lanes.pair import Batch
from canopy.lanes.single import Sequential
from canopy.model import Tree

#: Fewer pairs of a shape run one by one on lists.
FEW = 8
#: Pairs of nodes of a group, over all its pairs.
GROUP_CELLS = 2_000_000


def groups(pairs: list[tuple[Tree, Tree]], cells: int = GROUP_CELLS, work: bool = False) -> Iterator[np.ndarray]:
    """Numbers of the pairs by the shapes of their trees, at most ``cells`` pairs of nodes - or, with ``work``, cells of all tables - in a group (one pair at least)."""
    found: dict[tuple[bytes, bytes], list[int]] = {}
    for p, (x, y) in enumerate(pairs):
        found.setdefault((x.sizes.tobytes(), y.sizes.tobytes()), []).append(p)
    for members in found.values():
        x, y = pairs[members[0]]
        most = max(1, cells // (x.work * y.work if work else x.n * y.n))
        for a in range(0, len(members), most):
            yield np.array(members[a : a + most])


def programs(batch: Batch, members: np.ndarray) -> list[Sequential | SideBySide]:
    """What fills the tables of a group: one program for all its pairs, or one for each."""
    return [SideBySide(batch, members)] if len(members) >= FEW else [Sequential(batch, int(p)) for p in members]


class SideBySide:
    """``single.Sequential`` for pairs of one shape."""

    def __init__(self, batch: Batch, members: np.ndarray):
        x, y = batch.pairs[members[0]]
        self.x, self.y, self.count = x, y, len(members)
        gx, gy = batch.x0[members] + np.arange(x.n)[:, None], batch.y0[members] + np.arange(y.n)[:, None]
        self.size_x, self.size_y = x.sizes.tolist(), y.sizes.tolist()
        self.dele, self.ins = batch.dele[gx], batch.ins[gy]
        self.ren = batch.rename(gx[:, None, :], gy[None, :, :])
        self.D = np.zeros((x.n, y.n, self.count), np.int64)
        self._batch, self._members = batch, members
        self._known: tuple[list, list, list, list] = tuple([list(v) for v in (self.dele, self.ins)] + [[list(r) for r in v] for v in (self.ren, self.D)])
        self.cells = self.most = 0

    def read(self) -> None:
        """Take the distances that the batch has already."""
        at = self._batch.d0[self._members] + np.arange(self.x.n * self.y.n)[:, None]
        self.D[:] = self._batch.D[at].reshape(self.D.shape)

    def mirrored(self) -> SideBySide:
        """The program with the siblings of both trees in reverse order; costs and distances are the same ones, found under the mirrored trees' node numbers."""
        other = copy(self)
        rows, cols = self.x.mirror_order.tolist(), self.y.mirror_order.tolist()
        other.x, other.y = self.x.mirrored(), self.y.mirrored()
        other.size_x, other.size_y = other.x.sizes.tolist(), other.y.sizes.tolist()
        dele, ins, ren, D = self._known
        other._known = [dele[i] for i in rows], [ins[j] for j in cols], [[ren[i][j] for j in cols] for i in rows], [[D[i][j] for j in cols] for i in rows]
        other.cells = other.most = 0
        return other

    def table(self, k: int, l: int) -> np.ndarray:  # noqa: E741
        """Fill the tables of subtrees k and l and write their spine cells.  Returns the tables, pairs last."""
        dele, ins, ren, known = self._known
        r, c, size_x, size_y = self.size_x[k], self.size_y[l], self.size_x, self.size_y
        T = np.empty((r + 1, c + 1, self.count), np.int64)
        T[0, 0] = 0
        cells = [list(row) for row in T]  # views: a cell is looked up without indexing an array
        nodes = [(b, j, size_y[j], ins[j]) for b, j in enumerate(range(l + c - 1, l - 1, -1), 1)]
        for b, _, _, add in nodes:
            np.add(cells[0][b - 1], add, out=cells[0][b])
        left, other = np.empty((2, self.count), np.int64)
        for a in range(1, r + 1):
            i = k + r - a
            cost, up, jump, row, whole, D, names = dele[i], cells[a - 1], cells[a - size_x[i]], cells[a], size_x[i] == a, known[i], ren[i]
            np.add(up[0], cost, out=row[0])
            for b, j, s, add in nodes:
                best = row[b]
                np.add(up[b], cost, out=best)
                np.add(row[b - 1], add, out=left)
                np.minimum(best, left, out=best)
                if whole and s == b:
                    np.add(up[b - 1], names[j], out=other)
                    np.minimum(best, other, out=best)
                    D[j][:] = best
                else:
                    np.add(jump[b - s], D[j], out=other)
                    np.minimum(best, other, out=best)
        self.cells += r * c * self.count
        self.most = max(self.most, T.size)
        return T

    def write(self) -> None:
        """Hand the distances and the work done to the batch."""
        at = self._batch.d0[self._members] + np.arange(self.x.n * self.y.n)[:, None]
        self._batch.D[at] = self.D.reshape(-1, self.count)
        self._batch.counters.steps += self.cells
        self._batch.counters.peak_cells = max(self._batch.counters.peak_cells, self.most)


def scalars(batch: Batch, tables: np.ndarray) -> None:
    """All tables of a batch by plain loops, level after level, pairs of one shape side by side."""
    order = np.lexsort((tables[5], tables[0]))
    ends = np.searchsorted(tables[0, order], np.arange(len(batch.pairs) + 1))
    for members in groups(batch.pairs):
        own = tables[1:3, order[ends[members[0]] : ends[members[0] + 1]]].T.tolist()
        for s in programs(batch, members):
            for k, l in own:  # noqa: E741
                s.table(k, l)
            s.write()
