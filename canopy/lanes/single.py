"""Lanes that take one table at a time: cell by cell (scalar), row by row (sweep), diagonal by diagonal (wave), tile by tile (tiles)."""

from __future__ import annotations

from concurrent.futures import Executor

import numpy as np

from canopy.lanes.pair import Batch


def scalar(batch: Batch, table: np.ndarray) -> np.ndarray:
    """Plain loops; the reference for all other lanes.  Returns the table."""
    p, k, l, r, c = (int(v) for v in table[:5])  # noqa: E741
    x0, y0, m = int(batch.x0[p]), int(batch.y0[p]), int(batch.ny[p])
    d0 = int(batch.d0[p])
    sy = batch.sy[y0 + l : y0 + l + c][::-1].tolist()
    ins = batch.ins[y0 + l : y0 + l + c][::-1].tolist()
    D = batch.D
    gy = np.arange(y0 + l + c - 1, y0 + l - 1, -1)
    last = l + c
    T = [[0]]
    for b in range(1, c + 1):
        T[0].append(T[0][b - 1] + ins[b - 1])
    for a in range(1, r + 1):
        i = k + r - a
        size, cost = int(batch.sx[x0 + i]), int(batch.dele[x0 + i])
        spine = size == a
        ren = batch.rename(np.full(c, x0 + i), gy).tolist() if spine else None
        inner = D[d0 + i * m + l : d0 + i * m + l + c][::-1].tolist()
        up, jump, row = T[a - 1], T[a - size], [T[a - 1][0] + cost]
        for b in range(1, c + 1):
            s = sy[b - 1]
            best = min(up[b] + cost, row[b - 1] + ins[b - 1])
            if spine and s == b:
                best = min(best, up[b - 1] + ren[b - 1])
                D[d0 + i * m + last - b] = best
            else:
                best = min(best, jump[b - s] + inner[b - 1])
            row.append(best)
        T.append(row)
    batch.counters.steps += r * c
    batch.counters.peak_cells = max(batch.counters.peak_cells, (r + 1) * (c + 1))
    return np.array(T)


class Sequential:
    """The plain sequential program for one pair: loops over lists, with distances and the columns of each right keyroot kept between tables."""

    def __init__(self, batch: Batch, p: int):
        x, y = batch.pairs[p]
        x0, y0 = int(batch.x0[p]), int(batch.y0[p])
        self.size_x, self.size_y = x.sizes.tolist(), y.sizes.tolist()
        self.dele, self.ins = batch.dele[x0 : x0 + x.n].tolist(), batch.ins[y0 : y0 + y.n].tolist()
        self.ren = batch.rename(np.repeat(np.arange(x0, x0 + x.n), y.n), np.tile(np.arange(y0, y0 + y.n), x.n)).reshape(x.n, y.n).tolist()
        self.D = [[0] * y.n for _ in range(x.n)]
        self._batch, self._pair = batch, p
        self._columns: dict[int, tuple[list[int], list[tuple[int, int, int, int]]]] = {}
        self.cells = self.most = 0

    def read(self) -> None:
        """Take the distances that the batch has already."""
        self.D = self._batch.matrix(self._pair).tolist()

    def table(self, k: int, l: int) -> list[list[int]]:  # noqa: E741
        """Fill the table of subtrees k and l and write its spine cells.  Returns the table."""
        if l not in self._columns:
            nodes, border = range(l + self.size_y[l] - 1, l - 1, -1), [0]
            for j in nodes:
                border.append(border[-1] + self.ins[j])
            self._columns[l] = border, [(b, j, self.size_y[j], self.ins[j]) for b, j in enumerate(nodes, 1)]
        border, nodes = self._columns[l]
        r, size_x = self.size_x[k], self.size_x
        T = [border]
        for a in range(1, r + 1):
            i = k + r - a
            cost, up, jump, known, whole, names = self.dele[i], T[a - 1], T[a - size_x[i]], self.D[i], size_x[i] == a, self.ren[i]
            left = up[0] + cost
            row = [left]
            for b, j, s, add in nodes:
                best = up[b] + cost
                left += add
                if left < best:
                    best = left
                if whole and s == b:
                    other = up[b - 1] + names[j]
                    known[j] = best = other if other < best else best
                else:
                    other = jump[b - s] + known[j]
                    if other < best:
                        best = other
                row.append(best)
                left = best
            T.append(row)
        self.cells += r * len(nodes)
        self.most = max(self.most, (r + 1) * (len(nodes) + 1))
        return T

    def write(self) -> None:
        """Hand the distances and the work done to the batch."""
        self._batch.matrix(self._pair)[:] = self.D
        self._batch.counters.steps += self.cells
        self._batch.counters.peak_cells = max(self._batch.counters.peak_cells, self.most)


def program(batch: Batch, p: int) -> None:
    """All tables of pair p, keyroots from the last to the first."""
    x, y = batch.pairs[p]
    s = Sequential(batch, p)
    for k in x.keyroots[::-1].tolist():
        for l in y.keyroots[::-1].tolist():  # noqa: E741
            s.table(k, l)
    s.write()


def sweep(batch: Batch, table: np.ndarray) -> np.ndarray:
    """One vectorised scan per row: all terms but the left neighbour come from finished rows, and that one is a running minimum."""
    p, k, l, r, c = (int(v) for v in table[:5])  # noqa: E741
    x0, y0, n, m = int(batch.x0[p]), int(batch.y0[p]), int(batch.nx[p]), int(batch.ny[p])
    D = batch.D[batch.d0[p] : batch.d0[p] + n * m].reshape(n, m)
    b = np.arange(c + 1)
    cols = l + c - b[1:]
    sy = batch.sy[y0 + cols]
    P = np.concatenate(([0], np.cumsum(batch.ins[y0 + cols])))
    spine_col = np.flatnonzero(sy == b[1:])
    jump = b[1:] - sy
    T = np.empty((r + 1, c + 1), np.int64)
    T[0] = P
    for a in range(1, r + 1):
        i = k + r - a
        size = int(batch.sx[x0 + i])
        best = T[a - 1] + batch.dele[x0 + i]
        other = T[a - size, jump] + D[i, cols]
        if size == a:
            other[spine_col] = T[a - 1, spine_col] + batch.rename(np.full(len(spine_col), x0 + i), y0 + cols[spine_col])
        np.minimum(best[1:], other, out=best[1:])
        T[a] = np.minimum.accumulate(best - P) + P
        if size == a:
            D[i, cols[spine_col]] = T[a, spine_col + 1]
    batch.counters.steps += r
    batch.counters.peak_cells = max(batch.counters.peak_cells, T.size)
    return T


def wave(batch: Batch, table: np.ndarray, stripe: int | None = None) -> np.ndarray:
    """Anti-diagonals; with ``stripe``, that many rows at a time from the bottom.  No subtraction: any cost will do."""
    p, k, l, r, c = (int(v) for v in table[:5])  # noqa: E741
    x0, y0, n, m = int(batch.x0[p]), int(batch.y0[p]), int(batch.nx[p]), int(batch.ny[p])
    D = batch.D[batch.d0[p] : batch.d0[p] + n * m].reshape(n, m)
    rows, cols = k + r - np.arange(r + 1), l + c - np.arange(c + 1)
    sx, sy = np.zeros(r + 1, np.int64), np.zeros(c + 1, np.int64)
    sx[1:], sy[1:] = batch.sx[x0 + rows[1:]], batch.sy[y0 + cols[1:]]
    de, ins = np.zeros(r + 1, np.int64), np.zeros(c + 1, np.int64)
    de[1:], ins[1:] = batch.dele[x0 + rows[1:]], batch.ins[y0 + cols[1:]]
    T = np.empty((r + 1, c + 1), np.int64)
    T[0], T[:, 0] = np.cumsum(ins), np.cumsum(de)
    width = stripe or r
    for low in range(1, r + 1, width):
        high = min(r, low + width - 1)
        for w in range(low + 1, high + c + 1):
            a = np.arange(max(low, w - c), min(high, w - 1) + 1)
            b = w - a
            best = np.minimum(T[a - 1, b] + de[a], T[a, b - 1] + ins[b])
            spine = (sx[a] == a) & (sy[b] == b)
            other = T[a - sx[a], b - sy[b]] + D[rows[a], cols[b]]
            at = np.flatnonzero(spine)
            if len(at):
                other[at] = T[a[at] - 1, b[at] - 1] + batch.rename(x0 + rows[a[at]], y0 + cols[b[at]])
            best = np.minimum(best, other)
            T[a, b] = best
            D[rows[a[at]], cols[b[at]]] = best[at]
            batch.counters.steps += 1
    batch.counters.peak_cells = max(batch.counters.peak_cells, T.size)
    return T


def tiles(batch: Batch, table: np.ndarray, pool: Executor | None = None, high: int = 256, wide: int = 4096) -> np.ndarray:
    """A huge table in tiles.  Tiles on one diagonal depend only on earlier diagonals, so the workers of ``pool`` share them; a barrier follows each diagonal.

    Inside a tile rows are swept, each running minimum going on from the last column of the tile to the left.
    """
    p, k, l, r, c = (int(v) for v in table[:5])  # noqa: E741
    x0, y0, n, m = int(batch.x0[p]), int(batch.y0[p]), int(batch.nx[p]), int(batch.ny[p])
    D = batch.D[batch.d0[p] : batch.d0[p] + n * m].reshape(n, m)
    b = np.arange(c + 1)
    cols = l + c - b[1:]
    sy = batch.sy[y0 + cols]
    P = np.concatenate(([0], np.cumsum(batch.ins[y0 + cols])))
    spine = sy == b[1:]
    jump = b[1:] - sy
    T = np.empty((r + 1, c + 1), np.int64)
    T[0] = P
    T[1:, 0] = np.cumsum(batch.dele[x0 + k + r - np.arange(1, r + 1)])

    def fill(tile: tuple[int, int]) -> None:
        top, left = tile[0] * high + 1, tile[1] * wide + 1
        right = min(c, left + wide - 1)
        own = slice(left - 1, right)  # columns of the tile in arrays without a border
        on = np.flatnonzero(spine[own]) + left - 1
        for a in range(top, min(r, top + high - 1) + 1):
            i = k + r - a
            size = int(batch.sx[x0 + i])
            other = T[a - size, jump[own]] + D[i, cols[own]]
            if size == a and len(on):
                other[on - left + 1] = T[a - 1, on] + batch.rename(np.full(len(on), x0 + i), y0 + cols[on])
            best = np.minimum(T[a - 1, left : right + 1] + batch.dele[x0 + i], other)
            low = np.concatenate(([T[a, left - 1] - P[left - 1]], best - P[left : right + 1]))
            T[a, left : right + 1] = np.minimum.accumulate(low)[1:] + P[left : right + 1]
            if size == a:
                D[i, cols[on]] = T[a, on + 1]

    rows, columns = -(-r // high), -(-c // wide)
    for w in range(rows + columns - 1):
        front = [(q, w - q) for q in range(max(0, w - columns + 1), min(rows, w + 1))]
        list(pool.map(fill, front)) if pool is not None and len(front) > 1 else [fill(t) for t in front]
        batch.counters.barriers += 1
    batch.counters.steps += r
    batch.counters.peak_cells = max(batch.counters.peak_cells, T.size)
    return T
