"""Tables of one shape side by side: the programs of ``single`` with one more axis, over tables of any pairs of a batch.

A level of many small trees has few different table shapes.  Each row (sweep) or diagonal (wave) is then one array operation over all tables of a
shape instead of one per table; what a table's cells are, and in which order they are filled, stays the same.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from canopy.lanes.pair import Batch

#: Cells of a stack, borders included; a table larger than this is filled alone.
STACK_CELLS = 1_000_000


def stacks(tables: np.ndarray, budget_cells: int | None = None) -> Iterator[np.ndarray]:
    """``tables`` cut into groups of equal rows and columns of at most ``STACK_CELLS`` cells, and at most the budget's (one table at least)."""
    cells = STACK_CELLS if budget_cells is None else min(STACK_CELLS, budget_cells)
    order = np.lexsort((tables[4], tables[3]))
    tables = tables[:, order]
    edges = np.flatnonzero((np.diff(tables[3]) != 0) | (np.diff(tables[4]) != 0)) + 1
    for a, b in zip([0, *edges.tolist()], [*edges.tolist(), tables.shape[1]]):
        if b > a:
            most = max(1, cells // int((tables[3, a] + 1) * (tables[4, a] + 1)))
            for c in range(a, b, most):
                yield tables[:, c : min(b, c + most)]


def sweep(batch: Batch, tables: np.ndarray) -> None:
    """Row by row; a row's running minimum is taken inside each table."""
    p, k, l = tables[:3]  # noqa: E741
    r, c = int(tables[3, 0]), int(tables[4, 0])
    g = np.arange(len(p))[:, None]
    x0, m, d0 = batch.x0[p], batch.ny[p], batch.d0[p]
    cols = l[:, None] + c - np.arange(1, c + 1)
    gy = batch.y0[p][:, None] + cols
    sy = batch.sy[gy]
    P = np.zeros((len(p), c + 1), np.int64)
    np.cumsum(batch.ins[gy], axis=1, out=P[:, 1:])
    on = sy == np.arange(1, c + 1)
    jump = np.arange(1, c + 1) - sy
    if _even(batch.sx[x0 + k + np.arange(r)[:, None]]) and _even(sy.T):
        _even_sweep(batch, tables)
        return
    T = np.empty((r + 1, len(p), c + 1), np.int64)
    T[0] = P
    for a in range(1, r + 1):
        i = k + r - a
        gx = x0 + i
        size = batch.sx[gx]
        best = T[a - 1] + batch.dele[gx][:, None]
        at = (d0 + i * m)[:, None] + cols
        other = T[(a - size)[:, None], g, jump] + batch.D[at]
        whole = size == a
        q, b = np.nonzero(on & whole[:, None]) if whole.any() else (np.zeros(0, np.int64),) * 2
        if len(q):
            other[q, b] = T[a - 1, q, b] + batch.rename(gx[q], gy[q, b])
        np.minimum(best[:, 1:], other, out=best[:, 1:])
        best -= P
        T[a] = np.minimum.accumulate(best, axis=1) + P
        if len(q):
            batch.D[at[q, b]] = T[a, q, b + 1]
    batch.counters.steps += r
    batch.counters.peak_cells = max(batch.counters.peak_cells, T.size)


def _even(sizes: np.ndarray) -> bool:
    """Whether all tables (columns) have the same subtrees: then what a cell reads lies at one place in each of them."""
    return bool((sizes == sizes[:, :1]).all())


def _even_sweep(batch: Batch, tables: np.ndarray) -> None:
    """``sweep`` for tables of equal subtrees, tables last: a row's cells are read and written in whole runs over the tables."""
    p, k, l = tables[:3]  # noqa: E741
    r, c = int(tables[3, 0]), int(tables[4, 0])
    cols = l + c - np.arange(1, c + 1)[:, None]
    gy = batch.y0[p] + cols
    sy = batch.sy[gy[:, 0]]
    P = np.zeros((c + 1, len(p)), np.int64)
    np.cumsum(batch.ins[gy], axis=0, out=P[1:])
    b = np.flatnonzero(sy == np.arange(1, c + 1))
    jump = np.arange(1, c + 1) - sy
    T = np.empty((r + 1, c + 1, len(p)), np.int64)
    T[0] = P
    for a in range(1, r + 1):
        i = k + r - a
        gx = batch.x0[p] + i
        size = int(batch.sx[gx[0]])
        best = T[a]
        np.add(T[a - 1], batch.dele[gx], out=best)
        at = batch.d0[p] + i * batch.ny[p] + cols
        other = T[a - size, jump] + batch.D[at]
        if size == a:
            other[b] = T[a - 1, b] + batch.rename(np.broadcast_to(gx, (len(b), len(p))), gy[b])
        np.minimum(best[1:], other, out=best[1:])
        best -= P
        for q in range(1, c + 1):
            np.minimum(best[q], best[q - 1], out=best[q])
        best += P
        if size == a:
            batch.D[at[b]] = best[b + 1]
    batch.counters.steps += r
    batch.counters.peak_cells = max(batch.counters.peak_cells, T.size)


def wave(batch: Batch, tables: np.ndarray, stripe: int | None = None) -> None:
    """Anti-diagonals, in stripes of ``stripe`` rows if given."""
    p, k, l = tables[:3]  # noqa: E741
    r, c = int(tables[3, 0]), int(tables[4, 0])
    g = np.arange(len(p))
    rows, cols = k + r - np.arange(r + 1)[:, None], l + c - np.arange(c + 1)[:, None]
    gx, gy = batch.x0[p] + rows, batch.y0[p] + cols
    sx, sy = np.zeros((r + 1, len(p)), np.int64), np.zeros((c + 1, len(p)), np.int64)
    de, ins = np.zeros_like(sx), np.zeros_like(sy)
    sx[1:], sy[1:] = batch.sx[gx[1:]], batch.sy[gy[1:]]
    de[1:], ins[1:] = batch.dele[gx[1:]], batch.ins[gy[1:]]
    row_at = batch.d0[p] + rows * batch.ny[p]
    T = np.empty((r + 1, c + 1, len(p)), np.int64)
    T[0], T[:, 0] = np.cumsum(ins, axis=0), np.cumsum(de, axis=0)
    even = _even(sx) and _even(sy)
    width = stripe or r
    for low in range(1, r + 1, width):
        high = min(r, low + width - 1)
        for w in range(low + 1, high + c + 1):
            a = np.arange(max(low, w - c), min(high, w - 1) + 1)
            b = w - a
            best = np.minimum(T[a - 1, b] + de[a], T[a, b - 1] + ins[b])
            at = row_at[a] + cols[b]
            if even:
                other = T[a - sx[a, 0], b - sy[b, 0]] + batch.D[at]
                s = np.flatnonzero((sx[a, 0] == a) & (sy[b, 0] == b))
                if len(s):
                    other[s] = T[a[s] - 1, b[s] - 1] + batch.rename(gx[a[s]], gy[b[s]])
                best = np.minimum(best, other)
                T[a, b] = best
                batch.D[at[s]] = best[s]
                batch.counters.steps += 1
                continue
            other = T[a[:, None] - sx[a], b[:, None] - sy[b], g] + batch.D[at]
            s, q = np.nonzero((sx[a] == a[:, None]) & (sy[b] == b[:, None]))
            if len(s):
                other[s, q] = T[a[s] - 1, b[s] - 1, q] + batch.rename(gx[a[s], q], gy[b[s], q])
            best = np.minimum(best, other)
            T[a, b] = best
            batch.D[at[s, q]] = best[s, q]
            batch.counters.steps += 1
    batch.counters.peak_cells = max(batch.counters.peak_cells, T.size)
