"""The packed lane: many tables advance side by side, one row of each per step, across tables and across pairs.

Tables are ordered by rows, so those still growing are always a prefix and every step is a few array operations over all
their columns at once.  The running minimum of a row must not pass from one table to the next: each table's values are
lowered by its rank times a constant larger than any distance, which makes one scan over all columns start anew at each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from canopy.lanes.pair import Batch


def chunks(tables: np.ndarray, budget_cells: int | None) -> Iterator[np.ndarray]:
    """Tables, most rows first, cut so that a chunk's cells stay within the budget (a table over it runs alone)."""
    order = np.lexsort((-tables[4], -tables[3]))
    tables = tables[:, order]
    if budget_cells is None:
        yield tables
        return
    size = (tables[3] + 1) * (tables[4] + 1)
    start, total = 0, 0
    for at, cells in enumerate(size.tolist()):
        if at > start and total + cells > budget_cells:
            yield tables[:, start:at]
            start, total = at, 0
        total += cells
    yield tables[:, start:]


def packed(batch: Batch, tables: np.ndarray) -> tuple[int, int]:
    """Fill all ``tables`` (of one level; most rows first) and write their spine cells to the distance matrices.  Returns (steps, cells resident)."""
    pair, k, l, r, c = tables[:5]  # noqa: E741
    count = len(r)
    x0, y0, d0, m = batch.x0[pair], batch.y0[pair], batch.d0[pair], batch.ny[pair]
    width = c + 1
    base = np.concatenate(([0], np.cumsum(width)))
    table = np.repeat(np.arange(count), width)
    b = np.arange(base[-1]) - base[table]
    col = l[table] + c[table] - b  # right node of a column; column 0 has none
    gy = y0[table] + np.where(b > 0, col, l[table])
    sy = np.where(b > 0, batch.sy[gy], 0)
    ins = np.where(b > 0, batch.ins[gy], 0)
    P = np.cumsum(ins)
    P -= P[base[:-1]][table]
    jump = base[table] + b - sy
    spine_col = (b > 0) & (sy == b)
    d_col = d0[table] + col
    top = int(max(batch.dele.sum() + batch.ins.sum(), 1)) * 2 + 2
    shift = P + top * table  # what a row is lowered by before the running minimum
    rows = int(r[0]) if count else 0
    active = np.searchsorted(-r, -np.arange(1, rows + 1), side="right")  # tables with at least t rows
    cells = base[active]
    start = np.concatenate(([0, base[-1]], base[-1] + np.cumsum(cells))).astype(np.int64)  # where each row begins
    T = np.empty(int(start[rows + 1]) if rows else int(base[-1]), np.int64)
    T[: base[-1]] = P
    D = batch.D
    for t in range(1, rows + 1):
        n_tables, w = int(active[t - 1]), int(cells[t - 1])
        i = k[:n_tables] + r[:n_tables] - t
        gx = x0[:n_tables] + i
        size, cost = batch.sx[gx], batch.dele[gx]
        tab = table[:w]
        before = start[t - 1]
        best = T[before : before + w] + cost[tab]
        row_at = start[t - size][tab] + jump[:w]
        d_at = (i * m[:n_tables])[tab] + d_col[:w]
        inner = b[:w] > 0
        spine = spine_col[:w] & (size == t)[tab]
        take = np.flatnonzero(inner & ~spine)
        best[take] = np.minimum(best[take], T[row_at[take]] + D[d_at[take]])
        at = np.flatnonzero(spine)
        if len(at):
            ren = batch.rename(gx[tab[at]], gy[at])
            best[at] = np.minimum(best[at], T[before + at - 1] + ren)
        best -= shift[:w]
        np.minimum.accumulate(best, out=best)
        best += shift[:w]
        T[start[t] : start[t] + w] = best
        if len(at):
            D[d_at[at]] = best[at]
    return rows, len(T)


def global_wave(batch: Batch, every: np.ndarray) -> None:
    """All tables of all pairs advance together, one wave of remaining rows plus columns at a time; all stay in memory."""
    mine = every[:, np.argsort(-(every[3] + every[4]), kind="stable")]  # tables still going are always a prefix
    pair, k, l, r, c, _ = mine  # noqa: E741
    x0, y0, m, d0 = batch.x0[pair], batch.y0[pair], batch.ny[pair], batch.d0[pair]
    width = c + 1
    start = np.concatenate(([0], np.cumsum((r + 1) * width)))
    T = np.empty(int(start[-1]), np.int64)
    T[start[:-1]] = 0
    for n, first, costs, step in ((c, y0 + l, batch.ins, np.ones_like(width)), (r, x0 + k, batch.dele, width)):  # borders
        q = np.repeat(np.arange(len(n)), n)
        before = np.cumsum(n) - n
        a = np.arange(len(q)) - before[q] + 1
        total = np.cumsum(costs[(first + n)[q] - a])
        T[start[q] + a * step[q]] = total - np.concatenate(([0], total))[before][q]
    going = np.searchsorted(-(r + c), -np.arange(int((r + c).max(initial=0)) + 1), side="right")
    for w in range(2, len(going)):
        rw, cw = r[: going[w]], c[: going[w]]
        low, high = np.maximum(1, w - cw), np.minimum(rw, w - 1)
        n = np.maximum(0, high - low + 1)
        q = np.repeat(np.arange(len(rw)), n)
        if not len(q):
            continue
        a = np.arange(len(q)) - np.repeat(np.cumsum(n) - n, n) + low[q]
        b = w - a
        i, j = k[q] + r[q] - a, l[q] + c[q] - b
        gx, gy = x0[q] + i, y0[q] + j
        sx, sy = batch.sx[gx], batch.sy[gy]
        cell = start[q] + a * width[q] + b
        d = d0[q] + i * m[q] + j
        best = np.minimum(T[cell - width[q]] + batch.dele[gx], T[cell - 1] + batch.ins[gy])
        spine = (sx == a) & (sy == b)
        at = np.flatnonzero(spine)
        other = T[start[q] + (a - sx) * width[q] + b - sy] + batch.D[d]
        other[at] = T[cell[at] - width[q[at]] - 1] + batch.rename(gx[at], gy[at])
        best = np.minimum(best, other)
        T[cell] = best
        batch.D[d[at]] = best[at]
        batch.counters.steps += 1
        batch.counters.barriers += 1
    batch.counters.add("wave", r, c)
    batch.counters.peak_cells = max(batch.counters.peak_cells, len(T))
