"""The optimised sequential program: a decomposition path chosen for every pair of subtrees.

A subtree pair (v, w) is solved along a path from v or from w down to its first or last leaf.  The subtrees hanging off the path come first, each with a
choice of its own; then one table per keyroot of the other subtree fills in the path.  Which of the four ways needs the fewest cells follows
from the costs of smaller pairs, so one pass over all pairs of nodes, from the leaves up, finds the cheapest plan before any cell is
filled.  Paths through inner children, which bound the worst case by the cube of the size, are not among the choices.  Plans follow from the two shapes,
so pairs of one shape share theirs and carry it out side by side.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from canopy.costs import NodeCost
from canopy.lanes import alike, single
from canopy.lanes.pair import Batch
from canopy.model import Tree

#: The four ways: along the left tree's last or first path, along the right tree's last or first path.
LEFT_LAST, LEFT_FIRST, RIGHT_LAST, RIGHT_FIRST = range(4)


def _children(t: Tree) -> list[list[int]]:
    out: list[list[int]] = [[] for _ in range(t.n)]
    for i, p in enumerate(t.parents.tolist()):
        if p >= 0:
            out[p].append(i)
    return out


def _sums(t: Tree, kids: list[list[int]], path: int) -> np.ndarray:
    """Sizes of all keyroot subtrees inside each subtree, if paths run to the child ``path`` (-1 last, 0 first)."""
    out = t.sizes.copy()
    for v in range(t.n - 1, -1, -1):
        if kids[v]:
            out[v] += sum(int(out[c]) for c in kids[v]) - int(t.sizes[kids[v][path]])
    return out


def plan(x: Tree, y: Tree, ways: tuple[int, ...] = (0, 1, 2, 3)) -> tuple[np.ndarray, int]:
    """(the way chosen for each pair of nodes, cells of the whole plan)."""
    kx, ky = _children(x), _children(y)
    sums_x, sums_y = (_sums(x, kx, -1), _sums(x, kx, 0)), (_sums(y, ky, -1), _sums(y, ky, 0))
    n, m = x.n, y.n
    cost = np.zeros((n, m), np.int64)
    off = np.zeros((2, n, m), np.int64)  # what hangs off the last and the first path of the left subtree
    way = np.zeros((n, m), np.uint8)
    up, size_y = y.parents.tolist(), y.sizes.tolist()
    last = [w + size_y[w] == (up[w] + size_y[up[w]] if up[w] >= 0 else -1) for w in range(m)]
    first = [up[w] == w - 1 for w in range(m)]
    never = np.iinfo(np.int64).max // 4
    for v in range(n - 1, -1, -1):
        for side, child in enumerate((-1, 0)):
            if kx[v]:
                on = kx[v][child]
                off[side, v] = off[side, on] + sum(cost[c] for c in kx[v] if c != on)
        left = np.full((2, m), never)
        for k in (LEFT_LAST, LEFT_FIRST):
            if k in ways:
                left[k] = int(x.sizes[v]) * sums_y[k] + off[k, v]
        best, which = left.min(0).tolist(), left.argmin(0).tolist()
        a = int(sums_x[0][v]) if RIGHT_LAST in ways else None
        b = int(sums_x[1][v]) if RIGHT_FIRST in ways else None
        off_last, off_first = [0] * m, [0] * m
        for w in range(m - 1, -1, -1):
            if a is not None and size_y[w] * a + off_last[w] < best[w]:
                best[w], which[w] = size_y[w] * a + off_last[w], RIGHT_LAST
            if b is not None and size_y[w] * b + off_first[w] < best[w]:
                best[w], which[w] = size_y[w] * b + off_first[w], RIGHT_FIRST
            p = up[w]
            if p >= 0:
                off_last[p] += off_last[w] if last[w] else best[w]
                off_first[p] += off_first[w] if first[w] else best[w]
        cost[v], way[v] = best, which
    return way, int(cost[0, 0])


def _path(kids: list[list[int]], at: int, child: int) -> tuple[list[int], list[int]]:
    """(nodes of the path from ``at`` down, roots of the subtrees that hang off it)."""
    nodes, hanging = [at], []
    while kids[at]:
        on = kids[at][child]
        hanging += [c for c in kids[at] if c != on]
        nodes.append(on)
        at = on
    return nodes, hanging


def _inside(t: Tree, at: int) -> list[int]:
    """Keyroots of the subtree at ``at``, innermost first."""
    kr = t.keyroots
    inside = kr[np.searchsorted(kr, at, side="right") : np.searchsorted(kr, at + int(t.sizes[at]))]
    return [*inside[::-1].tolist(), at]


#: One subtree pair: the orientation (0 as given, 1 mirrored), its tables there, and the rows and columns (as given) that they find.
Step = tuple[int, list[tuple[int, int]], list[int] | range, list[int] | range]


def steps(x: Tree, y: Tree, ways: tuple[int, ...] = (0, 1, 2, 3)) -> list[Step]:
    """The plan carried out on paper: subtree pairs in the order in which they are solved.  Labels and costs have no part in it."""
    way, _ = plan(x, y, ways)
    sides, places = [(x, y)], [(range(x.n), range(y.n))]
    if len(ways) > 2:
        sides.append((x.mirrored(), y.mirrored()))
        places.append((np.argsort(x.mirror_order).tolist(), np.argsort(y.mirror_order).tolist()))
    kids = (_children(x), _children(y))
    out: list[Step] = []
    stack: list[tuple[int, int, bool]] = [(0, 0, False)]
    while stack:
        v, w, ready = stack.pop()
        k = int(way[v, w])
        nodes, hanging = _path(kids[k // 2], v if k < 2 else w, -(1 - k % 2))
        if not ready:
            stack.append((v, w, True))
            stack += [(u, w, False) if k < 2 else (v, u, False) for u in hanging]
            continue
        a, b = sides[k % 2]
        vv, ww = places[k % 2][0][v], places[k % 2][1][w]
        tables = [(vv, l) for l in _inside(b, ww)] if k < 2 else [(q, ww) for q in _inside(a, vv)]
        rows = nodes if k < 2 else range(v, v + int(x.sizes[v]))
        cols = range(w, w + int(y.sizes[w])) if k < 2 else nodes
        out.append((k % 2, tables, rows, cols))
    return out


#: Pairs of nodes of a pair whose steps a worker keeps for the next pairs of its shape.
KEPT_CELLS = 4096


@lru_cache(maxsize=1024)
def _kept(sx: bytes, sy: bytes, ways: tuple[int, ...]) -> list[Step]:
    bare = [Tree(sizes, np.zeros(len(sizes), np.int64)) for sizes in (np.frombuffer(sx, np.int64), np.frombuffer(sy, np.int64))]
    return steps(*bare, ways)


def _steps(x: Tree, y: Tree, ways: tuple[int, ...]) -> list[Step]:
    if x.n * y.n > KEPT_CELLS:
        return steps(x, y, ways)
    return _kept(*[np.asarray(t.sizes, np.int64).tobytes() for t in (x, y)], ways)


def _alone(batch: Batch, p: int, todo: list[Step], both: bool) -> tuple[int, int]:
    """One pair on lists; what one orientation finds is copied to the other.  Returns (cells, cells of the largest table)."""
    x, y = batch.pairs[p]
    runs = [single.Sequential(batch, p)]
    if both:
        runs.append(single.Sequential(Batch([(x.mirrored(), y.mirrored())], batch.cost), 0))
        places = [(range(x.n), range(y.n)), (np.argsort(x.mirror_order).tolist(), np.argsort(y.mirror_order).tolist())]
    for side, tables, rows, cols in todo:
        for i, j in tables:
            runs[side].table(i, j)
        if both:
            own, other = places[side], places[1 - side]
            here, there = [own[1][j] for j in cols], [other[1][j] for j in cols]
            for i in rows:
                found, out = runs[side].D[own[0][i]], runs[1 - side].D[other[0][i]]
                for a, b in zip(here, there, strict=True):
                    out[b] = found[a]
    batch.matrix(p)[:] = runs[0].D
    return sum(r.cells for r in runs), max(r.most for r in runs)


def _together(batch: Batch, members: np.ndarray, todo: list[Step], both: bool) -> tuple[int, int]:
    """Pairs of one shape; both orientations look at the same distances."""
    first = alike.SideBySide(batch, members)
    runs = [first, first.mirrored()] if both else [first]
    for side, tables, _, _ in todo:
        for i, j in tables:
            runs[side].table(i, j)
    at = batch.d0[members] + np.arange(first.x.n * first.y.n)[:, None]
    batch.D[at] = first.D.reshape(-1, first.count)
    return sum(r.cells for r in runs) // first.count, max(r.most for r in runs)


def solve(batch: Batch) -> None:
    """Distances of all subtree pairs of every pair, written to the batch; pairs of one shape have one plan and go side by side."""
    # costs by node position know only the tree as given, so their paths run one way
    ways = (LEFT_LAST, RIGHT_LAST) if isinstance(batch.cost, NodeCost) else (0, 1, 2, 3)
    counters = batch.counters
    for members in alike.groups(batch.pairs):
        todo = _steps(*batch.pairs[members[0]], ways)
        if len(members) >= alike.FEW:
            done = [_together(batch, members, todo, len(ways) > 2)] * len(members)
        else:
            done = [_alone(batch, int(p), todo, len(ways) > 2) for p in members]
        batch.filled[members] = [cells for cells, _ in done]
        counters.steps += sum(cells for cells, _ in done)
        counters.cells += sum(cells for cells, _ in done)
        counters.peak_cells = max(counters.peak_cells, *[most for _, most in done])
        counters.tables += sum(len(tables) for _, tables, _, _ in todo) * len(members)
