"""The leaf lane: all tables of one row or one column at once, without tables.

A single node against a subtree is either deleted, and the subtree inserted, or renamed to one of the subtree's nodes, and the others inserted.  So the
distance is the subtree's insertions plus the least of the deletion and of (rename - insertion) over its nodes: a minimum over a stretch of preorder.
Leaves that are keyroots make most of the tables of bushy trees; none of their cells depends on another table.
"""

from __future__ import annotations

import numpy as np

from canopy.lanes.pair import Batch

#: Cells worked on at once.
CHUNK = 4_000_000


def _least_in_subtrees(values: np.ndarray, at: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The least of ``values`` from each place on, over ``size`` places."""
    edges = np.empty(2 * len(at), np.int64)
    edges[::2], edges[1::2] = at, at + size
    return np.minimum.reduceat(np.append(values, 0), edges)[::2]


def _side(batch: Batch, rows: bool) -> None:
    """Leaf keyroots of the left trees against all nodes of the right ones (``rows``), or the other way round."""
    first0, second0 = (batch.x0, batch.y0) if rows else (batch.y0, batch.x0)
    n2 = batch.ny if rows else batch.nx
    size2 = batch.sy if rows else batch.sx
    cost1, cost2 = (batch.dele, batch.ins) if rows else (batch.ins, batch.dele)
    trees = [x if rows else y for x, y in batch.pairs]
    found = [t.keyroots[t.sizes[t.keyroots] == 1] for t in trees]
    pair = np.repeat(np.arange(len(trees)), [len(f) for f in found])
    leaf = np.concatenate(found).astype(np.int64) if found else np.zeros(0, np.int64)
    total = np.concatenate(([0], np.cumsum(cost2)))
    m = batch.ny
    width = n2[pair]
    mark = np.cumsum(width) // CHUNK
    for part in np.split(np.arange(len(leaf)), np.flatnonzero(np.diff(mark)) + 1):
        if not len(part):
            continue
        p, k, w = pair[part], leaf[part], width[part]
        start = np.cumsum(w) - w
        own = np.repeat(np.arange(len(part)), w)
        at = np.arange(int(w.sum()))
        node = at - start[own]
        g1, g2 = first0[p][own] + k[own], second0[p][own] + node
        ren = batch.rename(g1, g2) if rows else batch.rename(g2, g1)
        size = size2[g2]
        best = np.minimum(cost1[g1], _least_in_subtrees(ren - cost2[g2], at, size)) + total[g2 + size] - total[g2]
        i, j = (k[own], node) if rows else (node, k[own])
        batch.D[batch.d0[p][own] + i * m[p][own] + j] = best


def leaves(batch: Batch) -> None:
    """Distances of every leaf keyroot of either tree to every node of the other."""
    _side(batch, True)
    _side(batch, False)
