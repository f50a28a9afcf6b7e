"""Lower and upper bounds of the distance from cheap facts about single trees.

Lower bounds hold for unit cost; other costs scale them by their least operation.  A histogram of depths would not be a bound: deleting
one inner node lifts a whole subtree.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from canopy.functions.structure import trees_of
from canopy.lanes import alike
from canopy.model import Tree
from canopy.operators.distance import BATCH_CELLS
from canopy.operators.pairs import attach
from canopy.plans.balance import spread, tasks

LOWER = ("size", "labels", "leaves", "height", "sequence", "branches")


def label_bound() -> Column:
    """max(n, m) minus the common labels, counted with repeats."""
    common = F.aggregate(
        F.array_distinct("l_label_keys"),
        F.lit(0),
        lambda s, k: s + F.least(F.size(F.filter("l_label_keys", lambda x: x == k)), F.size(F.filter("r_label_keys", lambda x: x == k))),
    )
    return F.greatest("l_n", "r_n") - common


def string_distance(a: np.ndarray, b: np.ndarray) -> int:
    """Edit distance of two label sequences, a row per step."""
    row = np.arange(len(b) + 1)
    at = np.arange(len(b) + 1)
    for k, x in enumerate(a, 1):
        new = row + 1
        new[1:] = np.minimum(new[1:], row[:-1] + (b != x))
        new[0] = k
        row = np.minimum.accumulate(new - at) + at
    return int(row[-1])


def postorder(t: Tree) -> np.ndarray:
    """Labels in postorder: nodes by where their subtree ends, inner ones last."""
    return t.labels[np.lexsort((-np.arange(t.n), t.reach))]


def branches(t: Tree) -> dict[tuple[int, int, int], int]:
    """(label, first child's label, right sibling's label) of each node, counted; an edit touches at most five."""
    out: dict[tuple[int, int, int], int] = {}
    reach, parents = t.reach, t.parents
    for i in range(t.n):
        child = int(t.labels[i + 1]) if t.sizes[i] > 1 else 0
        nxt = int(reach[i]) + 1
        sibling = int(t.labels[nxt]) if nxt < t.n and parents[nxt] == parents[i] else 0
        key = (int(t.labels[i]), child, sibling)
        out[key] = out.get(key, 0) + 1
    return out


def _leaves(t: Tree) -> int:
    return int((t.sizes == 1).sum())


def lower_of(x: Tree, y: Tree, kinds: tuple[str, ...]) -> int:
    """The greatest of the chosen bounds that need more than expressions."""
    best = 0
    if "leaves" in kinds:
        best = max(best, abs(_leaves(x) - _leaves(y)))
    if "height" in kinds:
        best = max(best, abs(int(x.depths.max()) - int(y.depths.max())))
    if "sequence" in kinds:
        best = max(best, string_distance(x.labels, y.labels), string_distance(postorder(x), postorder(y)))
    if "branches" in kinds:
        a, b = branches(x), branches(y)
        best = max(best, -(-sum(abs(a.get(k, 0) - b.get(k, 0)) for k in a.keys() | b.keys()) // 5))
    return best


def upper_of(x: Tree, y: Tree) -> int:
    """Cost of the best mapping that keeps levels: roots meet, children are aligned in order, the rest is deleted or inserted."""
    def kids(t: Tree) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in range(t.n)]
        for i, p in enumerate(t.parents.tolist()):
            if p >= 0:
                out[p].append(i)
        return out

    kx, ky = kids(x), kids(y)
    d: dict[tuple[int, int], int] = {}
    by_depth: dict[int, list[int]] = {}
    for j, dep in enumerate(y.depths.tolist()):
        by_depth.setdefault(dep, []).append(j)
    for i in range(x.n - 1, -1, -1):
        for j in reversed(by_depth.get(int(x.depths[i]), [])):
            a, b = kx[i], ky[j]
            row = [0]
            for q in b:
                row.append(row[-1] + int(y.sizes[q]))
            for p in a:
                new = [row[0] + int(x.sizes[p])]
                for k, q in enumerate(b, 1):
                    new.append(min(row[k] + int(x.sizes[p]), new[k - 1] + int(y.sizes[q]), row[k - 1] + d[p, q]))
                row = new
            d[i, j] = row[-1] + int(x.labels[i] != y.labels[j])
    return min(d[0, 0], x.n + y.n)


def _labels(pairs: list[tuple[Tree, Tree]], side: int) -> np.ndarray:
    """Labels of one side's trees, all of one shape: a row per node, a column per pair."""
    return np.stack([p[side].labels for p in pairs], axis=1)


def _strings(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """``string_distance`` of the columns of a and b."""
    row = np.repeat(np.arange(len(b) + 1)[:, None], a.shape[1], axis=1)
    for k, x in enumerate(a, 1):
        new = row + 1
        np.minimum(new[1:], row[:-1] + (b != x), out=new[1:])
        new[0] = k
        for q in range(1, len(b) + 1):
            np.minimum(new[q], new[q - 1] + 1, out=new[q])
        row = new
    return row[-1]


def _branch_keys(t: Tree, labels: np.ndarray) -> np.ndarray:
    """What ``branches`` counts, for all columns of ``labels``: (label, first child's, right sibling's) by node and column."""
    parents, nxt = t.parents, t.reach + 1
    child = np.where((t.sizes > 1)[:, None], labels[np.minimum(np.arange(t.n) + 1, t.n - 1)], 0)
    at = np.minimum(nxt, t.n - 1)
    sibling = np.where(((nxt < t.n) & (parents[at] == parents))[:, None], labels[at], 0)
    return np.stack([labels, child, sibling])


def lower_alike(pairs: list[tuple[Tree, Tree]], kinds: tuple[str, ...]) -> np.ndarray:
    """``lower_of`` for pairs whose trees have one shape each."""
    x, y = pairs[0]
    lx, ly = _labels(pairs, 0), _labels(pairs, 1)
    best = np.full(len(pairs), lower_of(x, y, tuple(k for k in kinds if k in ("leaves", "height"))))
    if "sequence" in kinds:
        post = lambda t: np.lexsort((-np.arange(t.n), t.reach))
        best = np.maximum(best, np.maximum(_strings(lx, ly), _strings(lx[post(x)], ly[post(y)])))
    if "branches" in kinds:
        keys = np.concatenate((_branch_keys(x, lx), _branch_keys(y, ly)), axis=1)
        _, code = np.unique(keys, return_inverse=True)
        first, child, sibling = code.reshape(3, -1)
        wide = int(code.max()) + 1
        _, code = np.unique(first * wide + child, return_inverse=True)
        _, code = np.unique(code * wide + sibling, return_inverse=True)
        own = np.tile(np.arange(len(pairs)), x.n + y.n)
        every, place = np.unique(own * (int(code.max()) + 1) + code, return_inverse=True)
        net = np.abs(np.bincount(place, np.repeat([1, -1], [x.n * len(pairs), y.n * len(pairs)]))).astype(np.int64)
        apart = np.bincount(every // (int(code.max()) + 1), net, len(pairs)).astype(np.int64)
        best = np.maximum(best, -(-apart // 5))
    return best


def upper_alike(pairs: list[tuple[Tree, Tree]]) -> np.ndarray:
    """``upper_of`` for pairs whose trees have one shape each."""
    x, y = pairs[0]
    lx, ly = _labels(pairs, 0), _labels(pairs, 1)
    kx, ky = ([np.flatnonzero(t.parents == i).tolist() for i in range(t.n)] for t in (x, y))
    size_x, size_y, depth_x, depth_y = x.sizes.tolist(), y.sizes.tolist(), x.depths.tolist(), y.depths.tolist()
    d: dict[tuple[int, int], np.ndarray] = {}
    for i in range(x.n - 1, -1, -1):
        for j in range(y.n - 1, -1, -1):
            if depth_x[i] != depth_y[j]:
                continue
            row = [np.zeros(len(pairs), np.int64)]
            for q in ky[j]:
                row.append(row[-1] + size_y[q])
            for p in kx[i]:
                new = [row[0] + size_x[p]]
                for k, q in enumerate(ky[j], 1):
                    new.append(np.minimum(np.minimum(row[k] + size_x[p], new[k - 1] + size_y[q]), row[k - 1] + d[p, q]))
                row = new
            d[i, j] = row[-1] + (lx[i] != ly[j])
    return np.minimum(d[0, 0], x.n + y.n)


def _each(pairs: list[tuple[Tree, Tree]], one: Callable, alike_: Callable) -> np.ndarray:
    """``alike_`` on the pairs of each shape, ``one`` where they are few."""
    out = np.zeros(len(pairs), np.int64)
    for members in alike.groups(pairs):
        mine = [pairs[p] for p in members]
        out[members] = alike_(mine) if len(mine) >= alike.FEW else [one(*p) for p in mine]
    return out


def _columns(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    a = attach(pairs, trees, ["n", "sizes", "label_keys"])
    # folded pairs are written already, so their work can be counted
    parts = tasks(pairs, trees, BATCH_CELLS) if "alike" in pairs.columns else int(trees.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return spread(a.withColumn("cost", F.col("l_n").cast("long") * F.col("r_n")), parts)


def lower(pairs: DataFrame, trees: DataFrame, kinds: tuple[str, ...] = LOWER, scale: float = 1.0) -> DataFrame:
    """pair_id, left_id, right_id, lower.  size and labels are expressions; the rest is one Arrow step."""
    a = _columns(pairs, trees)
    cheap = [F.lit(0)]
    if "size" in kinds:
        cheap.append(F.abs(F.col("l_n") - F.col("r_n")))
    if "labels" in kinds:
        cheap.append(label_bound())
    a = a.withColumn("cheap", F.greatest(*cheap, F.lit(0)).cast("long"))
    dear = tuple(k for k in kinds if k not in ("size", "labels"))
    if dear:

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                both = list(zip(trees_of(b, "l_sizes", "l_label_keys"), trees_of(b, "r_sizes", "r_label_keys"), strict=True))
                v = np.maximum(b.column("cheap").to_numpy(), _each(both, lambda x, y: lower_of(x, y, dear), lambda p: lower_alike(p, dear)))
                yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("pair_id", "left_id", "right_id")), pa.array(v, pa.int64())], ["pair_id", "left_id", "right_id", "cheap"])

        a = a.select("pair_id", "left_id", "right_id", "cheap", "l_sizes", "l_label_keys", "r_sizes", "r_label_keys").mapInArrow(run, "pair_id bigint, left_id bigint, right_id bigint, cheap bigint")
    return a.select("pair_id", "left_id", "right_id", (F.col("cheap") * scale).alias("lower"))


def upper(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    """pair_id, left_id, right_id, upper (unit cost)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v = _each(list(zip(trees_of(b, "l_sizes", "l_label_keys"), trees_of(b, "r_sizes", "r_label_keys"), strict=True)), upper_of, upper_alike)
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("pair_id", "left_id", "right_id")), pa.array(v, pa.float64())], ["pair_id", "left_id", "right_id", "upper"])

    return _columns(pairs, trees).select("pair_id", "left_id", "right_id", "l_sizes", "l_label_keys", "r_sizes", "r_label_keys").mapInArrow(run, "pair_id bigint, left_id bigint, right_id bigint, upper double")
