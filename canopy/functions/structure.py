"""From preorder labels and depths to complete trees, and from trees to node, keyroot and edge tables.

A tree is one row with array columns; everything here is a narrow Arrow step over such rows.  Only trees whose nodes are spread over
several rows need a shuffle, once, to bring a tree's nodes together.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from canopy.model import NODES, TREES, Tree, from_depths, require

_ARRAYS = "sizes array<int>, keyroots array<int>, kr_height array<int>, max_depth int, height int, sum_sub bigint, sum_sub_left bigint"


#: Depth up to which trees are handled depth by depth; deeper ones go node by node.
LEVELS = 64


def _shapes(depths: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, ...]:
    """(sizes, keyroot flags, heights of all nodes in the tree of keyroots, nodes with a left sibling or none above) of trees laid end to end, all at once.

    A subtree ends before the next node that is no deeper, or with its tree.  Heights pass from the deepest nodes up: a last child is on its parent's
    spine and hands on its own height, any other child is a keyroot inside and adds one.
    """
    n = len(depths)
    tree = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    deep = np.zeros(len(offsets) - 1, bool)
    deep[tree[(depths > LEVELS) | (depths < 0)]] = True
    if deep.any():
        out = np.zeros(n, np.int64), np.zeros(n, bool), np.zeros(n, np.int64), np.ones(n, bool)
        flat = ~deep[tree]
        for o, v in zip(out, _shapes(depths[flat], np.concatenate(([0], np.cumsum(np.diff(offsets)[~deep])))), strict=True):
            o[flat] = v
        for k in np.flatnonzero(deep).tolist():
            a, b = int(offsets[k]), int(offsets[k + 1])
            t = from_depths(depths[a:b])
            out[0][a:b], out[1][a:b] = t.sizes, t.owner == np.arange(t.n)
            out[2][a + t.keyroots], out[3][a:b] = t.heights, (t.parents < 0) | (t.parents != np.arange(-1, t.n - 1))
        return out
    start = np.zeros(n + 1, bool)
    start[offsets[offsets < n]] = True
    sizes = np.ones(n, np.int64)
    height = np.zeros(n, np.int64)
    deepest = int(depths.max(initial=0))
    for d in range(deepest + 1):
        ends = np.append(np.flatnonzero((depths <= d) | start[:-1]), n)
        at = np.flatnonzero(depths[ends[:-1]] == d)
        sizes[ends[at]] = ends[at + 1] - ends[at]
    reach = np.arange(n) + sizes
    inner = np.zeros(n, bool)  # not the last child of a parent: a keyroot
    parent = np.full(n, -1, np.int64)
    for d in range(deepest, 0, -1):
        kids = np.flatnonzero(depths == d)
        # the parent is the nearest node before that is less deep, if it is in the same tree and its subtree holds the child
        above = np.flatnonzero((depths < d) | start[:-1])
        at = np.searchsorted(above, kids, side="left") - 1
        up = np.where(at >= 0, above[np.maximum(at, 0)], -1)
        held = (up >= 0) & (reach[up] > kids) & (depths[up] < d) & ~start[kids]
        parent[kids] = np.where(held, up, -1)
        kids, up = kids[held], up[held]
        add = (reach[kids] != reach[up]).astype(np.int64)
        np.maximum.at(height, up, height[kids] + add)
    has = parent >= 0
    inner[has] = reach[has.nonzero()[0]] != reach[parent[has]]
    left = np.ones(n, bool)
    left[1:] = ~has[1:] | (parent[1:] != np.arange(n - 1))
    return sizes, inner | ~has, height, left


def _shape(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        column = b.column("depths")
        ends = column.offsets.to_numpy().astype(np.int64)
        depths = column.values.to_numpy(zero_copy_only=False)[ends[0] : ends[-1]].astype(np.int64)
        ends = ends - ends[0]
        sizes, key, height, left = _shapes(depths, ends)
        at = np.flatnonzero(key)
        key_ends = np.concatenate(([0], np.cumsum(key)))[ends]

        def per_tree(f: np.ufunc, values: np.ndarray) -> np.ndarray:
            full = np.flatnonzero(np.diff(ends) > 0)
            out = np.zeros(len(ends) - 1, np.int64)
            if len(full):
                out[full] = f.reduceat(values, ends[full])
            return out

        lists = lambda o, v: pa.ListArray.from_arrays(pa.array(o, pa.int32()), pa.array(v, pa.int32()))
        arrays = [lists(ends, sizes), lists(key_ends, at - np.repeat(ends[:-1], np.diff(key_ends))), lists(key_ends, height[at])]
        arrays += [pa.array(per_tree(np.maximum, x), pa.int32()) for x in (depths, np.where(key, height, 0))]
        arrays += [pa.array(per_tree(np.add, np.where(x, sizes, 0)), pa.int64()) for x in (key, left)]
        names = ["sizes", "keyroots", "kr_height", "max_depth", "height", "sum_sub", "sum_sub_left"]
        yield pa.RecordBatch.from_arrays([b.column("tree_id"), b.column("labels"), *arrays], ["tree_id", "labels", *names])


def complete(packed: DataFrame) -> DataFrame:
    """(tree_id, labels, depths) → TREES."""
    require(packed, "tree_id", "labels", "depths")
    t = packed.select(F.col("tree_id").cast("long").alias("tree_id"), "labels", F.col("depths").cast("array<int>").alias("depths"))
    t = t.mapInArrow(_shape, f"tree_id bigint, labels array<string>, {_ARRAYS}")
    t = t.withColumn("n", F.size("labels")).withColumn("label_keys", F.transform("labels", lambda s: F.xxhash64(s)))
    t = t.withColumn("fingerprint", F.xxhash64("sizes", "label_keys"))
    return t.select(*[c.split()[0] for c in TREES.split(", ")])


def parsed(df: DataFrame, tree_id: str, source: str, parser: Callable[[str], tuple[list[str], list[int]]]) -> DataFrame:
    """TREES from one value per row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            both = [parser(v) for v in b.column("source").to_pylist()]
            arrays = [b.column("tree_id"), pa.array([x for x, _ in both], pa.list_(pa.string())), pa.array([y for _, y in both], pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays(arrays, ["tree_id", "labels", "depths"])

    d = df.select(F.col(tree_id).cast("long").alias("tree_id"), F.col(source).cast("string").alias("source"))
    return complete(d.mapInArrow(run, "tree_id bigint, labels array<string>, depths array<int>"))


def from_paths(paths: DataFrame) -> DataFrame:
    """TREES from rows (tree_id, path, label): path is the array of sibling places from the root down, empty at the root."""
    require(paths, "tree_id", "path", "label")
    g = paths.groupBy("tree_id").agg(F.array_sort(F.collect_list(F.struct(F.col("path").cast("array<int>").alias("path"), "label"))).alias("x"))
    return complete(g.select("tree_id", F.col("x.label").alias("labels"), F.transform("x", lambda e: F.size(e["path"])).alias("depths")))


def number(edges: DataFrame, order: list[str] | None = None) -> DataFrame:
    """TREES from edges (tree_id, id, parent_id or null at the root, label, order columns).  Siblings in the stated order, then by id."""
    order = order or []
    e = require(edges, "tree_id", "id", "parent_id", "label", *order)
    key = F.struct(*order, "id").alias("key")
    g = e.groupBy("tree_id").agg(F.array_sort(F.collect_list(F.struct(key, F.col("id").cast("string").alias("id"), F.col("parent_id").cast("string").alias("parent_id"), "label"))).alias("x"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: tuple[list, list] = ([], [])
            for tree, rows in zip(b.column("tree_id").to_pylist(), b.column("x").to_pylist(), strict=True):
                kids: dict[str | None, list] = {}
                for r in rows:
                    kids.setdefault(r["parent_id"], []).append(r)
                roots = kids.get(None, [])
                if len(roots) != 1:
                    raise ValueError(f"tree {tree} has {len(roots)} roots")
                labels, depths, stack = [], [], [(roots[0], 0)]
                while stack:
                    r, d = stack.pop()
                    labels.append(r["label"])
                    depths.append(d)
                    stack.extend((c, d + 1) for c in reversed(kids.get(r["id"], [])))
                if len(labels) != len(rows):
                    raise ValueError(f"tree {tree}: {len(rows) - len(labels)} nodes hang on a cycle or on no parent")
                out[0].append(labels)
                out[1].append(depths)
            yield pa.RecordBatch.from_arrays([b.column("tree_id"), pa.array(out[0], pa.list_(pa.string())), pa.array(out[1], pa.list_(pa.int32()))], ["tree_id", "labels", "depths"])

    g = g.select(F.col("tree_id").cast("long").alias("tree_id"), F.transform("x", lambda r: F.struct(r["id"].alias("id"), r["parent_id"].alias("parent_id"), r["label"].alias("label"))).alias("x"))
    return complete(g.mapInArrow(run, "tree_id bigint, labels array<string>, depths array<int>"))


def trees_of(batch: pa.RecordBatch, sizes: str = "sizes", keys: str = "label_keys") -> list[Tree]:
    """Kernel trees of an Arrow batch."""
    s, k = batch.column(sizes), batch.column(keys)
    both = [(c.offsets.to_numpy().tolist(), np.asarray(c.values.to_numpy(zero_copy_only=False), np.int64)) for c in (s, k)]
    (at, size), (_, key) = both
    other = both[1][0]
    return [Tree(size[at[r] : at[r + 1]], key[other[r] : other[r + 1]]) for r in range(batch.num_rows)]


def _per_tree(trees: DataFrame, schema: str, emit: Callable[[Tree, list[str]], dict[str, np.ndarray | list]]) -> DataFrame:
    """Rows of each tree: tree_id and the columns that ``emit`` gives."""
    names = [c.split()[0] for c in schema.split(", ")]
    kinds = {"bigint": pa.int64(), "int": pa.int32(), "string": pa.string(), "boolean": pa.bool_()}
    types = [kinds[c.split()[1]] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols: dict[str, list] = {c: [] for c in names}
            for tree_id, t, labels in zip(b.column("tree_id").to_pylist(), trees_of(b), b.column("labels").to_pylist(), strict=True):
                rows = emit(t, labels)
                n = len(next(iter(rows.values())))
                cols["tree_id"] += [tree_id] * n
                for c, v in rows.items():
                    cols[c] += v.tolist() if isinstance(v, np.ndarray) else v
            yield pa.RecordBatch.from_arrays([pa.array(cols[c], k) for c, k in zip(names, types, strict=True)], names)

    return trees.select("tree_id", "labels", "label_keys", "sizes").mapInArrow(run, schema)


def _nodes(t: Tree, labels: list[str]) -> dict:
    parents = t.parents
    place, seen = np.zeros(t.n, np.int64), {}
    for i, p in enumerate(parents.tolist()):
        place[i] = seen.get(p, 0)
        seen[p] = place[i] + 1
    every = np.arange(t.n)
    return {"node": every, "parent": parents, "ord": place, "depth": t.depths, "label": labels, "size": t.sizes, "rl": t.reach, "is_keyroot": t.owner == every, "owner": t.owner}


def nodes(trees: DataFrame) -> DataFrame:
    """TREE_NODES: a row per node with parent, place among siblings, depth, size, reach, keyroot flag and owner."""
    return _per_tree(trees, NODES, _nodes)


def keyroot_subtrees(trees: DataFrame) -> DataFrame:
    """(tree_id, k, size, rl, height) of each keyroot, from the arrays alone."""
    z = trees.select("tree_id", "sizes", F.explode(F.arrays_zip("keyroots", "kr_height")).alias("z"))
    size = F.get("sizes", F.col("z.keyroots"))
    return z.select("tree_id", F.col("z.keyroots").alias("k"), size.alias("size"), (F.col("z.keyroots") + size - 1).alias("rl"), F.col("z.kr_height").alias("height"))


def keyroot_tree(trees: DataFrame) -> DataFrame:
    """(tree_id, k, kr_parent): the tree that is left when all other nodes are contracted away."""
    return _per_tree(trees, "tree_id bigint, k int, kr_parent int", lambda t, _: {"k": t.keyroots, "kr_parent": t.keyroot_parents})


def pairwise_heights(t: Tree) -> np.ndarray:
    """Heights by comparing every two keyroots, quadratic: the older way, kept as a check of the linear one."""
    kr, reach = t.keyroots, t.reach
    out = np.zeros(len(kr), np.int64)
    for i in range(len(kr) - 1, -1, -1):
        inside = (kr > kr[i]) & (reach[kr] <= reach[kr[i]])
        out[i] = out[inside].max(initial=-1) + 1
    return out


def heights(trees: DataFrame, method: str = "stack") -> DataFrame:
    """(tree_id, k, height) by one pass over the keyroots, or ``pairwise``."""
    how = {"stack": lambda t: t.heights, "pairwise": pairwise_heights}[method]
    return _per_tree(trees, "tree_id bigint, k int, height int", lambda t, _: {"k": t.keyroots, "height": how(t)})


# The same by plain DataFrame operations on a node table, for node tables that never were arrays.
def with_reach(nodes: DataFrame) -> DataFrame:
    """size and rl of (tree_id, node, parent, depth) rows: a subtree ends before the next node that is no deeper.  Linear: one stack pass per tree."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sizes = [from_depths(d).sizes.astype(np.int32) for d in b.column("depths").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("tree_id"), b.column("numbers"), pa.array(sizes, pa.list_(pa.int32()))], ["tree_id", "numbers", "sizes"])

    g = nodes.groupBy("tree_id").agg(F.array_sort(F.collect_list(F.struct("node", "depth"))).alias("x"))
    g = g.select(F.col("tree_id").cast("long").alias("tree_id"), F.col("x.node").alias("numbers"), F.transform("x", lambda e: e["depth"].cast("int")).alias("depths"))
    g = g.select("tree_id", F.transform("numbers", lambda v: v.cast("int")).alias("numbers"), "depths").mapInArrow(run, "tree_id bigint, numbers array<int>, sizes array<int>")
    each = g.select("tree_id", F.explode(F.arrays_zip("numbers", "sizes")).alias("z")).select("tree_id", F.col("z.numbers").alias("node"), F.col("z.sizes").alias("size"))
    return nodes.join(each, ["tree_id", "node"]).withColumn("rl", F.col("node") + F.col("size") - 1)


def with_keyroots(nodes: DataFrame) -> DataFrame:
    """is_keyroot: the root, and every node with a right sibling."""
    from pyspark.sql import Window

    right = F.lead("ord").over(Window.partitionBy("tree_id", "parent").orderBy("ord"))
    return nodes.withColumn("is_keyroot", (F.col("parent") < 0) | right.isNotNull())


def with_owner(nodes: DataFrame) -> DataFrame:
    """owner: the first node with the same reach."""
    from pyspark.sql import Window

    return nodes.withColumn("owner", F.min("node").over(Window.partitionBy("tree_id", "rl")))


def profile(trees: DataFrame) -> DataFrame:
    """Characteristics of a set of trees: how many, nodes, depths."""
    return trees.agg(
        F.count(F.lit(1)).alias("trees"), F.max("max_depth").cast("bigint").alias("max_depth"), F.avg("max_depth").alias("avg_depth"), F.avg("n").alias("avg_nodes"),
        F.max("n").cast("bigint").alias("max_nodes"), F.max("height").cast("bigint").alias("max_height"), F.sum("sum_sub").alias("sum_sub"),
    )
