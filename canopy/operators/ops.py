"""Selections and rewrites of trees."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from canopy.functions.structure import complete
from canopy.model import Tree


def size_between(trees: DataFrame, low: int, high: int) -> DataFrame:
    """On the flat column n, so files skip by statistics before any array is read."""
    return trees.where(F.col("n").between(low, high))


def depth_between(trees: DataFrame, low: int, high: int) -> DataFrame:
    return trees.where(F.col("max_depth").between(low, high))


def has_label(trees: DataFrame, label: str) -> DataFrame:
    return trees.where(F.array_contains("labels", label))


def label_at(node: int) -> Column:
    return F.get("labels", F.lit(node))


def is_leaf(node: Column) -> Column:
    return F.get("sizes", node) == 1


def subtree_at(trees: DataFrame, node: Column) -> DataFrame:
    """tree_id, labels and sizes of the subtree at a node: a slice of the preorder arrays."""
    size = F.get("sizes", node)
    t = trees.withColumn("_at", node).withColumn("_size", size).where(F.col("_size").isNotNull())
    return t.select("tree_id", F.slice("labels", F.col("_at") + 1, F.col("_size")).alias("labels"), F.slice("sizes", F.col("_at") + 1, F.col("_size")).alias("sizes"))


def path_match(nodes: DataFrame, labels: list[str]) -> DataFrame:
    """(tree_id, node) of nodes whose chain of ancestors, from the top of the chain down, carries ``labels``."""
    cur = nodes.where(F.col("label") == labels[0]).select("tree_id", "node")
    for label in labels[1:]:
        below = nodes.where(F.col("label") == label).select("tree_id", F.col("node").alias("child"), F.col("parent").alias("node"))
        cur = below.join(cur, ["tree_id", "node"]).select("tree_id", F.col("child").alias("node"))
    return cur


def _rewrite(trees: DataFrame, change: Callable[[Tree, list[str]], tuple[list[str], list[int]]]) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for labels, sizes in zip(b.column("labels").to_pylist(), b.column("sizes").to_pylist(), strict=True):
                out.append(change(Tree(np.asarray(sizes, np.int64), np.zeros(len(sizes), np.int64)), labels))
            yield pa.RecordBatch.from_arrays([b.column("tree_id"), pa.array([x for x, _ in out], pa.list_(pa.string())), pa.array([[int(v) for v in y] for _, y in out], pa.list_(pa.int32()))], ["tree_id", "labels", "depths"])

    return complete(trees.select("tree_id", "labels", "sizes").mapInArrow(run, "tree_id bigint, labels array<string>, depths array<int>"))


def relabel(trees: DataFrame, expr: Callable[[Column], Column]) -> DataFrame:
    """New labels by a column function; shape and all shape columns stay."""
    t = trees.withColumn("labels", F.transform("labels", expr)).withColumn("label_keys", F.transform("labels", lambda s: F.xxhash64(s)))
    return t.withColumn("fingerprint", F.xxhash64("sizes", "label_keys"))


def mirror(trees: DataFrame) -> DataFrame:
    def change(t, labels):
        order = t.mirror_order
        return [labels[i] for i in order], t.depths[order].tolist()

    return _rewrite(trees, change)


def truncate_depth(trees: DataFrame, depth: int) -> DataFrame:
    def change(t, labels):
        at = np.flatnonzero(t.depths <= depth)
        return [labels[i] for i in at], t.depths[at].tolist()

    return _rewrite(trees, change)


def prune(trees: DataFrame, drop: Callable[[str], bool]) -> DataFrame:
    """Without the subtrees whose root label ``drop`` takes (the tree's own root stays)."""

    def change(t, labels):
        keep, i = [], 0
        while i < t.n:
            if i and drop(labels[i]):
                i += int(t.sizes[i])
                continue
            keep.append(i)
            i += 1
        return [labels[i] for i in keep], t.depths[keep].tolist()

    return _rewrite(trees, change)


def collapse_unary(trees: DataFrame, sep: str = "/") -> DataFrame:
    """Chains of only children become one node with joined labels."""

    def change(t, labels):
        out_l, out_d, lift, i = [], [], np.zeros(t.n, np.int64), 0
        while i < t.n:
            at, name = i, [labels[i]]
            while t.sizes[i] > 1 and t.sizes[i + 1] == t.sizes[i] - 1:
                i += 1
                name.append(labels[i])
            if i > at:
                lift[i + 1 : i + int(t.sizes[i])] += i - at
            out_l.append(sep.join(name))
            out_d.append(int(t.depths[at] - lift[at]))
            i += 1
        return out_l, out_d

    return _rewrite(trees, change)


def label_cardinality(trees: DataFrame) -> DataFrame:
    x = trees.select(F.explode("labels").alias("label"))
    return x.agg(F.count_distinct("label").alias("labels"), F.count(F.lit(1)).alias("nodes"))


def label_histogram(trees: DataFrame) -> DataFrame:
    """tree_id, label, n."""
    return trees.select("tree_id", F.explode("labels").alias("label")).groupBy("tree_id", "label").agg(F.count(F.lit(1)).alias("n"))


def shared_subtrees(nodes_fp: DataFrame, other_fp: DataFrame, kind: str = "intersect") -> DataFrame:
    """Fingerprints in both, in either or only in the first of two sets (``intersect``, ``union``, ``except``; with ``_all`` repeats count)."""
    how = {"intersect": "intersect", "intersect_all": "intersectAll", "except": "subtract", "except_all": "exceptAll", "union": "union"}[kind]
    out = getattr(nodes_fp, how)(other_fp)
    return out.distinct() if kind == "union" else out


def shared_counts(nodes_fp: DataFrame, other_fp: DataFrame) -> DataFrame:
    """(kind, trees): how many rows ``shared_subtrees`` gives in each of its kinds, all from one count of every fingerprint on either side."""
    c = nodes_fp.columns
    both = nodes_fp.select(*c, F.lit(1).alias("a"), F.lit(0).alias("b")).unionByName(other_fp.select(*c, F.lit(0).alias("a"), F.lit(1).alias("b")))
    x = both.groupBy(*c).agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    a, b = F.col("a"), F.col("b")
    rows = {"except": F.when((a > 0) & (b == 0), 1), "intersect": F.when((a > 0) & (b > 0), 1), "union": F.lit(1), "except_all": F.greatest(a - b, F.lit(0)), "intersect_all": F.least(a, b)}
    one = x.agg(*[F.coalesce(F.sum(v), F.lit(0)).cast("long").alias(k) for k, v in rows.items()])
    return one.select(F.inline(F.array(*[F.struct(F.lit(k).alias("kind"), F.col(k).alias("trees")) for k in rows])))


def stratified_sample(trees: DataFrame, stratum: Column, per: int, key: Column | None = None) -> DataFrame:
    """``per`` trees of each stratum, those with the least digest of their id: the same on every run.  The limit on ranks works before the shuffle."""
    w = Window.partitionBy("stratum").orderBy(F.md5(F.col("tree_id").cast("string")) if key is None else key, "tree_id")
    return trees.withColumn("stratum", stratum).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= per)


def with_labels(trees: DataFrame, labels: DataFrame, key: str, how: str = "left") -> DataFrame:
    """Trees with the columns of a table keyed by tree; ``full`` keeps rows of both sides that have no partner."""
    return trees.join(labels.withColumnRenamed(key, "tree_id"), "tree_id", how)


def to_json(trees: DataFrame, *columns: str) -> DataFrame:
    """tree_id and one JSON text of the named columns."""
    return trees.select("tree_id", F.to_json(F.struct(*columns)).alias("json"))


def distance_matrix(distances: DataFrame) -> DataFrame:
    """A row per left tree, a column per right tree; for small sets."""
    return distances.groupBy("left_id").pivot("right_id").agg(F.first("distance"))
