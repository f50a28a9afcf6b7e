"""Joins by tree distance.  Candidates come from label prefixes or size bands, bounds thin them from cheap to dear, only the rest is computed."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from canopy.costs import CostModel, UnitCost
from canopy.operators import bounds
from canopy.operators.distance import tree_distance
from canopy.session import cut

#: Rows of a side that a nested-loop join may have at most.
SMALL_SIDE = 10_000


def size_band(left: DataFrame, right: DataFrame, tau: float) -> DataFrame:
    """Pairs whose sizes differ by at most tau: an equi-join on bands of that width, each left tree in three of them."""
    width = max(1, int(tau))
    a = left.select(F.col("tree_id").alias("left_id"), F.col("n").alias("ln"), F.explode(F.expr(f"array(n div {width} - 1, n div {width}, n div {width} + 1)")).alias("band"))
    b = right.select(F.col("tree_id").alias("right_id"), F.col("n").alias("rn"), F.expr(f"n div {width}").alias("band"))
    p = a.join(b, "band").where(F.abs(F.col("ln") - F.col("rn")) <= tau)
    return p.select(F.xxhash64("left_id", "right_id").alias("pair_id"), "left_id", "right_id")


def _prefix_elements(trees: DataFrame, most: int) -> DataFrame:
    """(tree_id, n, element): the first ``most`` + 1 numbered labels of each tree in hash order; trees of at most ``most`` nodes also have element 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for keys in b.column("label_keys"):
                k = np.sort(keys.values.to_numpy().view(np.uint64))
                first = np.concatenate(([0], np.flatnonzero(k[1:] != k[:-1]) + 1))
                nth = np.arange(len(k)) - np.repeat(first, np.diff(np.append(first, len(k))))
                e = (k ^ (nth.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xBF58476D1CE4E5B9)
                e = np.sort(e ^ (e >> np.uint64(31)))[: most + 1].view(np.int64)
                out.append(np.append(e, 0) if len(k) <= most else e)
            yield pa.RecordBatch.from_arrays([b.column("tree_id"), b.column("n"), pa.array(out, pa.list_(pa.int64()))], ["tree_id", "n", "elements"])

    e = trees.select("tree_id", "n", "label_keys").mapInArrow(run, "tree_id bigint, n int, elements array<bigint>")
    return e.select("tree_id", "n", F.explode(F.array_distinct("elements")).alias("element"))


def label_prefix(left: DataFrame, right: DataFrame, operations: float) -> DataFrame:
    """Pairs that can be within so many operations by their labels: numbered labels in one order for all trees, a prefix of each must meet.

    Each operation takes at most one label out of what two trees have in common, so trees within r operations share all but r of the larger one's labels, hence one of
    their first r + 1 - unless the larger has no more than r nodes, and such trees meet at an element of their own.
    """
    r = int(operations)
    a = _prefix_elements(left, r).select(F.col("tree_id").alias("left_id"), F.col("n").alias("ln"), "element")
    b = _prefix_elements(right, r).select(F.col("tree_id").alias("right_id"), F.col("n").alias("rn"), "element")
    p = a.join(b, "element").where(F.abs(F.col("ln") - F.col("rn")) <= operations).select("left_id", "right_id").distinct()
    return p.select(F.xxhash64("left_id", "right_id").alias("pair_id"), "left_id", "right_id")


def _one_of_each(trees: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(one tree per shape and labels, tree_id → that tree's id)."""
    w = Window.partitionBy("fingerprint", "sizes", "label_keys")
    groups = trees.select("tree_id", F.min("tree_id").over(w).alias("rep"))
    return trees.join(groups.where("tree_id = rep").select("tree_id"), "tree_id", "left_semi"), groups


def within(left: DataFrame, right: DataFrame, tau: float, cost: CostModel | None = None, kinds: tuple[str, ...] = ("size", "labels", "sequence"), fold: bool = True, bands: bool = True) -> DataFrame:
    """left_id, right_id, distance of all pairs at distance at most tau.

    Equal trees fold first, so copies meet once.  Candidates share labels where every operation has a least cost, else they are close in size where insertions and
    deletions have one.  Bounds apply only where the cost model has a least operation.
    """
    cost = cost or UnitCost()
    scale = min(cost.least_indel, cost.least_rename) if cost.least_rename else cost.least_indel
    lt, lg = _one_of_each(left) if fold else (left, None)
    rt, rg = _one_of_each(right) if fold else (right, None)
    reach = tau / cost.least_indel if cost.least_indel else None
    if bands and reach is not None and cost.least_rename:
        p = label_prefix(lt, rt, tau / min(cost.least_indel, cost.least_rename))
    elif bands and reach is not None:
        p = size_band(lt, rt, reach)
    else:
        p = theta(lt.select(F.col("tree_id").alias("left_id")), rt.select(F.col("tree_id").alias("right_id")), F.lit(True)).withColumn("pair_id", F.xxhash64("left_id", "right_id"))
    every = cut(lt.unionByName(rt).dropDuplicates(["tree_id"]))
    p = cut(p)
    if scale and kinds:
        p = p.join(bounds.lower(p, every, kinds, scale).where(F.col("lower") <= tau).select("pair_id"), "pair_id", "left_semi")
    d = tree_distance(p, every, cost, tau=tau, direction="auto").where(F.col("distance").isNotNull()).select("left_id", "right_id", "distance")
    if fold:
        d = d.join(lg.select(F.col("rep").alias("left_id"), F.col("tree_id").alias("l")), "left_id").join(rg.select(F.col("rep").alias("right_id"), F.col("tree_id").alias("r")), "right_id")
        d = d.select(F.col("l").alias("left_id"), F.col("r").alias("right_id"), "distance")
    return d


def self_within(trees: DataFrame, tau: float, cost: CostModel | None = None, **how) -> DataFrame:
    return within(trees, trees, tau, cost, **how).where("left_id < right_id")


def semi(left: DataFrame, right: DataFrame, tau: float, cost: CostModel | None = None) -> DataFrame:
    """Left trees with some right tree within tau."""
    return left.join(within(left, right, tau, cost).select(F.col("left_id").alias("tree_id")).distinct(), "tree_id", "left_semi")


def anti(left: DataFrame, right: DataFrame, tau: float, cost: CostModel | None = None) -> DataFrame:
    return left.join(within(left, right, tau, cost).select(F.col("left_id").alias("tree_id")).distinct(), "tree_id", "left_anti")


def knn(queries: DataFrame, corpus: DataFrame, k: int, cost: CostModel | None = None, first_tau: float = 2.0) -> DataFrame:
    """left_id, right_id, distance, rank: the k nearest corpus trees of each query (ties by id).

    The radius doubles until every query has k trees within it; a query with k is done, as no tree outside its radius can be nearer.
    """
    corpus, open_q = cut(corpus), cut(queries)
    want, tau, done = min(k, corpus.count()), first_tau, None
    while True:
        near = cut(within(open_q, corpus, tau, cost))
        full = near.groupBy("left_id").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") >= want).select(F.col("left_id").alias("tree_id"))
        hit = near.join(full.withColumnRenamed("tree_id", "left_id"), "left_id", "left_semi")
        done = hit if done is None else done.unionByName(hit)
        open_q = cut(open_q.join(full, "tree_id", "left_anti"))
        if not open_q.limit(1).count():
            break
        tau *= 2
    w = Window.partitionBy("left_id").orderBy("distance", "right_id")
    return done.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def exact_groups(trees: DataFrame) -> DataFrame:
    """tree_id, group_id (least tree_id with equal shape and labels), group_size."""
    g = trees.groupBy("fingerprint", "sizes", "label_keys").agg(F.min("tree_id").alias("group_id"), F.count(F.lit(1)).alias("group_size"))
    return trees.join(g, ["fingerprint", "sizes", "label_keys"]).select("tree_id", "group_id", "group_size")


def ancestor(nodes: DataFrame) -> DataFrame:
    """(tree_id, ancestor, descendant) - interval containment inside a tree."""
    a = nodes.select("tree_id", F.col("node").alias("ancestor"), "rl")
    b = nodes.select("tree_id", F.col("node").alias("descendant"))
    return a.join(b, "tree_id").where("descendant > ancestor and descendant <= rl").select("tree_id", "ancestor", "descendant")


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """``left`` with the right ``value`` of the same key at the latest time not after its own: one window, no range join."""
    both = left.select(key, ts, F.lit(1).alias("side"), F.lit(None).cast(right.schema[value].dataType).alias(value), F.struct(*left.columns).alias("row"))
    both = both.unionByName(right.select(key, ts, F.lit(0).alias("side"), value).withColumn("row", F.lit(None).cast(both.schema["row"].dataType)))
    w = Window.partitionBy(key).orderBy(ts, "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("side = 1").select("row.*", value)


def interval(left: DataFrame, right: DataFrame, key: str, start: str, end: str, bucket_seconds: int) -> DataFrame:
    """Pairs of one key whose [start, end] overlap: both sides in time buckets, kept in the bucket where the overlap begins.

    Buckets are of whole seconds; the overlap itself is decided on the times as they are, to their last fraction.
    """

    def place(at: str | Column) -> Column:
        return F.floor(F.unix_timestamp(at) / bucket_seconds)

    def spread(df: DataFrame, p: str) -> DataFrame:
        s, e = F.col(start).cast("timestamp"), F.col(end).cast("timestamp")
        d = df.select(key, *[F.col(c).alias(f"{p}_{c}") for c in df.columns if c != key], s.alias(f"{p}_s"), e.alias(f"{p}_e"))
        return d.withColumn("bucket", F.explode(F.sequence(place(f"{p}_s"), place(f"{p}_e"))))

    j = spread(left, "l").join(spread(right, "r"), [key, "bucket"])
    first = place(F.greatest("l_s", "r_s"))
    return j.where((F.col("l_s") <= F.col("r_e")) & (F.col("r_s") <= F.col("l_e")) & (F.col("bucket") == first)).drop("bucket", "l_s", "l_e", "r_s", "r_e")


def theta(left: DataFrame, right: DataFrame, condition: Column, most: int = SMALL_SIDE) -> DataFrame:
    """Any condition, by nested loop against a right side of at most ``most`` rows (checked)."""
    if right.limit(most + 1).count() > most:
        raise ValueError(f"the right side has more than {most} rows")
    return left.join(F.broadcast(right), condition)
