"""Pairs of trees: which to compare, and bringing both trees to a pair."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from canopy.model import require
from canopy.session import cut

#: Trees that fill at most this many bytes may be broadcast.
BROADCAST_BYTES = 64 << 20


def attach(pairs: DataFrame, trees: DataFrame, columns: list[str], how: str = "auto", tree_bytes: int | None = None) -> DataFrame:
    """``pairs`` with the columns of both trees as l_* and r_*.

    ``how``: auto leaves the joins to the optimiser; broadcast is taken only with a known size within the bound; merge forces sort-merge.
    Only ids and the named columns move.
    """
    require(pairs, "pair_id", "left_id", "right_id")
    t = trees.select("tree_id", *columns)
    if how == "broadcast":
        if tree_bytes is None or tree_bytes > BROADCAST_BYTES:
            raise ValueError(f"broadcast needs a known size of at most {BROADCAST_BYTES} bytes, got {tree_bytes}")
        t = F.broadcast(t)
    elif how == "merge":
        t = t.hint("merge")
    side = lambda p, key: t.select(F.col("tree_id").alias(key), *[F.col(c).alias(f"{p}_{c}") for c in columns])
    return pairs.join(side("l", "left_id"), "left_id").join(side("r", "right_id"), "right_id")


def fold(pairs: DataFrame, trees: DataFrame, labels: bool = True) -> tuple[DataFrame, DataFrame]:
    """(few, members): one pair of each kind, by its least pair_id, with the number ``alike``, and for every pair (pair_id, left_id, right_id, like) the one it is like.

    Pairs are alike when both trees are equal; without ``labels``, when both have the same shape, which is all that tables, depths and dependencies
    know of a tree.  Trees are told apart by 128 bits of two hashes over their arrays.  Only ids move; a group's rows are counted where they lie.
    Pairs that bring left_kind and right_kind (see ``kinds``) are alike when these are, if ``trees`` are the kinds' own; nothing is hashed again.
    """
    if {"left_kind", "right_kind"} <= set(pairs.columns):
        both = pairs.select("pair_id", "left_id", "right_id", F.col("left_kind").alias("lk"), F.col("right_kind").alias("rk"))
    else:
        what = ["sizes", "label_keys"] if labels else ["sizes"]
        keys = trees.select("tree_id", F.xxhash64(*what).alias("h1"), F.xxhash64(F.lit("other"), *reversed(what), F.size("sizes")).alias("h2"))
        kinds = keys.groupBy("h1", "h2").agg(F.min("tree_id").alias("kind"))
        kind = cut(keys.join(kinds, ["h1", "h2"]).select("tree_id", "kind"))
        side = lambda a, b: kind.select(F.col("tree_id").alias(a), F.col("kind").alias(b))
        both = cut(pairs.select("pair_id", "left_id", "right_id").join(side("left_id", "lk"), "left_id").join(side("right_id", "rk"), "right_id"))
    few = cut(both.groupBy("lk", "rk").agg(F.min("pair_id").alias("like"), F.count(F.lit(1)).alias("alike")))
    known = F.broadcast(few) if few.count() * 48 <= BROADCAST_BYTES else few
    members = both.join(known.drop("alike"), ["lk", "rk"]).select("pair_id", "left_id", "right_id", "like")
    return few.select(F.col("like").alias("pair_id"), F.col("lk").alias("left_id"), F.col("rk").alias("right_id"), "alike"), members


def only(trees: DataFrame, pairs: DataFrame) -> DataFrame:
    """The trees of ``pairs``."""
    ids = pairs.select(F.explode(F.array("left_id", "right_id")).alias("tree_id")).distinct()
    return trees.join(ids, "tree_id", "left_semi")


def meet(members: DataFrame, rows: DataFrame) -> DataFrame:
    """``members`` (see ``fold``) with the ``rows`` of the pair that each is like.  Flat rows whose counted size is within the bound are broadcast: kinds may be few and large."""
    rows = cut(rows)
    small = rows.count() * (16 + 8 * len(rows.columns)) <= BROADCAST_BYTES
    return members.join(F.broadcast(rows) if small else rows, "like")


def bytes_of(trees: DataFrame, columns: list[str]) -> int:
    """Bytes that the named columns of all trees fill, counted: what a broadcast is checked against."""
    kinds = {f.name: f.dataType.typeName() for f in trees.schema.fields}
    each = F.lit(8)
    for c in columns:
        each = each + (16 + 12 * F.coalesce(F.size(c), F.lit(0)) if kinds[c] == "array" else F.lit(8))
    return int(trees.agg(F.sum(each)).first()[0] or 0)


def within_groups(trees: DataFrame, by: str) -> DataFrame:
    """All pairs within the groups of a column; meant for groups of a size that the caller knows."""
    a = trees.select(F.col(by).alias("g"), F.col("tree_id").alias("left_id"))
    b = trees.select(F.col(by).alias("g"), F.col("tree_id").alias("right_id"))
    return a.join(b, "g").where("left_id < right_id").select(F.xxhash64("left_id", "right_id").alias("pair_id"), "left_id", "right_id")


def kinds(orders: DataFrame) -> DataFrame:
    """Consecutive pairs of (tree_id, kind) rows, with left_kind and right_kind: what ``fold`` needs, without looking at trees again."""
    return cut(consecutive(orders, carry="kind"))


def consecutive(trees: DataFrame, partitions: str | None = None, carry: str | None = None) -> DataFrame:
    """Each tree with the next one by id; with ``partitions``, inside each value of that column; with ``carry``, with both trees' values of that column.

    Ids are dealt over tasks by range, each task pairs its own, and the last id of a range meets the first of the next: no task sees all ids.
    """
    if partitions:
        w = Window.partitionBy(partitions).orderBy("tree_id")
        p = trees.select(F.col("tree_id").alias("left_id"), F.lead("tree_id").over(w).alias("right_id"))
    else:
        # written once, so that every reader sees the same ranges
        own = ["tree_id"] + ([carry] if carry else [])
        ids = cut(trees.select(*own).repartitionByRange("tree_id").select(*own, F.spark_partition_id().alias("part")))
        inner = Window.partitionBy("part").orderBy("tree_id")
        # one row per range: the first id of the next range that has any
        ends = ids.groupBy("part").agg(F.min(F.struct(*own)).alias("first"))
        ends = ends.select("part", F.lead("first").over(Window.orderBy("part")).alias("after"))
        p = ids.select("part", F.struct(*own).alias("left"), F.lead(F.struct(*own)).over(inner).alias("next")).join(F.broadcast(ends), "part")
        p = p.select("left", F.coalesce("next", "after").alias("right"))
        p = p.select(*[F.col(f"{side}.{c}").alias(f"{side}_{c.removeprefix('tree_')}") for c in own for side in ("left", "right")])
        if carry:
            return p.where("right_id is not null").select(F.col("left_id").alias("pair_id"), "left_id", "right_id", f"left_{carry}", f"right_{carry}")
    return p.where("right_id is not null").select(F.col("left_id").alias("pair_id"), "left_id", "right_id")


def size_points(trees: DataFrame, points: list[int], per_point: int = 5, tolerance: float = 0.1, seed: int | None = None, pool: int = 1000) -> DataFrame:
    """(point, pair_id, left_id, right_id): for each size, the first pairs of trees near it whose mean size is within 2 % of it.

    Trees near a point are put in hash order (or id order without a seed); the first ``pool`` of them are paired with their neighbours.  The limit on
    ranks is applied before the shuffle, so a point's task sorts at most ``pool`` rows of each task before it.
    """
    spark = trees.sparkSession
    pts = F.broadcast(spark.createDataFrame([(p,) for p in points], "point int"))
    near = trees.select("tree_id", "n").join(pts, F.abs(F.col("n") - F.col("point")) <= tolerance * F.col("point"))
    key = F.xxhash64("tree_id", F.lit(seed)) if seed is not None else F.col("tree_id")
    w = Window.partitionBy("point").orderBy(key, "tree_id")
    near = near.withColumn("at", F.row_number().over(w)).where(F.col("at") <= pool)
    w = Window.partitionBy("point").orderBy("at")
    p = near.select("point", F.col("tree_id").alias("left_id"), F.lead("tree_id").over(w).alias("right_id"), ((F.col("n") + F.lead("n").over(w)) / 2).alias("mean"), "at")
    p = p.where(F.col("right_id").isNotNull() & (F.abs(F.col("mean") - F.col("point")) <= 0.02 * F.col("point")))
    p = p.withColumn("rank", F.row_number().over(Window.partitionBy("point").orderBy("at"))).where(F.col("rank") <= per_point)
    return p.select("point", F.xxhash64("point", "left_id", "right_id").alias("pair_id"), "left_id", "right_id")
