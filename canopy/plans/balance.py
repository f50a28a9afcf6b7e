"""Placing pairs on partitions by predicted work."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tasks(pairs: DataFrame, trees: DataFrame, cells: int) -> int:
    """Tasks for ``pairs``, about ``cells`` cells each: pairs of one shape go side by side only inside a task, so many light tasks would keep them apart.

    Not fewer than two rounds of the cluster's cores, not more than the session's shuffle partitions.
    """
    spark = trees.sparkSession
    t = trees.select("tree_id", F.col("sum_sub").cast("double").alias("w"))
    side = lambda id, w: t.select(F.col("tree_id").alias(id), F.col("w").alias(w))
    all_cells = pairs.join(side("left_id", "lw"), "left_id").join(side("right_id", "rw"), "right_id").agg(F.sum(F.col("lw") * F.col("rw"))).first()[0] or 0
    return max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(2 * spark.sparkContext.defaultParallelism, int(all_cells // cells))))


def spread(attached: DataFrame, partitions: int, cost: str = "cost") -> DataFrame:
    """Repartition pairs so that heavy ones don't meet: within each power-of-two class of cost, pairs are dealt evenly by hash.

    Two heavy pairs of one class land on different partitions with the chance that even dealing gives; no sort, no
    driver round trip, and a lost task deals the same rows again.
    """
    kind = F.floor(F.log2(F.greatest(F.col(cost), F.lit(1))))
    return attached.withColumn("_kind", kind).repartition(partitions, "_kind", F.xxhash64("pair_id")).drop("_kind")
