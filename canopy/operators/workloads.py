"""The experiments, one function each: which pairs, which strategies, which measure.  Each gives rows for a table or a curve."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.functions.structure import profile
from canopy.operators import metrics
from canopy.operators.distance import tree_distance
from canopy.operators.pairs import consecutive, size_points
from canopy.plans import schedule
from canopy.session import cut
from canopy.sources import families

POINTS = list(range(100, 1001, 100))
FOUR = ("doc_words", "doc_trie", "order_small", "cust_orders")


def _near(spark: SparkSession, folder: str, family: str, points: list[int]) -> tuple[DataFrame, DataFrame]:
    trees = cut(families.FAMILIES[family](spark, folder))
    return cut(size_points(trees, points)), trees


def _seconds(pairs: DataFrame, trees: DataFrame, runs: int, **how) -> float:
    return min(metrics.time_pairs(pairs, trees, runs, **how))


def wave_against_sequential(spark: SparkSession, folder: str, family: str = "doc_words", runs: int = 1) -> dict[str, float]:
    """200-node pairs: all-tables waves against the plain sequential program, and how far table sizes spread."""
    p, t = _near(spark, folder, family, [200])
    spread = metrics.table_sizes(schedule.tables(p, t)).agg(F.max("deviation")).first()[0]
    return {s: _seconds(p, t, runs, strategy=s) for s in ("global_wave", "keyroot_seq")} | {"deviation": float(spread or 0)}


def level_spread(spark: SparkSession, folder: str, family: str = "doc_words") -> DataFrame:
    """Table sizes per level of the 200-node pairs, with stages."""
    p, t = _near(spark, folder, family, [200])
    return schedule.stages(schedule.levels(schedule.tables(p, t)))


def sizes_by_strategy(spark: SparkSession, folder: str, family: str, strategies: tuple[str, ...], points: list[int] = POINTS, runs: int = 1) -> DataFrame:
    """(point, strategy, seconds): mean time of a pair at each size, from the kernels' own clocks."""
    p, t = _near(spark, folder, family, points)
    out = None
    for s in strategies:
        for _ in range(runs):
            d = tree_distance(p, t, strategy=s, counters=True).join(p.select("pair_id", "point"), "pair_id")
            d = d.groupBy("point").agg(F.avg(F.col("nanos") / 1e9).alias("seconds")).withColumn("strategy", F.lit(s))
            out = d if out is None else out.unionByName(d)
    return out.groupBy("point", "strategy").agg(F.avg("seconds").alias("seconds"))


def three_versions(spark: SparkSession, folder: str, family: str, points: list[int] = POINTS) -> dict[str, float]:
    """Total seconds of the sequential program, levels alone, and levels with adapted lanes."""
    p, t = _near(spark, folder, family, points)
    return {s: _seconds(p, t, 1, strategy=s) for s in ("keyroot_seq", "level_naive", "level_adaptive")}


def lanes_one_by_one(spark: SparkSession, folder: str, family: str, points: list[int] = POINTS) -> dict[str, float]:
    """Total seconds as lanes are added: tables one after the other, then packs of them, then sweeps of large ones, then leaves without tables."""
    p, t = _near(spark, folder, family, points)
    lanes = ("scalar", "packed", "sweep", "leaves")
    return {"+".join(lanes[: k + 1]): _seconds(p, t, 1, lanes=lanes[: k + 1]) for k in range(len(lanes))}


def memory_by_size(spark: SparkSession, folder: str, family: str, points: tuple[int, ...] = (100, 200, 300, 400)) -> DataFrame:
    """Bytes resident at once, all-tables waves against levels, and their ratio, by size."""
    p, t = _near(spark, folder, family, list(points))
    m = metrics.memory(p, t).join(p.select("pair_id", "point"), "pair_id")
    return m.groupBy("point").agg(F.avg("global_wave").alias("global_wave"), F.avg("level_adaptive").alias("level_adaptive"), F.max(F.col("global_wave") / F.col("level_adaptive")).alias("most_saved"))


def scalability(spark: SparkSession, sizes: tuple[int, ...] = (1000, 2000, 3000, 4000)) -> DataFrame:
    """Seconds of a synthetic pair of each size against the square of the size."""
    rows = []
    for n in sizes:
        t = cut(families.synthetic(spark, [n, n], seed=n))
        start = time.perf_counter()
        tree_distance(consecutive(t), t).collect()
        rows.append((n, time.perf_counter() - start))
    return metrics.scaling(spark.createDataFrame(rows, "n int, seconds double"))


def budgets(spark: SparkSession, n: int = 1500, shares: tuple[int, ...] = (1, 2, 4)) -> dict[int, float]:
    """Seconds of a synthetic pair when tables of a level may take 1, 2, 4 times the bytes of its distances."""
    t = cut(families.synthetic(spark, [n, n], seed=n))
    p = consecutive(t)
    return {k: _seconds(p, t, 1, memory_budget_bytes=k * n * n * 8) for k in shares}


def characteristics(spark: SparkSession, folder: str, names: tuple[str, ...] = FOUR) -> DataFrame:
    """Depths and node counts of the families."""
    out = None
    for name in names:
        one = profile(families.FAMILIES[name](spark, folder)).withColumn("family", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out
