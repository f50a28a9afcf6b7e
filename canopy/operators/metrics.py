"""Cost measures: work, memory, barriers, balance, speed-ups, growth, exactness."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from canopy.operators.distance import tree_distance
from canopy.operators.pairs import attach
from canopy.plans import schedule


def table_count(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    return schedule.cell_counts(pairs, trees).select("pair_id", "tables")


def table_sizes(tables: DataFrame, by: str | None = None) -> DataFrame:
    """Smallest, largest, range and deviation of table sizes per pair, or per pair and level."""
    keys = ["pair_id", "depth"] if by == "level" else ["pair_id"]
    return tables.groupBy(*keys).agg(
        F.count(F.lit(1)).alias("tables"), F.min("cells").alias("smallest"), F.max("cells").alias("largest"), (F.max("cells") - F.min("cells")).alias("range"), F.stddev_pop("cells").alias("deviation")
    )


def dependencies(pairs: DataFrame, trees: DataFrame, edges: DataFrame | None = None) -> DataFrame:
    """Reads of other tables' results: all of them (closed form) and, given the graph, distinct table edges."""
    d = schedule.cell_counts(pairs, trees).select("pair_id", F.col("case2").alias("reads"))
    if edges is not None:
        d = d.join(edges.groupBy("pair_id").agg(F.count(F.lit(1)).alias("edges")), "pair_id", "left").withColumn("edges", F.coalesce("edges", F.lit(0)))
    return d


def barriers(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    """Synchronisations by strategy: one per wave of the largest table, or one per level."""
    a = attach(pairs, trees, ["n", "height"])
    return a.select("pair_id", (F.col("l_n") + F.col("r_n") - 1).cast("long").alias("global_wave"), (F.col("l_height") + F.col("r_height") + 1).cast("long").alias("level_adaptive"))


def processors(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    """Workers that a wave of all tables would use at once (one per row of each table), against tables per level at most."""
    t = schedule.tables(pairs, trees)
    per_level = t.groupBy("pair_id", "depth").agg(F.count(F.lit(1)).alias("c"))
    a = t.groupBy("pair_id").agg(F.sum(F.least("n_rows", "n_cols").cast("long")).alias("global_wave"))
    return a.join(per_level.groupBy("pair_id").agg(F.max("c").alias("level_tables")), "pair_id")


def memory(pairs: DataFrame, trees: DataFrame, cell_bytes: int = 8, budget_cells: int | None = None) -> DataFrame:
    """Bytes of tables and distances resident at once: all tables (global_wave, whole tables and frontier only), or the largest level (level_adaptive)."""
    t = schedule.tables(pairs, trees).withColumn("full", (F.col("n_rows").cast("long") + 1) * (F.col("n_cols") + 1)).withColumn("front", F.least("n_rows", "n_cols").cast("long"))
    lv = t.groupBy("pair_id", "depth").agg(F.sum("full").alias("full"), F.max("full").alias("one"), F.sum("front").alias("front"))
    level = F.greatest("one", F.least("full", F.lit(budget_cells))) if budget_cells else F.col("full")
    m = lv.groupBy("pair_id").agg(F.sum("full").alias("all"), F.sum("front").alias("frontier"), F.max(level).alias("level"))
    n = attach(pairs, trees, ["n"]).select("pair_id", (F.col("l_n").cast("long") * F.col("r_n")).alias("d"), F.sqrt(F.col("l_n").cast("double") * F.col("r_n")).alias("n"))
    b = lambda c: (c * cell_bytes).cast("long")
    return m.join(n, "pair_id").select("pair_id", "n", b(F.col("all") + F.col("d")).alias("global_wave"), b(F.col("frontier") + F.col("d")).alias("global_wave_frontier"), b(F.col("level") + F.col("d")).alias("level_adaptive"))


def growth(measured: DataFrame, size: str, value: str) -> DataFrame:
    """The power of size with which a value grows: slope of the logarithms."""
    return measured.agg(F.regr_slope(F.log(value), F.log(size)).alias("power"))


def scaling(times: DataFrame) -> DataFrame:
    """(n, seconds) with the ratio to the smallest size and the square of the size ratio."""
    w = Window.partitionBy(F.lit(0)).orderBy("n")
    first = lambda c: F.first(c).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return times.select("n", "seconds", (F.col("seconds") / first("seconds")).alias("slower"), F.pow(F.col("n") / first("n"), 2).alias("square"))


def lane_mix(tables: DataFrame) -> DataFrame:
    return tables.groupBy("lane").agg(F.count(F.lit(1)).alias("tables"), F.sum("cells").alias("cells"))


def time_pairs(pairs: DataFrame, trees: DataFrame, runs: int = 3, **how) -> list[float]:
    """Seconds of each run over the same pairs, the first one after a warm-up; results go nowhere."""
    d = tree_distance(pairs, trees, **how)
    d.write.format("noop").mode("overwrite").save()
    out = []
    for _ in range(runs):
        t = time.perf_counter()
        d.write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - t)
    return out


def speedup(slow: DataFrame, fast: DataFrame) -> DataFrame:
    """Mean and largest ratio of two strategies' times per pair (columns pair_id, nanos)."""
    j = slow.select("pair_id", F.col("nanos").alias("a")).join(fast.select("pair_id", F.col("nanos").alias("b")), "pair_id")
    return j.agg(F.avg(F.col("a") / F.col("b")).alias("mean"), F.max(F.col("a") / F.col("b")).alias("most"))


def max_abs_diff(a: DataFrame, b: DataFrame) -> float:
    """Largest difference of two results over all pairs of either; missing pairs count as infinite.  Exact methods give 0."""
    j = a.select("pair_id", F.col("distance").alias("x")).join(b.select("pair_id", F.col("distance").alias("y")), "pair_id", "full")
    d = F.when(F.col("x").isNull() | F.col("y").isNull(), F.lit(float("inf"))).otherwise(F.abs(F.col("x") - F.col("y")))
    return float(j.agg(F.max(d)).first()[0] or 0.0)


def filter_power(candidates: int, survivors: int, results: int) -> dict[str, float]:
    """How much of the candidates a filter leaves, and how much of that is right."""
    return {"left": survivors / max(1, candidates), "precision": results / max(1, survivors)}


def preprocessing(trees: DataFrame, pairs: DataFrame) -> dict[str, float]:
    """Seconds of heights and depths alone, of the whole, and the share."""
    from canopy.functions.structure import heights

    t = time.perf_counter()
    heights(trees).write.format("noop").mode("overwrite").save()
    pre = time.perf_counter() - t
    t = time.perf_counter()
    tree_distance(pairs, trees).write.format("noop").mode("overwrite").save()
    whole = pre + time.perf_counter() - t
    return {"preprocessing": pre, "total": whole, "share": pre / whole}


def spark_cost(df: DataFrame) -> dict[str, int]:
    """Counts of the plan's costly nodes."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: text.count(k) for k in ("Exchange", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "CartesianProduct", "BroadcastNestedLoopJoin", "MapInArrow", "SinglePartition")}


def size_histogram(trees: DataFrame, low: int, high: int, buckets: int) -> DataFrame:
    return trees.groupBy(F.expr(f"width_bucket(n, {low}, {high}, {buckets})").alias("bucket")).agg(F.count(F.lit(1)).alias("trees"))


def rollup(trees: DataFrame, *by: str, cube: bool = False) -> DataFrame:
    g = trees.cube(*by) if cube else trees.rollup(*by)
    return g.agg(F.count(F.lit(1)).alias("trees"), F.sum("n").alias("nodes"))
