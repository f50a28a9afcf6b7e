"""The distance operator: pairs and trees in, one row per pair out."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from canopy.costmodel import MachineProfile, Thresholds
from canopy.costs import CostModel, UnitCost
from canopy.functions.structure import trees_of
from canopy.lanes.engine import Options, run
from canopy.model import DISTANCES
from canopy.operators.pairs import attach, fold, meet
from canopy.plans.balance import spread, tasks

#: Cells that a worker takes up at once: enough to fill vector steps, few enough for its memory.
BATCH_CELLS = 8_000_000
COUNTERS = ", tables bigint, case1 bigint, steps bigint, barriers bigint, edges bigint, peak_cells bigint, nanos bigint"


def _groups(batch: pa.RecordBatch, cells: int) -> Iterator[pa.RecordBatch]:
    """The pairs of a batch in groups of about ``cells`` cells (one pair at least)."""
    work = batch.column(batch.schema.get_field_index("cost")).to_numpy(zero_copy_only=False)
    mark = np.cumsum(work) // max(1, cells)
    edges = [0, *(np.flatnonzero(np.diff(mark)) + 1).tolist(), batch.num_rows]
    for a, b in zip(edges, edges[1:]):
        if b > a:
            yield batch.slice(a, b - a)


def _kernel(cost: CostModel, options: Options, batch_cells: int, tau: float | None, counters: bool):
    def run_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in _groups(whole, batch_cells):
                pairs = list(zip(trees_of(b, "l_sizes", "l_label_keys"), trees_of(b, "r_sizes", "r_label_keys"), strict=True))
                t = time.perf_counter_ns()
                alone = counters or options.strategy == "keyroot_seq"
                done = [run([p], cost, options) for p in pairs] if alone else [run(pairs, cost, options)]
                took = time.perf_counter_ns() - t
                dist = [d.distance(k) for d in done for k in range(len(d.pairs))]
                if tau is not None:
                    dist = [d if d <= tau else None for d in dist]
                # the predicted cost is the cells of the direction taken
                cells = pa.array(np.concatenate([d.filled for d in done]), pa.int64()) if options.strategy == "strategy_seq" else b.column("cost")
                cols = [b.column(c) for c in ("pair_id", "left_id", "right_id")]
                cols += [pa.array(dist, pa.float64()), cells]
                cols += [pa.array([n for d in done for n in d.levels()], pa.int32()), pa.array([options.strategy] * len(pairs))]
                names = ["pair_id", "left_id", "right_id", "distance", "cells", "levels", "strategy"]
                if counters:
                    for c in ("tables", "case1", "steps", "barriers", "edges", "peak_cells"):
                        cols.append(pa.array([getattr(d.counters, c) for d in done], pa.int64()))
                        names.append(c)
                    cols.append(pa.array([took // len(pairs)] * len(pairs), pa.int64()))
                    names.append("nanos")
                yield pa.RecordBatch.from_arrays(cols, names)

    return run_batches


def tree_distance(
    pairs: DataFrame,
    trees: DataFrame,
    cost: CostModel | None = None,
    strategy: str = "level_adaptive",
    lanes: tuple[str, ...] | None = None,
    thresholds: Thresholds | MachineProfile | None = None,
    memory_budget_bytes: int | None = None,
    direction: str = "right",
    tau: float | None = None,
    stripe: int | None = None,
    normalise: str | None = None,
    partitions: int | None = None,
    counters: bool = False,
    attach_how: str = "auto",
    batch_cells: int = BATCH_CELLS,
    cores: int = 1,
    folded: bool = False,
) -> DataFrame:
    """DISTANCES of ``pairs``.

    strategy: keyroot_seq, strategy_seq, global_wave, graph_ordered, level_naive, level_adaptive(_cpu), or expr for tiny star and path trees by built-in functions.
    direction: right, left or auto (the cheaper decomposition of each pair).  tau: distances above it become null, and pairs whose lower
    bound exceeds it are never computed.  normalise: metric 2d/(n+m+d) or similarity 1-d/(n+m), as column ``normalised``.
    counters: work counters per pair (pairs then run one at a time).  thresholds: fixed sizes, or a measured machine (``costmodel.calibrate``) whose predicted times
    choose each table's lane.  cores: threads of a task in level_adaptive_cpu; set ``spark.task.cpus`` alike.
    folded: pairs of equal trees are computed once (see ``pairs.fold``).
    """
    cost = cost or UnitCost()
    if folded:
        few, members = fold(pairs, trees)
        how = dict(
            cost=cost, strategy=strategy, lanes=lanes, thresholds=thresholds, memory_budget_bytes=memory_budget_bytes, direction=direction, tau=tau, stripe=stripe,
            normalise=normalise, partitions=partitions, counters=counters, attach_how=attach_how, batch_cells=batch_cells, cores=cores,
        )
        how["partitions"] = partitions or tasks(few, trees, BATCH_CELLS)
        return meet(members, tree_distance(few, trees, **how).drop("left_id", "right_id").withColumnRenamed("pair_id", "like")).drop("like")
    columns = ["n", "sizes", "label_keys", "sum_sub", "sum_sub_left"]
    if strategy == "expr":
        return _by_expression(pairs, trees)
    a = attach(pairs, trees, columns, attach_how)
    right = F.col("l_sum_sub") * F.col("r_sum_sub")
    left = F.col("l_sum_sub_left") * F.col("r_sum_sub_left")
    a = a.withColumn("cost", F.least(right, left) if direction == "auto" or strategy == "strategy_seq" else left if direction == "left" else right)
    skipped = None
    if tau is not None and cost.least_indel > 0:
        low = F.abs(F.col("l_n") - F.col("r_n")) * cost.least_indel
        skipped = a.where(low > tau).select("pair_id", "left_id", "right_id", F.lit(None).cast("double").alias("distance"), F.lit(0).cast("long").alias("cells"), F.lit(0).alias("levels"), F.lit(strategy).alias("strategy"))
        a = a.where(low <= tau)
    session = trees.sparkSession
    a = spread(a, partitions or int(session.conf.get("spark.sql.shuffle.partitions")))
    options = Options(strategy, lanes, thresholds, memory_budget_bytes, direction, stripe, cores)
    schema = DISTANCES + (COUNTERS if counters else "")
    use = a.select("pair_id", "left_id", "right_id", "cost", "l_sizes", "l_label_keys", "r_sizes", "r_label_keys")
    out = use.mapInArrow(_kernel(cost, options, batch_cells, tau, counters), schema)
    if skipped is not None:
        out = out.unionByName(skipped, allowMissingColumns=True)
    if normalise:
        n = trees.select("tree_id", "n")
        out = out.join(n.select(F.col("tree_id").alias("left_id"), F.col("n").alias("ln")), "left_id").join(n.select(F.col("tree_id").alias("right_id"), F.col("n").alias("rn")), "right_id")
        d, total = F.col("distance"), F.col("ln") + F.col("rn")
        out = out.withColumn("normalised", 2 * d / (total + d) if normalise == "metric" else 1 - d / total).drop("ln", "rn")
    return out


def _by_expression(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    """Star and path trees compare like strings, so the built-in edit distance gives their tree distance: labels become single characters."""
    a = attach(pairs, trees, ["n", "labels", "max_depth"])
    star = (F.col("l_max_depth") <= 1) & (F.col("r_max_depth") <= 1) & (F.element_at("l_labels", 1) == F.element_at("r_labels", 1))
    path = (F.col("l_max_depth") == F.col("l_n") - 1) & (F.col("r_max_depth") == F.col("r_n") - 1)
    short = ~F.exists("l_labels", lambda x: F.length(x) != 1) & ~F.exists("r_labels", lambda x: F.length(x) != 1)
    leaves = lambda c: F.array_join(F.expr(f"slice({c}, 2, size({c}))"), "")
    one = lambda c: ~F.exists(F.expr(f"slice({c}, 2, size({c}))"), lambda x: F.length(x) != 1)
    d = F.when(star & one("l_labels") & one("r_labels"), F.levenshtein(leaves("l_labels"), leaves("r_labels")))
    d = F.when(path & short, F.levenshtein(F.array_join("l_labels", ""), F.array_join("r_labels", ""))).otherwise(d)
    d = F.coalesce(d.cast("double"), F.raise_error(F.lit("expr takes star and path trees with one-character labels")).cast("double"))
    return a.select("pair_id", "left_id", "right_id", d.alias("distance"), F.lit(0).cast("long").alias("cells"), F.lit(1).alias("levels"), F.lit("expr").alias("strategy"))


def subtree_distances(pairs: DataFrame, trees: DataFrame, cost: CostModel | None = None) -> DataFrame:
    """(pair_id, i, j, d): the distance of every subtree of the left tree to every one of the right tree.

    Pairs of equal trees are computed once; a pair's distances stay one array until its members have met it.
    """
    cost = cost or UnitCost()

    def run_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in _groups(whole, BATCH_CELLS):
                done = run(list(zip(trees_of(b, "l_sizes", "l_label_keys"), trees_of(b, "r_sizes", "r_label_keys"), strict=True)), cost)
                d = pa.ListArray.from_arrays(pa.array(done.d0, pa.int32()), pa.array(done.D / cost.quantum))
                yield pa.RecordBatch.from_arrays([b.column("pair_id"), pa.array(done.ny, pa.int32()), d], ["like", "m", "ds"])

    few, members = fold(pairs, trees)
    a = attach(few, trees, ["sizes", "label_keys", "sum_sub"]).withColumn("cost", F.col("l_sum_sub") * F.col("r_sum_sub"))
    a = spread(a, tasks(few, trees, BATCH_CELLS)).select("pair_id", "cost", "l_sizes", "l_label_keys", "r_sizes", "r_label_keys")
    d = members.select("pair_id", "like").join(a.mapInArrow(run_batches, "like bigint, m int, ds array<double>"), "like")
    d = d.select("pair_id", "m", F.posexplode("ds").alias("at", "d"))
    return d.select("pair_id", F.expr("cast(at div m as int)").alias("i"), F.expr("at % m").alias("j"), "d")
