"""Tables, depths, levels and stages of tree pairs.  Scalars per tree answer most questions; tables are only expanded where each counts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from canopy.costmodel import MachineProfile, assign
from canopy.functions.structure import keyroot_subtrees
from canopy.lanes.engine import LANES
from canopy.operators.pairs import attach


def cell_counts(pairs: DataFrame, trees: DataFrame) -> DataFrame:
    """pair_id, tables, cells, case1, case2, levels - closed forms, no table is expanded.

    Cells are the product of the two trees' keyroot subtree sums; each node pair is a whole-subtree cell in exactly one table.
    """
    p = attach(pairs, trees, ["n", "sum_sub", "height", "keyroots"])
    x = lambda c: F.col(f"l_{c}").cast("long")
    y = lambda c: F.col(f"r_{c}").cast("long")
    tables = F.size("l_keyroots").cast("long") * F.size("r_keyroots")
    cells, case1 = x("sum_sub") * y("sum_sub"), x("n") * y("n")
    return p.select("pair_id", tables.alias("tables"), cells.alias("cells"), case1.alias("case1"), (cells - case1).alias("case2"), (x("height") + y("height") + 1).alias("levels"))


def tables(pairs: DataFrame, trees: DataFrame, lane: Column | None = None) -> DataFrame:
    """TABLES: a row for each pair of keyroots of each pair of trees, with its size and its depth.

    The depth in the dependency graph is the sum of the two keyroots' heights, so no graph is looked at.
    """
    k = keyroot_subtrees(trees)
    left = pairs.join(k.withColumnRenamed("tree_id", "left_id"), "left_id").select("pair_id", "right_id", "k", F.col("size").alias("n_rows"), F.col("height").alias("hx"))
    both = left.join(k.select(F.col("tree_id").alias("right_id"), F.col("k").alias("l"), F.col("size").alias("n_cols"), F.col("height").alias("hy")), "right_id")
    t = both.select("pair_id", "k", "l", "n_rows", "n_cols", (F.col("n_rows").cast("long") * F.col("n_cols")).alias("cells"), (F.col("hx") + F.col("hy")).alias("depth"))
    return t.withColumn("lane", lane) if lane is not None else t


def lane_column(thresholds: tuple[float, float, float]) -> Column:
    """Small, medium, large or huge by the square root of a table's cells, against three thresholds."""
    n = F.sqrt("cells")
    a, b, c = thresholds
    return F.when(n < a, "small").when(n < b, "medium").when(n < c, "large").otherwise("huge")


def levels(tables: DataFrame) -> DataFrame:
    """pair_id, depth, tables, cells, smallest, largest, deviation of table sizes."""
    return tables.groupBy("pair_id", "depth").agg(
        F.count(F.lit(1)).alias("tables"), F.sum("cells").alias("cells"), F.min("cells").alias("smallest"), F.max("cells").alias("largest"), F.stddev_pop("cells").alias("deviation")
    )


def stages(levels: DataFrame, even: float = 1.0) -> DataFrame:
    """Each level's stage: focused (the last, a single table), embarrassing (deviation at most ``even`` means), else imbalanced."""
    last = F.max("depth").over(Window.partitionBy("pair_id"))
    mean = F.col("cells") / F.col("tables")
    stage = F.when(F.col("depth") == last, "focused").when(F.col("deviation") <= even * mean, "embarrassing").otherwise("imbalanced")
    return levels.select("pair_id", "depth", "tables", "cells", "smallest", "largest", stage.alias("stage"))


def memory_chunks(tables: DataFrame, budget_cells: int) -> DataFrame:
    """A chunk number for each table: within a level, largest rows first, as many as the budget of border-included cells holds."""
    w = Window.partitionBy("pair_id", "depth").orderBy(F.desc("n_rows"), F.desc("n_cols"), "k", "l")
    size = (F.col("n_rows").cast("long") + 1) * (F.col("n_cols") + 1)
    before = F.coalesce(F.sum(size).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return tables.withColumn("chunk", F.floor(before / budget_cells).cast("int"))


def estimate(pairs: DataFrame, trees: DataFrame, machine: MachineProfile | None = None) -> DataFrame:
    """(pair_id, levels, seconds): predicted time of each pair alone, level after level, if every level is one pack."""
    m = machine or MachineProfile()
    level = tables(pairs, trees).groupBy("pair_id", "depth").agg(F.max("n_rows").alias("steps"), F.sum("cells").alias("cells"))
    return level.groupBy("pair_id").agg(F.count(F.lit(1)).alias("levels"), F.sum(F.col("steps") * m.packed_step + F.col("cells") * m.packed_cell).alias("seconds"))


def lane_mix(pairs: DataFrame, trees: DataFrame, machine: MachineProfile | None = None, lanes: tuple[str, ...] = LANES) -> DataFrame:
    """(pair_id, lane, tables, cells): which lane the run-time model gives the tables of each pair; nothing is computed."""
    m = machine or MachineProfile()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for pair, sx, hx, sy, hy in zip(*[b.column(c).to_pylist() for c in ("pair_id", "l_sub", "l_kr_height", "r_sub", "r_kr_height")], strict=True):
                r, c = np.repeat(sx, len(sy)), np.tile(sy, len(sx))
                depth = np.repeat(hx, len(hy)) + np.tile(hy, len(hx))
                found: dict[str, list[int]] = {}
                small = (r == 1) | (c == 1) if "leaves" in lanes else np.zeros(len(r), bool)
                if small.any():
                    found["leaves"] = [int(small.sum()), int((r * c)[small].sum())]
                for d in range(int(depth.max()) + 1):
                    at = (depth == d) & ~small
                    lane = assign(m, r[at], c[at], tuple(x for x in lanes if x != "leaves"))
                    for name in set(lane.tolist()):
                        mine = found.setdefault(name, [0, 0])
                        mine[0] += int((lane == name).sum())
                        mine[1] += int((r[at] * c[at])[lane == name].sum())
                out += [(pair, name, *v) for name, v in found.items()]
            yield pa.RecordBatch.from_arrays([pa.array(list(v), k) for v, k in zip(zip(*out, strict=True), (pa.int64(), pa.string(), pa.int64(), pa.int64()), strict=True)], ["pair_id", "lane", "tables", "cells"])

    sub = F.transform("keyroots", lambda k: F.get("sizes", k))
    p = attach(pairs, trees.withColumn("sub", sub), ["sub", "kr_height"]).select("pair_id", "l_sub", "l_kr_height", "r_sub", "r_kr_height")
    return p.mapInArrow(run, "pair_id bigint, lane string, tables bigint, cells bigint")
