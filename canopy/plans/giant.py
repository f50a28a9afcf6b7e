"""Giant pairs: one Spark job per level, tables of a level spread over tasks, distances in the shared folder between levels.

Tables of one depth write disjoint cells, so tasks never conflict; the barrier between levels is the end of a job.  A task owns the
tables of one left keyroot at one level.  It reads the distances that lower levels wrote for the nodes under that keyroot - spread
by node, so that each task gets the rows it needs by an equi-join - fills its tables with the packed lane and gives back the new cells.
"""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from canopy.costs import CostModel
from canopy.lanes import packed as pk
from canopy.lanes.pair import Batch
from canopy.model import Tree
from canopy.session import shared_dir

CELLS = "i int, js binary, values binary"


def distance(spark: SparkSession, x: Tree, y: Tree, cost: CostModel | None = None, budget_cells: int = 20_000_000) -> float:
    """The distance of one pair, level by level.  The trees (arrays of a few bytes per node) go to all tasks; cells stay distributed."""
    folder = f"{shared_dir(spark)}/giant-{uuid.uuid4().hex}"
    shared = spark.sparkContext.broadcast((x.sizes, x.labels, y.sizes, y.labels))
    kx, hx, hy = x.keyroots, x.heights, y.heights
    top = int(hx.max() + hy.max())

    def fill(depth: int):
        def one(key, tables: pd.DataFrame, cells: pd.DataFrame) -> pd.DataFrame:
            sx, lx, sy, ly = shared.value
            k = int(key[0])
            # only the subtree under the keyroot matters here
            x_part = Tree(sx[k : k + int(sx[k])], lx[k : k + int(sx[k])])
            right = Tree(sy, ly)
            b = Batch([(x_part, right)], cost)
            D = b.matrix(0)
            for i, js, values in zip(cells["i"], cells["js"], cells["values"], strict=True):
                D[i - k, np.frombuffer(js, np.int32)] = np.frombuffer(values, np.int64)
            known = D >= 0
            ls = right.keyroots[right.heights == depth - int(tables["height"].iloc[0])]
            t = np.stack([np.zeros(len(ls), np.int64), np.zeros(len(ls), np.int64), ls, np.full(len(ls), x_part.n), right.sizes[ls], np.zeros(len(ls), np.int64)])
            for part in pk.chunks(t, budget_cells):
                pk.packed(b, part)
            new = (D >= 0) & ~known
            rows = [(int(i) + k, np.flatnonzero(new[i]).astype(np.int32).tobytes(), D[i, new[i]].tobytes()) for i in np.flatnonzero(new.any(1))]
            return pd.DataFrame(rows, columns=["i", "js", "values"])

        return one

    written = None
    for depth in range(top + 1):
        mine = [(int(k), int(h)) for k, h in zip(kx, hx, strict=True) if 0 <= depth - h <= int(hy.max())]
        tables = spark.createDataFrame(mine, "k int, height int")
        need = spark.createDataFrame([(k, k + int(x.sizes[k]) - 1) for k, _ in mine], "k int, last int").select("k", F.explode(F.sequence("k", "last")).alias("i"))
        cells = spark.read.schema(CELLS).parquet(written) if written else spark.createDataFrame([], CELLS)
        sent = cells.join(need, "i")
        out = tables.groupBy("k").cogroup(sent.groupBy("k")).applyInPandas(fill(depth), CELLS)
        # each level appends to one folder: cells of earlier levels are never written again
        out.write.mode("append").parquet(folder)
        written = folder
    root = spark.read.schema(CELLS).parquet(folder).where("i = 0").collect()
    for r in root:
        js = np.frombuffer(r["js"], np.int32)
        at = np.flatnonzero(js == 0)
        if len(at):
            quantum = cost.quantum if cost else 1
            return float(np.frombuffer(r["values"], np.int64)[at[0]]) / quantum
    raise RuntimeError("no root cell was written")
