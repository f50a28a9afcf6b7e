"""Names for SQL: scalar functions, a grouped aggregate, table functions, and views.

A tree is a string in bracket notation, {a{b}{c}}.  The scalar functions work on Arrow batches, so pairs of a batch share kernel steps.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from canopy.lanes import single
from canopy.lanes.engine import run
from canopy.lanes.pair import Batch
from canopy.model import Tree, from_depths
from canopy.operators.script import script
from canopy.sources.parse import bracket, to_bracket


def _tree(text: str, codes: dict[str, int]) -> Tree:
    labels, depths = bracket(text)
    return from_depths(depths, np.array([codes.setdefault(x, len(codes)) for x in labels], dtype=np.int64))


def _distances(a: pd.Series, b: pd.Series) -> list[float | None]:
    codes: dict[str, int] = {}
    at = [k for k, (x, y) in enumerate(zip(a, b, strict=True)) if x is not None and y is not None]
    out: list[float | None] = [None] * len(a)
    if at:
        done = run([(_tree(a.iloc[k], codes), _tree(b.iloc[k], codes)) for k in at])
        for p, k in enumerate(at):
            out[k] = done.distance(p)
    return out


def _shape(f):
    def over(s: pd.Series) -> pd.Series:
        return s.map(lambda t: None if t is None else f(_tree(t, {})))

    return over


def register(spark: SparkSession) -> None:
    """ted, ted_bounded, tree_size, tree_depth, tree_height, tree_keyroots, tree_mirror, medoid; tables tree_nodes, dp_tables, dp_cells, edit_ops."""

    @F.pandas_udf("double")
    def ted(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series(_distances(a, b), dtype="float64")

    @F.pandas_udf("double")
    def ted_bounded(a: pd.Series, b: pd.Series, tau: pd.Series) -> pd.Series:
        d = pd.Series(_distances(a, b), dtype="float64")
        return d.where(d <= tau)

    @F.pandas_udf("array<int>")
    def tree_keyroots(a: pd.Series) -> pd.Series:
        return a.map(lambda t: None if t is None else [int(k) for k in _tree(t, {}).keyroots])

    @F.pandas_udf("string")
    def tree_mirror(a: pd.Series) -> pd.Series:
        def one(t):
            if t is None:
                return None
            labels, depths = bracket(t)
            order = from_depths(depths).mirror_order
            return to_bracket([labels[i] for i in order], [depths[i] for i in order])

        return a.map(one)

    @F.pandas_udf("string")
    def medoid(trees: pd.Series) -> str:
        t = sorted(x for x in trees if x is not None)
        if not t:
            return None
        a = [x for x in t for _ in t]
        total = np.array(_distances(pd.Series(a), pd.Series(t * len(t)))).reshape(len(t), len(t)).sum(1)
        return t[int(np.argmin(total))]

    for name, f in {
        "tree_size": lambda t: int(t.n),
        "tree_depth": lambda t: int(t.depths.max()),
        "tree_height": lambda t: int(t.heights.max()),
    }.items():
        spark.udf.register(name, F.pandas_udf(_shape(f), "int"))
    for f in (ted, ted_bounded, tree_keyroots, tree_mirror, medoid):
        spark.udf.register(f.func.__name__, f)
    for name, f in {"tree_nodes": tree_nodes, "dp_tables": dp_tables, "dp_cells": dp_cells, "edit_ops": edit_ops}.items():
        spark.udtf.register(name, f)


def views(spark: SparkSession, trees, pairs=None) -> None:
    trees.createOrReplaceTempView("trees")
    if pairs is not None:
        pairs.createOrReplaceTempView("pairs")


@F.udtf(returnType="node int, parent int, depth int, label string, size int, is_keyroot boolean")
class tree_nodes:  # noqa: N801  SQL name
    def eval(self, tree: str):
        labels, depths = bracket(tree)
        t = from_depths(depths)
        for i in range(t.n):
            yield i, int(t.parents[i]), int(depths[i]), labels[i], int(t.sizes[i]), bool(t.owner[i] == i)


@F.udtf(returnType="k int, l int, n_rows int, n_cols int, depth int")
class dp_tables:  # noqa: N801
    def eval(self, a: str, b: str):
        x, y = _tree(a, {}), _tree(b, {})
        for k, hx in zip(x.keyroots, x.heights, strict=True):
            for l, hy in zip(y.keyroots, y.heights, strict=True):  # noqa: E741
                yield int(k), int(l), int(x.sizes[k]), int(y.sizes[l]), int(hx + hy)


@F.udtf(returnType="k int, l int, i int, j int, value double, whole boolean")
class dp_cells:  # noqa: N801
    """Every cell of every table, borders included: i and j are the first nodes of what is compared."""

    def eval(self, a: str, b: str):
        codes: dict[str, int] = {}
        batch: Batch = run([(_tree(a, codes), _tree(b, codes))])
        x, y = batch.pairs[0]
        for k in x.keyroots.tolist():
            for l in y.keyroots.tolist():  # noqa: E741
                r, c = int(x.sizes[k]), int(y.sizes[l])
                t = single.sweep(batch, np.array([0, k, l, r, c]))
                for p in range(r + 1):
                    for q in range(c + 1):
                        i, j = k + r - p, l + c - q
                        whole = p > 0 and q > 0 and int(x.sizes[i]) == p and int(y.sizes[j]) == q
                        yield k, l, i, j, float(t[p, q]), whole


@F.udtf(returnType="step int, op string, left_node int, right_node int, cost double")
class edit_ops:  # noqa: N801
    def eval(self, a: str, b: str):
        codes: dict[str, int] = {}
        for step, o in enumerate(script(_tree(a, codes), _tree(b, codes))):
            yield (step, *o)
