"""Connected components of a link table: least label through neighbours, then label of the label, until nothing moves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from canopy.llm.common import cut


def components(links: DataFrame) -> DataFrame:
    """(a, b) links → (node, component): the smallest node that a node reaches.  Each round is written to the shared folder."""
    pairs = links.select("a", "b").where(F.col("a") != F.col("b"))
    both = cut(pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = cut(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("a")).alias("component")))
    while True:
        # what each node hears: its own label, its neighbours' labels, and (pointer jump) the label of its label
        heard = both.join(labels, F.col("a") == F.col("node")).select(F.col("b").alias("node"), "component")
        up = labels.select(F.col("node").alias("up"), F.col("component").alias("up_component"))
        jumped = labels.join(up, F.col("component") == F.col("up")).select("node", F.col("up_component").alias("component"))
        new = heard.unionByName(jumped).groupBy("node").agg(F.min("component").alias("heard"))
        step = labels.join(new, "node").select("node", F.least("component", "heard").alias("component"), (F.col("heard") < F.col("component")).alias("moved"))
        step = cut(step)
        labels = step.select("node", "component")
        if not step.where("moved").limit(1).count():
            return labels
