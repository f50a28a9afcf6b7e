"""Groups of similar trees: components of a link table, medoids, votes of neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from canopy.session import cut


def components(edges: DataFrame, a: str = "left_id", b: str = "right_id", max_rounds: int = 64) -> DataFrame:
    """(node, component): least node reachable.  Labels travel along edges and then jump to their label's label; lineage is cut each round."""
    e = edges.select(F.col(a).alias("x"), F.col(b).alias("y"))
    e = cut(e.unionByName(e.select(F.col("y").alias("x"), F.col("x").alias("y"))).distinct())
    labels = cut(e.groupBy(F.col("x").alias("node")).agg(F.least(F.min("y"), F.col("x")).alias("component")))
    for _ in range(max_rounds):
        near = e.join(labels, F.col("x") == F.col("node")).select(F.col("y").alias("node"), "component")
        up = labels.select(F.col("node").alias("u"), F.col("component").alias("uc"))
        far = labels.join(up, F.col("component") == F.col("u")).select("node", F.col("uc").alias("component"))
        heard = near.unionByName(far).groupBy("node").agg(F.min("component").alias("heard"))
        new = cut(labels.join(heard, "node").select("node", F.least("component", "heard").alias("component"), (F.col("heard") < F.col("component")).alias("moved")))
        labels = new.select("node", "component")
        if not new.where("moved").limit(1).count():
            return labels
    raise RuntimeError(f"labels still move after {max_rounds} rounds")


def medoids(distances: DataFrame, groups: DataFrame) -> DataFrame:
    """(group_id, tree_id, total): in each group the tree with the least summed distance to the others (ties by id).

    distances: left_id, right_id, distance for the pairs of a group; groups: tree_id, group_id.
    """
    both = distances.select("left_id", "distance").unionByName(distances.select(F.col("right_id").alias("left_id"), "distance"))
    total = both.groupBy(F.col("left_id").alias("tree_id")).agg(F.sum("distance").alias("total"))
    t = groups.join(total, "tree_id", "left").withColumn("total", F.coalesce("total", F.lit(0.0)))
    best = t.groupBy("group_id").agg(F.min(F.struct("total", "tree_id")).alias("b"))
    return best.select("group_id", F.col("b.tree_id").alias("tree_id"), F.col("b.total").alias("total"))


def vote(neighbours: DataFrame, labels: DataFrame, label: str) -> DataFrame:
    """(tree_id, label): the label most neighbours have (ties: the lower one).  neighbours: left_id, right_id, distance, rank."""
    v = neighbours.join(labels.select(F.col("doc_id").alias("right_id"), F.col(label).alias("label")), "right_id")
    c = v.groupBy("left_id", "label").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("left_id").orderBy(F.desc("n"), "label")
    return c.withColumn("r", F.row_number().over(w)).where("r = 1").select(F.col("left_id").alias("tree_id"), "label")
