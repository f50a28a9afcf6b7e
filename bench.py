"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402


def main() -> None:
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from canopy.operators.distance import tree_distance
    from canopy.operators.pairs import consecutive, size_points
    from canopy.session import cut, ship
    from canopy.sources import families as fam

    ship(spark)
    took: dict[str, float] = {}
    rows: dict[str, float] = {}

    def timed(name: str, make) -> None:
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - t, 3)

    points = list(range(100, 1001, 100))
    words = cut(fam.doc_words(spark, folder))
    tries = cut(fam.doc_trie(spark, folder))
    pages = cut(fam.page_dom(spark, folder))
    orders = cut(fam.order_small(spark, folder))
    w_pairs, t_pairs = cut(size_points(words, points)), cut(size_points(tries, points))
    w200, w400 = w_pairs.where("point = 200"), w_pairs.where("point <= 400")
    p_pairs, o_pairs = cut(consecutive(pages)), cut(consecutive(orders))
    rows["cells_words"] = tree_distance(w_pairs, words).agg(F.sum("cells")).first()[0]
    timed("words_level_adaptive", lambda: tree_distance(w_pairs, words))
    timed("tries_level_adaptive", lambda: tree_distance(t_pairs, tries))
    timed("pages_level_adaptive", lambda: tree_distance(p_pairs, pages))
    timed("orders_level_adaptive", lambda: tree_distance(o_pairs, orders))
    # the strategies on the same smaller pairs: which one wins, and by how much
    timed("words400_level_adaptive", lambda: tree_distance(w400, words))
    for s in ("keyroot_seq", "strategy_seq", "level_naive", "global_wave"):
        timed(f"words400_{s}", lambda s=s: tree_distance(w400, words, strategy=s))
    timed("words200_graph_ordered", lambda: tree_distance(w200, words, strategy="graph_ordered"))
    # 1000 nodes: the plain program against adaptive levels, one core each, and against adaptive levels with all cores of the machine
    w1000 = cut(w_pairs.where("point = 1000").limit(1))
    one = lambda **how: (lambda: tree_distance(w1000, words, partitions=1, **how))
    timed("words1000_one_pair_keyroot_seq", one(strategy="keyroot_seq"))
    timed("words1000_one_pair_level_adaptive", one())
    timed("words1000_one_pair_level_adaptive_cpu", one(strategy="level_adaptive_cpu", cores=int(cpus)))
    rows["speedup_1000_over_keyroot_seq"] = round(took["words1000_one_pair_keyroot_seq"] / took["words1000_one_pair_level_adaptive"], 2)
    timed("synthetic_1000", lambda: tree_distance(consecutive(fam.synthetic(spark, [1000] * 9)), fam.synthetic(spark, [1000] * 9)))
    rows["speedup_over_keyroot_seq"] = round(took["words400_keyroot_seq"] / took["words400_level_adaptive"], 2)
    rows["speedup_over_level_naive"] = round(took["words400_level_naive"] / took["words400_level_adaptive"], 2)
    rows["ns_per_cell_words"] = round(took["words_level_adaptive"] / rows["cells_words"] * 1e9, 1)
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(folder.rstrip("/")), "measures": rows}))


if __name__ == "__main__":
    main()
