"""What large tables need of the queries on all orders: equal pairs and shapes are worked on once, tables of one shape go side by side."""

import numpy as np
import pytest

from canopy import queries
from canopy.costs import NodeCost
from canopy.lanes import alike, engine, packed, single, stacked
from canopy.lanes.engine import Options, run
from canopy.lanes.pair import Batch
from canopy.model import Tree, from_depths
from canopy.operators import bounds, ops, pairs, script
from canopy.operators.distance import subtree_distances, tree_distance
from canopy.plans import graph, schedule
from canopy.sources import families
from tests.oracles import random_tree

SF = "/root/testdata/sf0.001"


def some_pairs(n=30, size=14):
    rng = np.random.default_rng(5)
    return [(random_tree(rng, int(rng.integers(1, size)), 3), random_tree(rng, int(rng.integers(1, size)), 3)) for _ in range(n)]


def calls(monkeypatch, where, name):
    """Numbers of tables (or 1) of the calls of ``where.name``."""
    seen, f = [], getattr(where, name)

    def counted(*a, **k):
        seen.append(a[1].shape[1] if len(a) > 1 and getattr(a[1], "ndim", 0) == 2 else 1)
        return f(*a, **k)

    monkeypatch.setattr(where, name, counted)
    return seen


def check_lane(monkeypatch, where, name, most, options):
    """Distances are those of the plain program, in at most ``most`` calls."""
    p = some_pairs() * 3
    want = [run([q], options=Options("keyroot_seq")).distance(0) for q in p]
    seen = calls(monkeypatch, where, name)
    got = run(p, options=options)
    assert [got.distance(k) for k in range(len(p))] == want
    assert 0 < len(seen) <= most


def test_sweeps_of_one_shape_go_side_by_side(monkeypatch):
    check_lane(monkeypatch, stacked, "sweep", 1500, Options(lanes=("sweep",)))


def test_equal_pairs_are_computed_once(spark):
    t = families.order_small(spark, SF, "l_orderkey <= 60")
    p = pairs.consecutive(t)
    twice = p.unionByName(p.selectExpr("pair_id + 1000 as pair_id", "left_id", "right_id"))
    few, members = pairs.fold(twice, t)
    assert few.count() <= p.count() and members.count() == 2 * p.count()
    got = {r["pair_id"]: r["distance"] for r in tree_distance(twice, t, folded=True).collect()}
    want = {r["pair_id"]: r["distance"] for r in tree_distance(p, t).collect()}
    assert got == want | {k + 1000: v for k, v in want.items()}


def test_orders_without_a_row_per_node_are_the_same_trees(spark):
    from canopy.functions.structure import from_paths
    from canopy.sources.io import load

    a = families.order_small(spark, SF)
    b = from_paths(families.order_paths(load(spark, SF, "lineitem")))
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0


def test_shapes_of_a_batch_at_once():
    from canopy.functions.structure import _shapes

    rng = np.random.default_rng(1)
    all_depths = [random_tree(rng, int(rng.integers(1, 40))).depths for _ in range(200)] + [np.arange(90)]
    ends = np.concatenate(([0], np.cumsum([len(d) for d in all_depths])))
    sizes, key, height, left = _shapes(np.concatenate(all_depths), ends)
    for d, a, b in zip(all_depths, ends, ends[1:]):
        t = from_depths(d)
        assert sizes[a:b].tolist() == t.sizes.tolist() and np.flatnonzero(key[a:b]).tolist() == t.keyroots.tolist()
        assert height[a:b][t.keyroots].tolist() == t.heights.tolist() and sizes[a:b][left[a:b]].sum() == t.mirrored().work


def test_waves_of_one_shape_go_side_by_side(monkeypatch):
    check_lane(monkeypatch, stacked, "wave", 1500, Options(lanes=("wave",)))


def test_striped_waves_of_one_shape_go_side_by_side(monkeypatch):
    check_lane(monkeypatch, stacked, "wave", 1500, Options(lanes=("wave",), stripe=4))


def test_tables_of_one_tile_go_side_by_side(monkeypatch):
    check_lane(monkeypatch, stacked, "sweep", 1500, Options(lanes=("tiles",)))


def test_larger_tables_still_go_tile_by_tile(monkeypatch):
    check_lane(monkeypatch, single, "tiles", 10**6, Options(lanes=("tiles",), tile=(3, 4)))


def test_waves_run_over_all_pairs(monkeypatch):
    check_lane(monkeypatch, packed, "global_wave", 1, Options("global_wave"))


def test_a_graph_is_built_once_per_pair_of_shapes(monkeypatch):
    check_lane(monkeypatch, engine, "dependency_edges", 30, Options("graph_ordered"))


def test_the_scalar_lane_keeps_its_lists(monkeypatch):
    check_lane(monkeypatch, single.Sequential, "__init__", 90, Options(lanes=("scalar",)))


def test_naive_levels_keep_their_lists(monkeypatch):
    check_lane(monkeypatch, single.Sequential, "__init__", 90, Options("level_naive"))


def test_position_costs_are_asked_once_per_pair():
    asked = []

    def rename(x, i, y, j):
        asked.append(1)
        return (i + j) % 4

    p = some_pairs()
    cost = NodeCost(lambda _, i: 1 + i % 3, lambda _, j: 2 + j % 2, rename)
    got = run(p, cost)
    assert len(asked) == len(p)
    assert [got.distance(k) for k in range(len(p))] == [run([q], cost, Options("keyroot_seq")).distance(0) for q in p]


def test_scripts_of_a_batch(monkeypatch):
    p = some_pairs()
    seen = calls(monkeypatch, single, "sweep")
    done = run(p)
    ops = [script.walk(done, k) for k in range(len(p))]
    assert [sum(o[3] for o in x) for x in ops] == [done.distance(k) for k in range(len(p))]
    assert ops == [script.script(*q) for q in p]
    monkeypatch.setattr(script, "LISTS", 0)
    before = len(seen)
    assert [script.walk(done, k) for k in range(len(p))] == ops and before < len(seen)


def test_dependencies_run_once_per_pair_of_shapes(spark, monkeypatch):
    rows = []
    real = graph.longest_path_depths
    monkeypatch.setattr(graph, "longest_path_depths", lambda t, e: (rows.append(t.select("pair_id").distinct().count()), real(t, e))[1])
    got = queries.QUERIES["dependency_depth_longest_path_whole"](spark, SF)
    t = families.order_small(spark, SF)
    want = schedule.tables(pairs.consecutive(t), t).select("pair_id", "k", "l", "depth")
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0
    assert rows[0] <= 17 * 17 < t.count()


def test_cells_of_few_pairs_are_dealt_over_parts(spark):
    t = families.geo(spark, SF)
    got = graph.cell_dependencies(pairs.consecutive(t), t)
    assert "part" in got._jdf.queryExecution().optimizedPlan().toString()
    assert got.count() == got.distinct().count() > 0


def test_customers_trees_need_no_row_per_node(spark):
    t = families.cust_orders(spark, SF)
    plan = t._jdf.queryExecution().optimizedPlan().toString()
    assert "Window" not in plan and "Union" not in plan
    assert t.selectExpr("sum(n)").first()[0] == sum(families.load(spark, SF, x).count() * k for x, k in (("customer", 1), ("orders", 1), ("lineitem", 4)))


def test_lane_mix_parses_only_the_texts_of_its_pairs(spark, monkeypatch):
    seen, real = [], families.doc_words
    monkeypatch.setitem(families.FAMILIES, "doc_words", lambda *a, **k: (seen.append(k.get("only") is not None), real(*a, **k))[1])
    assert queries.QUERIES["lane_mix"](spark, SF).where("family = 'doc_words'").count() > 0 and seen == [False, True]
    ids = real(spark, SF).select("tree_id").limit(3)
    assert real(spark, SF, only=ids).count() == 3


def test_cost_curves_are_those_of_the_tables_sizes(spark):
    got = {r["n"]: r["thread"] for r in queries.QUERIES["cost_curves"](spark, SF).collect()}
    assert set(got) == {r["n"] for r in families.cust_orders(spark, SF).select("n").distinct().collect()}
    assert all(v == n * n * 1e-9 for n, v in got.items())


def test_thresholds_are_sizes_of_the_table(spark):
    c = {r["n"]: r for r in queries.QUERIES["cost_curves"](spark, SF).collect()}
    r = queries.QUERIES["thresholds"](spark, SF).first()
    for a, b in (("warp", "thread"), ("block", "warp"), ("multi", "block")):
        last = max((n for n in c if c[n][a] >= c[n][b]), default=0)
        assert r[f"theta_{a}"] == min((n for n in c if n > last), default=None)


def test_recursive_trees_hold_every_event(spark):
    t = families.event_recursive(spark, SF)
    e = families.load(spark, SF, "events")
    assert t.selectExpr("sum(n)").first()[0] == e.count()
    draws = {r["event_id"]: r["d"] for r in e.selectExpr("event_id", "xxhash64(event_id) as d").where("event_id < 1000").collect()}
    depth = [0]
    ids = sorted(draws)
    for i in range(1, len(ids)):
        depth.append(depth[draws[ids[i]] % i] + 1)
    first = t.where("tree_id = 1").first()
    assert (first["n"], first["max_depth"]) == (len(ids), max(depth))


def test_cells_of_every_two_line_trees(spark):
    got = queries.QUERIES["udtf_dp_cells"](spark, SF)
    n = families.load(spark, SF, "lineitem").selectExpr("l_returnflag", "l_linestatus", "year(l_shipdate)").distinct().count()
    # a root and two of three leaves are keyroots: tables of 5 and 2 columns and rows, borders included
    assert got.count() == n * (n - 1) // 2 * (5 + 2 + 2) ** 2
    r = got.where("k = 0 and l = 0 and i = 0 and j = 0").first()
    cut = lambda x: x.replace("}", "").split("{")[2:]
    assert r["value"] == sum(a != b for a, b in zip(cut(r["l_tree"]), cut(r["r_tree"]), strict=True))


def test_bounds_count_every_pair(spark, monkeypatch):
    from pyspark.sql import functions as F

    from canopy.operators import bounds

    seen, real = [], bounds.upper
    # bounds that all pairs violate: each pair must count, though equal ones are looked at once
    monkeypatch.setattr(bounds, "upper", lambda p, t: (seen.append(p.count()), real(p, t).withColumn("upper", F.lit(-1.0)))[1])
    n = families.order_small(spark, SF).count() - 1
    assert queries.QUERIES["bounds_sandwich_whole"](spark, SF).first()["violations"] == n and 0 < seen[0] <= n


def test_counts_of_dependencies_go_by_shape(spark, monkeypatch):
    seen, real = [], graph.edges
    monkeypatch.setattr(graph, "edges", lambda p, t: (seen.append(p.count()), real(p, t))[1])
    got = queries.QUERIES["dependency_counts_whole"](spark, SF)
    assert got.count() == families.order_small(spark, SF).count() - 1 and seen[0] <= 17 * 17


def test_edges_run_once_per_pair_of_shapes(spark, monkeypatch):
    seen, real = [], graph.edges
    monkeypatch.setattr(graph, "edges", lambda p, t: (seen.append(p.count()), real(p, t))[1])
    t = families.order_small(spark, SF, queries.SMALL)
    p = pairs.consecutive(t)
    twice = p.unionByName(p.selectExpr("pair_id + 1000 as pair_id", "left_id", "right_id"))
    got = queries.by_shape(twice, t, lambda a, b: graph.edges(a, b))
    want = real(twice, t)
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0
    assert seen[0] < twice.count() / 2 + 1


def test_set_operations_make_the_trees_once(spark):
    got = queries.QUERIES["fingerprint_setops"](spark, SF)
    assert "MapInArrow" not in got._jdf.queryExecution().optimizedPlan().toString() and got.count() == 5


def test_subtree_distances_of_equal_pairs(spark):
    t = families.order_small(spark, SF, "l_orderkey <= 20")
    p = pairs.consecutive(t)
    twice = p.unionByName(p.selectExpr("pair_id + 1000 as pair_id", "left_id", "right_id"))
    a = subtree_distances(twice, t)
    assert "posexplode" in a._jdf.queryExecution().optimizedPlan().toString()
    roots = {r["pair_id"]: r["d"] for r in a.where("i = 0 and j = 0").collect()}
    assert roots == {r["pair_id"]: r["distance"] for r in tree_distance(twice, t).collect()}


def test_ted_direction_auto_whole_folds_equal_pairs(spark):
    got = queries.QUERIES["ted_direction_auto_whole"](spark, SF)
    assert "like#" in got._jdf.queryExecution().optimizedPlan().toString()
    assert got.count() == families.order_small(spark, SF).count() - 1


def test_ted_keyroot_seq_whole_folds_equal_pairs(spark):
    got = queries.QUERIES["ted_keyroot_seq_whole"](spark, SF)
    assert "like#" in got._jdf.queryExecution().optimizedPlan().toString()
    assert got.count() == families.order_small(spark, SF).count() - 1


def test_ted_memory_budget_whole_folds_equal_pairs(spark):
    got = queries.QUERIES["ted_memory_budget_whole"](spark, SF)
    assert "like#" in got._jdf.queryExecution().optimizedPlan().toString()
    assert got.count() == families.order_small(spark, SF).count() - 1


def test_ted_strategy_seq_whole_folds_equal_pairs(spark):
    got = queries.QUERIES["ted_strategy_seq_whole"](spark, SF)
    assert "like#" in got._jdf.queryExecution().optimizedPlan().toString()
    assert got.count() == families.order_small(spark, SF).count() - 1


def check_side_by_side(monkeypatch, options):
    """Pairs of one shape are filled by one program, not by one each, and none is mixed with its neighbour."""
    rng = np.random.default_rng(7)
    shapes = [random_tree(rng, int(rng.integers(1, 14))) for _ in range(4)]
    labelled = lambda t: Tree(t.sizes, rng.integers(0, 3, t.n))
    p = [(labelled(shapes[k % 2]), labelled(shapes[2 + k % 2])) for k in range(60)]
    want = [run([q], options=Options("keyroot_seq")).distance(0) for q in p]
    alone, together = calls(monkeypatch, single.Sequential, "__init__"), calls(monkeypatch, alike.SideBySide, "__init__")
    got = run(p, options=options)
    assert [got.distance(k) for k in range(len(p))] == want
    assert len(together) == 2 and not alone


def test_scalar_tables_of_one_shape_of_pair_go_side_by_side(monkeypatch):
    check_side_by_side(monkeypatch, Options(lanes=("scalar",)))


def test_kinds_of_orders_are_those_of_their_trees(spark):
    p, t = queries.kinds(spark, SF)
    every = families.order_small(spark, SF)
    plain = {r["pair_id"]: r["right_id"] for r in pairs.consecutive(every).collect()}
    trees = {r["tree_id"]: (r["labels"], r["sizes"]) for r in every.collect()}
    assert {r["pair_id"]: r["right_id"] for r in p.collect()} == plain
    assert all(trees[r["left_id"]] == trees[r["left_kind"]] and trees[r["right_id"]] == trees[r["right_kind"]] for r in p.collect())
    kinds = {r["tree_id"]: (r["labels"], r["sizes"]) for r in t.collect()}
    assert all(trees[k] == v for k, v in kinds.items()) and len(kinds) == len({str(v) for v in trees.values()})


def test_graph_tables_of_one_shape_of_pair_go_side_by_side(monkeypatch):
    check_side_by_side(monkeypatch, Options("graph_ordered"))


def test_naive_levels_of_one_shape_of_pair_go_side_by_side(monkeypatch):
    check_side_by_side(monkeypatch, Options("level_naive"))


def check_even(monkeypatch, name, options):
    """Tables of equal subtrees take the path for them, others do not; both give the plain program's distances."""
    rng = np.random.default_rng(8)
    x, y = random_tree(rng, 12), random_tree(rng, 11)
    labelled = lambda t: Tree(t.sizes, rng.integers(0, 3, t.n))
    for p in ([(labelled(x), labelled(y)) for _ in range(20)], some_pairs()):
        seen, real = [], getattr(stacked, "_even")
        with monkeypatch.context() as m:
            m.setattr(stacked, "_even", lambda sizes: (seen.append(real(sizes)), seen[-1])[1])
            got = run(p, options=options)
        assert [got.distance(k) for k in range(len(p))] == [run([q], options=Options("keyroot_seq")).distance(0) for q in p]
        assert seen.count(True) > 0


def test_even_waves(monkeypatch):
    check_even(monkeypatch, "wave", Options(lanes=("wave",)))


def test_even_sweeps_of_one_tile(monkeypatch):
    check_even(monkeypatch, "sweep", Options(lanes=("tiles",)))


def test_position_costs_of_shapes_are_asked_once_per_pair_of_shapes():
    asked = []
    p = some_pairs() * 2
    ren = lambda x, i, y, j: (asked.append(1), (i + j) % 4)[1]
    cost = NodeCost(lambda _, i: 1 + i % 3, lambda _, j: 2 + j % 2, ren, of_shapes=True)
    got = run(p, cost)
    assert len(asked) == len({(x.sizes.tobytes(), y.sizes.tobytes()) for x, y in p}) < len(p)
    plain = NodeCost(lambda _, i: 1 + i % 3, lambda _, j: 2 + j % 2, lambda x, i, y, j: (i + j) % 4)
    assert [got.distance(k) for k in range(len(p))] == [run([q], plain, Options("keyroot_seq")).distance(0) for q in p]


def alike_pairs(n=40):
    """Pairs of a few shapes, each often enough to go side by side, and some alone."""
    rng = np.random.default_rng(9)
    out = some_pairs(10)
    for _ in range(4):
        x, y = random_tree(rng, int(rng.integers(1, 14))), random_tree(rng, int(rng.integers(1, 14)))
        out += [(Tree(x.sizes, rng.integers(0, 3, x.n)), Tree(y.sizes, rng.integers(0, 3, y.n))) for _ in range(n // 4)]
    return out


def test_bounds_of_pairs_of_one_shape(monkeypatch):
    p = alike_pairs()
    for kind in bounds.LOWER[2:]:
        want = [bounds.lower_of(x, y, (kind,)) for x, y in p]
        assert bounds._each(p, lambda x, y: bounds.lower_of(x, y, (kind,)), lambda q: bounds.lower_alike(q, (kind,))).tolist() == want
    want = [bounds.upper_of(x, y) for x, y in p]
    one = []
    assert bounds._each(p, lambda x, y: (one.append(1), bounds.upper_of(x, y))[1], bounds.upper_alike).tolist() == want and len(one) < len(p) / 2


def test_shapes_of_orders_are_those_of_their_trees(spark):
    p, t = queries.shapes(spark, SF)
    sizes = {r["tree_id"]: r["sizes"] for r in families.order_small(spark, SF).collect()}
    kinds = {r["tree_id"]: r["sizes"] for r in t.collect()}
    assert len(kinds) == len({str(v) for v in sizes.values()})
    rows = p.collect()
    assert len(rows) == len(sizes) - 1 and all(sizes[r["left_id"]] == kinds[r["left_kind"]] and sizes[r["right_id"]] == kinds[r["right_kind"]] for r in rows)


def test_counts_of_dependencies_make_trees_of_shapes_only(spark, monkeypatch):
    seen, real = [], families.order_small
    monkeypatch.setattr(families, "order_small", lambda *a, **k: (seen.append(k["only"].count()), real(*a, **k))[1])
    assert queries.QUERIES["dependency_counts_whole"](spark, SF).count() > 1000 and max(seen) <= 17


def test_set_operations_from_one_count(spark):
    a = spark.createDataFrame([(x,) for x in (1, 1, 1, 2, 3, 3, 7, None, None)], "fingerprint long")
    b = spark.createDataFrame([(x,) for x in (1, 3, 3, 3, 4, 4, None)], "fingerprint long")
    got = {r["kind"]: r["trees"] for r in ops.shared_counts(a, b).collect()}
    assert got == {k: ops.shared_subtrees(a, b, k).count() for k in ("except", "intersect", "union", "except_all", "intersect_all")}
    assert {r["trees"] for r in ops.shared_counts(a.limit(0), b.limit(0)).collect()} == {0}


def test_small_graphs_are_peeled_by_one_task(spark, monkeypatch):
    t = families.order_small(spark, SF, "l_orderkey <= 30")
    p = pairs.consecutive(t)
    seen, real = [], graph._rounds
    monkeypatch.setattr(graph, "_rounds", lambda *a: (seen.append(1), real(*a))[1])
    want = schedule.tables(p, t).select("pair_id", "k", "l", "depth")
    for most, rounds in ((graph.LOCAL_EDGES, 0), (40, 1), (0, 2)):
        monkeypatch.setattr(graph, "LOCAL_EDGES", most)
        got = graph.longest_path_depths(schedule.tables(p, t), graph.edges(p, t))
        assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0 and len(seen) == rounds


def test_scripts_of_pairs_of_one_shape():
    p = alike_pairs()
    for cost in (None, NodeCost(lambda _, i: 1 + i % 3, lambda _, j: 2 + j % 2, lambda x, i, y, j: (i + j) % 4)):
        done = run(p, cost)
        got = [[] for _ in p]
        for k, op, i, j, price in zip(*(v.tolist() for v in script.walks(done)), strict=True):
            got[k].append((script.NAMES[op], i, j, price))
        assert got == [script.walk(done, k) for k in range(len(p))]


def test_edges_come_from_shapes_of_orders(spark, monkeypatch):
    seen, real = [], families.order_small
    monkeypatch.setattr(families, "order_small", lambda *a, **k: (seen.append(k["only"].count()), real(*a, **k))[1])
    got = queries.QUERIES["dependency_edges_whole"](spark, SF)
    assert max(seen) <= 17
    t = real(spark, SF)
    want = graph.edges(pairs.consecutive(t), t)
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_subtree_distances_of_kinds(spark):
    p, t = queries.kinds(spark, SF)
    p = p.where("pair_id <= 40")
    every = families.order_small(spark, SF)
    got = subtree_distances(p, t)
    want = subtree_distances(p.select("pair_id", "left_id", "right_id"), every)
    assert "left_kind" in p.columns and t.count() < every.count()
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0 < got.count()


def test_chosen_paths_of_one_shape_of_pair_go_side_by_side(monkeypatch):
    check_side_by_side(monkeypatch, Options("strategy_seq"))


def test_chosen_paths_of_a_batch_are_those_of_each_pair():
    rng = np.random.default_rng(3)
    shapes = [random_tree(rng, int(rng.integers(2, 30))) for _ in range(6)]
    shapes += [s.mirrored() for s in shapes]
    labelled = lambda t: Tree(t.sizes, rng.integers(0, 3, t.n))
    p = [(labelled(shapes[k % 12]), labelled(shapes[k % 7])) for k in range(84 * 9)]
    p += [(labelled(shapes[k]), labelled(random_tree(rng, 20))) for k in range(5)]
    order = rng.permutation(len(p))
    p = [p[k] for k in order]
    done = run(p, options=Options("strategy_seq"))
    for k in range(0, len(p), 11):
        one = run([p[k]], options=Options("strategy_seq"))
        assert (done.matrix(k) == one.matrix(0)).all() and (one.matrix(0) == run([p[k]], options=Options("keyroot_seq")).matrix(0)).all()
        assert done.filled[k] == one.filled[0] == one.counters.cells
    assert done.filled.sum() == done.counters.cells


def test_a_small_budget_is_kept_and_shares_no_steps(monkeypatch):
    rng = np.random.default_rng(5)
    trees = [from_depths([0] + [1, 2, 2, 2] * int(k)) for k in rng.integers(1, 6, 61)]
    trees = [Tree(t.sizes, rng.integers(0, 4, t.n)) for t in trees]
    p = list(zip(trees, trees[1:], strict=False))
    want = [run([q], options=Options("keyroot_seq")).distance(0) for q in p]
    tables = Batch(p).tables()
    largest = int(((tables[3] + 1) * (tables[4] + 1)).max())
    for lanes in (None, ("sweep",), ("wave",), ("packed",), ("scalar", "sweep")):
        packs = calls(monkeypatch, packed, "packed")
        done = run(p, options=Options(lanes=lanes, budget_bytes=2000))
        assert [done.distance(k) for k in range(len(p))] == want
        assert done.counters.peak_cells <= max(250, largest)
        assert sum(v[0] for v in done.counters.lanes.values()) == tables.shape[1]
        # chunks of few tables aren't worth a pack's steps, unless nothing else is allowed
        assert len(packs) > 100 if lanes == ("packed",) else len(packs) < 10
    # a budget with room for crowds leaves the choice of lanes as it is
    assert run(p, options=Options(budget_bytes=1 << 30)).counters.lanes == run(p).counters.lanes
