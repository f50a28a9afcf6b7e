import numpy as np
import pytest
from pyspark.sql import functions as F

from canopy import costmodel, queries
from canopy.functions import sql
from canopy.functions.structure import complete, nodes, number, parsed
from canopy.lanes.engine import run
from canopy.model import Tree
from canopy.operators import metrics, ops, pairs
from canopy.operators.distance import tree_distance
from canopy.plans import giant
from canopy.sources import families, io, parse
from canopy.sources.tree_files import TreeFileSource
from canopy.streaming import sessions
from tests.oracles import forest_recursion, random_tree

SF = "/root/testdata/sf0.001"


def test_parsers_round_trip():
    labels, depths = ["a{", "b\\", "", "c}", "é"], [0, 1, 2, 1, 2]
    assert parse.bracket(parse.to_bracket(labels, depths)) == (labels, depths)
    assert parse.newick("((a,b)c,d)e;") == (["e", "c", "a", "b", "d"], [0, 1, 2, 2, 1])
    assert parse.json_value('{"k": [1, "x"]}') == (["object", "key:k", "array", "1", '"x"'], [0, 1, 2, 3, 3])
    assert parse.xml("<a><b>t</b>u</a>") == (["a", "b", "t", "u"], [0, 1, 2, 1])
    assert parse.html("<p>x<br>y<p>z") == (["#document", "p", "#text", "br", "#text", "p", "#text"], [0, 1, 2, 2, 2, 1, 2])
    assert parse.html('<script>a="</p>"</script>')[0] == ["#document", "script", "#text"]
    assert parse.trie("ab ac b") == (["trie", "a", "b", "c", "b"], [0, 1, 2, 2, 1])
    assert parse.text("") == (["doc", "line"], [0, 1])
    assert parse.python_ast("x = 1")[0][:2] == ["Module", "Assign"]
    with pytest.raises(ValueError):
        parse.bracket("{a{b}")


def test_edges_and_operations(spark):
    e = spark.createDataFrame([(1, 10, None, "r"), (1, 11, 10, "a"), (1, 12, 10, "b"), (1, 13, 11, "c")], "tree_id bigint, id int, parent_id int, label string")
    t = number(e)
    assert t.first()["labels"] == ["r", "a", "c", "b"] and t.first()["sum_sub"] == 4 + 2
    assert ops.mirror(t).first()["labels"] == ["r", "b", "a", "c"]
    assert ops.prune(t, lambda s: s == "a").first()["labels"] == ["r", "b"]
    assert ops.collapse_unary(t).first()["labels"] == ["r", "a/c", "b"]
    assert ops.subtree_at(t, F.lit(1)).first()["labels"] == ["a", "c"]
    n = {r["node"]: r for r in nodes(t).collect()}
    assert n[2]["parent"] == 1 and n[3]["ord"] == 1 and n[2]["owner"] == 1
    bad = e.unionByName(spark.createDataFrame([(1, 20, 21, "x"), (1, 21, 20, "y")], e.schema))
    with pytest.raises(Exception, match="cycle"):
        number(bad).collect()


def test_distance_options_agree(spark):
    t = families.order_small(spark, SF, "l_orderkey <= 20")
    p = pairs.consecutive(t)
    base = tree_distance(p, t).cache()
    for how in ({"strategy": "keyroot_seq"}, {"direction": "auto"}, {"memory_budget_bytes": 500}, {"attach_how": "merge"}, {"counters": True}):
        assert metrics.max_abs_diff(base, tree_distance(p, t, **how)) == 0
    near = tree_distance(p, t, tau=3.0)
    assert near.count() == base.count() and near.where("distance > 3").count() == 0
    assert near.where("distance is not null").count() == base.where("distance <= 3").count()
    m = tree_distance(p, t, normalise="metric")
    assert m.where("normalised < 0 or normalised > 1").count() == 0
    with pytest.raises(ValueError, match="broadcast"):
        tree_distance(p, t, attach_how="broadcast")
    cost = metrics.spark_cost(tree_distance(p, t))
    assert cost["CartesianProduct"] == 0 and cost["BroadcastNestedLoopJoin"] == 0


def test_giant_pair_equals_one_task(spark):
    rng = np.random.default_rng(3)
    x, y = random_tree(rng, 40, 3), random_tree(rng, 30, 3)
    assert giant.distance(spark, x, y) == run([(x, y)]).distance(0)


def test_sql_surface(spark):
    sql.register(spark)
    r = spark.sql("SELECT ted('{a{b}{c}}', '{a{b}}') d, ted_bounded('{a{b}{c}}', '{x}', 1.0) n, tree_size('{a{b}}') s, tree_height('{a{b{c}{d}}}') h, tree_mirror('{a{b}{c}}') m").first()
    assert (r["d"], r["n"], r["s"], r["h"], r["m"]) == (1.0, None, 2, 1, "{a{c}{b}}")
    assert spark.sql("SELECT * FROM dp_cells('{a{b{c}{d}}}', '{a{b{c}}{d}}')").count() == 25 + 15 + 10 + 6
    assert spark.sql("SELECT sum(cost) c FROM edit_ops('{a{b}{c}}', '{a{b}}')").first()["c"] == 1.0
    assert spark.sql("SELECT max(depth) d FROM dp_tables('{a{b{c}{d}}}', '{a{b{c}}{d}}')").first()["d"] == 2
    assert spark.sql("SELECT medoid(t) m FROM VALUES ('{a}'), ('{a{b}}'), ('{a{b}{c}}') v(t)").first()["m"] == "{a{b}}"


def test_sources_and_sinks(spark, tmp_path):
    folder = tmp_path / "trees"
    folder.mkdir()
    (folder / "one").write_text("{a{b}}\n{c}\n")
    (folder / "two").write_text("{x{y}{z}}\n")
    spark.dataSource.register(TreeFileSource)
    d = spark.read.format("bracket_trees").load(str(folder))
    assert sorted(r["n"] for r in d.collect()) == [1, 2, 3] and d.where("n >= 2").count() == 2
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    assert spark.read.format("bracket_trees").option("pushdown", "true").load(str(folder)).where("n >= 2").count() == 2
    spark.conf.unset("spark.sql.python.filterPushdown.enabled")
    t = complete(d)
    io.write(t, str(tmp_path / "out"))
    assert io.read_any(spark, str(tmp_path / "out")).count() == 3
    io.write(t, None, "noop")
    j = parsed(spark.createDataFrame([(1, '{"a": 1}')], "id bigint, v string"), "id", "v", parse.json_value)
    assert j.first()["n"] == 3


def test_stream_equals_batch(spark, tmp_path):
    events = io.load(spark, SF, "events").where("user_id <= 20")
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    q = sessions.session_windows(stream, "12 hours").writeStream.format("memory").queryName("s").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {(r["user_id"], r["start"]) for r in spark.table("s").collect()}
    want = {(r["user_id"], r["start"]) for r in sessions.session_windows(events, "12 hours").collect()}
    assert got and got <= want  # windows that the watermark hasn't passed stay open
    b = sessions.template_distance(sessions.session_windows(events), [("buy", ["view", "purchase"]), ("look", ["view"])])
    assert b.where("distance < 0").count() == 0


def test_cost_model():
    m = costmodel.MachineProfile()
    assert costmodel.waves(4, 5, 8) == 8 and costmodel.waves(10, 5, 4) == 3 * 8
    assert costmodel.t_striped(32, 32, 32, 1, 0) == 63 == costmodel.waves(32, 32, 32)
    a, b, c = costmodel.crossings(m)
    assert 1 < a < b
    assert costmodel.choose_lane(a - 1, (a, b, c)) == "thread" and costmodel.choose_lane(a, (a, b, c)) == "warp"


def test_whole_queries_take_all_orders(spark):
    for name in ("l_orderkey <=", "pair_id <=", "id <= 10"):
        assert not [q for q, text in queries.SQL.items() if q.endswith("_whole") and name in text]
    t = families.order_small(spark, SF)
    ids = sorted(r["tree_id"] for r in t.select("tree_id").collect())
    # every tree against the next by the recursion of forests, on a spread of pairs beyond the fixture's keys
    keys = {r["tree_id"]: r for r in t.select("tree_id", "sizes", "label_keys").collect()}
    tree = lambda i: Tree(np.array(keys[i]["sizes"], np.int64), np.array(keys[i]["label_keys"], np.int64))
    few = [(a, b) for a, b in zip(ids, ids[1:]) if a > 60 and len(keys[a]["sizes"]) <= 13 and len(keys[b]["sizes"]) <= 13][:25]
    want = {a: forest_recursion(tree(a), tree(b), lambda i: 1, lambda j: 1, lambda i, j, x=tree(a), y=tree(b): int(x.labels[i] != y.labels[j])) for a, b in few}
    assert len(want) == 25
    first = None
    for name in ("ted_keyroot_seq_whole", "ted_strategy_seq_whole", "ted_global_wave_whole", "ted_level_naive_whole", "ted_level_adaptive_whole", "ted_direction_left_whole", "ted_memory_budget_whole"):
        got = {r["pair_id"]: r["distance"] for r in queries.QUERIES[name](spark, SF).collect()}
        assert sorted(got) == ids[:-1], name
        assert {a: got[a] for a in want} == want, name
        first = first or got
        assert got == first, name
    assert queries.QUERIES["bounds_sandwich_whole"](spark, SF).first()["violations"] == 0
    assert queries.QUERIES["distance_matrix"](spark, SF).count() == families.names(spark, SF).count() - 1


def test_every_query_has_a_schema(spark):
    assert len(queries.QUERIES) > 80 and set(queries.SQL) <= set(queries.QUERIES)
    assert queries.QUERIES["ted_orders"](spark, SF).count() > 0


def test_interval_join_sees_fractions_of_a_second(spark):
    from canopy.operators import join

    rows = [(1, "a", "10:00:00.1", "10:00:05.2"), (1, "b", "10:00:05.3", "10:00:07"), (1, "c", "10:00:05.2", "10:00:05.25")]
    x = spark.createDataFrame(rows, "g int, id string, s string, e string").selectExpr("g", "id", "cast('2024-01-01 ' || s as timestamp_ntz) as start", "cast('2024-01-01 ' || e as timestamp_ntz) as end")
    got = {(r["l_id"], r["r_id"]) for r in join.interval(x, x, "g", "start", "end", 2).where("l_id < r_id").collect()}
    assert got == {("a", "c")}
