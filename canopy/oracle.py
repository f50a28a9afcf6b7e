"""SQL texts that another engine can run on the same tables, built up from small named parts.

``nodes`` turns paths into node tables, ``distance`` evaluates the recurrence cell by cell in waves of remaining nodes: quite another order than that
of any lane, so it is an independent check of all of them.
"""

from __future__ import annotations

LINE_ORDER = "l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity"


def order_paths(where: str = "true") -> str:
    return f"""
li AS (SELECT l_orderkey AS t, row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_ORDER})::INT AS p, l_returnflag, l_linestatus, year(l_shipdate)::VARCHAR AS y FROM lineitem WHERE {where}),
paths AS (SELECT DISTINCT t AS tree_id, []::INT[] AS path, 'order' AS label FROM li
  UNION ALL SELECT t, [p], 'line' FROM li UNION ALL SELECT t, [p, 1], l_returnflag FROM li UNION ALL SELECT t, [p, 2], l_linestatus FROM li UNION ALL SELECT t, [p, 3], y FROM li)"""


def cust_paths(where: str = "true") -> str:
    return f"""
li AS (SELECT l_orderkey AS o, row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_ORDER})::INT AS p, l_returnflag, l_linestatus, year(l_shipdate)::VARCHAR AS y FROM lineitem),
cu AS (SELECT * FROM customer WHERE {where}),
od AS (SELECT o_orderkey, o_custkey, o_orderpriority, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)::INT AS q FROM orders WHERE o_custkey IN (SELECT c_custkey FROM cu)),
lo AS (SELECT o_custkey, q, li.* FROM od JOIN li ON o_orderkey = o),
paths AS (SELECT c_custkey AS tree_id, []::INT[] AS path, c_mktsegment AS label FROM cu UNION ALL SELECT o_custkey, [q], o_orderpriority FROM od
  UNION ALL SELECT o_custkey, [q, p], 'line' FROM lo UNION ALL SELECT o_custkey, [q, p, 1], l_returnflag FROM lo UNION ALL SELECT o_custkey, [q, p, 2], l_linestatus FROM lo UNION ALL SELECT o_custkey, [q, p, 3], y FROM lo)"""


GEO_PATHS = """
na AS (SELECT *, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey)::INT AS p FROM nation),
su AS (SELECT *, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey)::INT AS q FROM supplier),
paths AS (SELECT r_regionkey::BIGINT AS tree_id, []::INT[] AS path, r_name AS label FROM region UNION ALL SELECT n_regionkey, [p], n_name FROM na
  UNION ALL SELECT n_regionkey, [p, q], 'b' || floor(s_acctbal / 1000)::BIGINT FROM su JOIN na ON s_nationkey = n_nationkey)"""

WORD_PATHS = r"""
dl AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1)::INT AS a FROM documents),
ds0 AS (SELECT doc_id, a, string_split(regexp_replace(line, '([.!?]) +', '\1' || chr(1), 'g'), chr(1)) AS ss FROM dl),
ds AS (SELECT doc_id, a, unnest(ss) AS s, generate_subscripts(ss, 1)::INT AS b FROM ds0),
dw AS (SELECT doc_id, a, b, unnest(string_split(s, ' ')) AS w, generate_subscripts(string_split(s, ' '), 1)::INT AS c FROM ds WHERE s <> ''),
paths AS (SELECT doc_id AS tree_id, []::INT[] AS path, 'doc' AS label FROM documents UNION ALL SELECT doc_id, [a], 'line' FROM dl
  UNION ALL SELECT doc_id, [a, b], 'sentence' FROM ds WHERE s <> '' UNION ALL SELECT doc_id, [a, b, c], w FROM dw WHERE w <> '')"""


def session_paths(gap_hours: float = 12.0, where: str = "true") -> str:
    return f"""
e0 AS (SELECT *, CASE WHEN epoch(ts) - lag(epoch(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= {gap_hours * 3600} THEN 0 ELSE 1 END AS new FROM events WHERE {where}),
e1 AS (SELECT *, (sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING))::INT AS s FROM e0),
e2 AS (SELECT *, row_number() OVER (PARTITION BY user_id, s ORDER BY ts, event_id)::INT AS p FROM e1),
paths AS (SELECT DISTINCT user_id AS tree_id, []::INT[] AS path, 'user' AS label FROM e2 UNION ALL SELECT DISTINCT user_id, [s], 'session' FROM e2 UNION ALL SELECT user_id, [s, p], event_type FROM e2)"""


def name_paths(shape: str = "star") -> str:
    base = "nm AS (SELECT p_name, min(p_partkey) AS id FROM part GROUP BY p_name), ch AS (SELECT id, unnest(range(1, length(p_name) + 1))::INT AS p, p_name FROM nm)"
    if shape == "star":
        return base + ", paths AS (SELECT id AS tree_id, []::INT[] AS path, 'ROOT' AS label FROM nm UNION ALL SELECT id, [p], p_name[p] FROM ch)"
    return base + ", paths AS (SELECT id AS tree_id, list_transform(range(1, p::BIGINT), lambda x: 1::INT) AS path, p_name[p] AS label FROM ch)"


#: From paths to nodes: preorder is path order; every prefix of a path is an ancestor or the node itself.
NODES = """
n0 AS (SELECT *, (row_number() OVER (PARTITION BY tree_id ORDER BY path) - 1)::INT AS node, len(path)::INT AS depth FROM paths),
up AS (SELECT tree_id, path[1:k] AS path, count(*)::INT AS size FROM (SELECT tree_id, path, unnest(range(0, len(path) + 1)) AS k FROM paths) GROUP BY ALL),
n1 AS (SELECT n0.*, up.size, (node + up.size - 1)::INT AS rl, CASE WHEN depth > 0 THEN (row_number() OVER (PARTITION BY n0.tree_id, path[1:depth - 1], depth ORDER BY path) - 1)::INT ELSE 0 END AS ord FROM n0 JOIN up USING (tree_id, path)),
nodes AS (SELECT n1.tree_id, n1.node, coalesce(p.node, -1)::INT AS parent, n1.ord, n1.depth, n1.label, n1.size, n1.rl, min(n1.node) OVER (PARTITION BY n1.tree_id, n1.rl) AS owner
  FROM n1 LEFT JOIN n0 p ON n1.depth > 0 AND p.tree_id = n1.tree_id AND p.path = n1.path[1:n1.depth - 1]),
kr AS (SELECT tree_id, node AS k, size, rl FROM nodes WHERE node = owner)"""

#: Keyroot heights: the longest chain of keyroots inside one another.
HEIGHTS = """
kp AS (SELECT a.tree_id, a.k, max(b.k) AS up FROM kr a LEFT JOIN kr b ON a.tree_id = b.tree_id AND b.k < a.k AND b.rl >= a.rl GROUP BY ALL),
kc AS (SELECT a.tree_id, a.k, a.k AS inner_k FROM kr a UNION ALL SELECT c.tree_id, p.up, c.inner_k FROM kc c JOIN kp p ON p.tree_id = c.tree_id AND p.k = c.k WHERE p.up IS NOT NULL),
kd AS (SELECT tree_id, inner_k, count(*) AS above FROM kc GROUP BY ALL),
kh AS (SELECT c.tree_id, c.k, (max(d.above) - min(own.above))::INT AS height FROM kc c JOIN kd d ON d.tree_id = c.tree_id AND d.inner_k = c.inner_k JOIN kd own ON own.tree_id = c.tree_id AND own.inner_k = c.k GROUP BY ALL)"""

TABLES = """
tb AS (SELECT pair_id, x.k, y.k AS l, x.size AS n_rows, y.size AS n_cols, x.size::BIGINT * y.size AS cells, (hx.height + hy.height)::INT AS depth
  FROM pairs JOIN kr x ON x.tree_id = left_id JOIN kr y ON y.tree_id = right_id JOIN kh hx ON hx.tree_id = left_id AND hx.k = x.k JOIN kh hy ON hy.tree_id = right_id AND hy.k = y.k)"""

EDGES = """
own AS (SELECT k.tree_id, k.k, n.owner, count(*) AS nodes FROM kr k JOIN nodes n ON n.tree_id = k.tree_id AND n.node BETWEEN k.k AND k.rl GROUP BY ALL),
ed AS (SELECT pair_id, x.k, y.k AS l, x.owner AS dep_k, y.owner AS dep_l, x.nodes * y.nodes AS cells FROM pairs JOIN own x ON x.tree_id = left_id JOIN own y ON y.tree_id = right_id WHERE x.k <> x.owner OR y.k <> y.owner)"""

CONSECUTIVE = "pairs AS (SELECT tree_id AS pair_id, tree_id AS left_id, nxt AS right_id FROM (SELECT tree_id, lead(tree_id) OVER (ORDER BY tree_id) AS nxt FROM (SELECT DISTINCT tree_id FROM paths)) WHERE nxt IS NOT NULL)"


def with_(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(p.strip() for p in parts) + "\n"


def distance_parts(insert: str = "1", delete: str = "1", rename: str = "CASE WHEN x.label = y.label THEN 0 ELSE 1 END") -> str:
    """Cells by waves; costs are SQL over left node x and right node y."""
    return f"""
xs AS (SELECT pair_id, kr.k, kr.rl AS krl, n.node AS i, n.rl, n.owner, n.label, {delete} AS del FROM pairs JOIN kr ON kr.tree_id = left_id JOIN nodes n ON n.tree_id = left_id AND n.node BETWEEN kr.k AND kr.rl
  , LATERAL (SELECT n.label AS label) x UNION ALL SELECT pair_id, k, rl, rl + 1, NULL, NULL, NULL, 0 FROM pairs JOIN kr ON kr.tree_id = left_id),
ys AS (SELECT pair_id, kr.k AS l, kr.rl AS lrl, n.node AS j, n.rl, n.owner, n.label, {insert} AS ins FROM pairs JOIN kr ON kr.tree_id = right_id JOIN nodes n ON n.tree_id = right_id AND n.node BETWEEN kr.k AND kr.rl
  , LATERAL (SELECT n.label AS label) y UNION ALL SELECT pair_id, k, rl, rl + 1, NULL, NULL, NULL, 0 FROM pairs JOIN kr ON kr.tree_id = right_id),
u AS MATERIALIZED (SELECT x.pair_id, x.k, y.l, x.i, y.j, (krl + 1 - i) + (lrl + 1 - j) AS w, del, ins, x.owner AS ox, y.owner AS oy, x.rl = krl AND y.rl = lrl AS whole,
  CASE WHEN x.rl = krl AND y.rl = lrl THEN i + 1 ELSE x.rl + 1 END AS ji, CASE WHEN x.rl = krl AND y.rl = lrl THEN j + 1 ELSE y.rl + 1 END AS jj, {rename} AS ren FROM xs x JOIN ys y ON x.pair_id = y.pair_id),
t (pair_id, k, l, i, j, w, v) USING KEY (pair_id, k, l, i, j) AS (
  SELECT pair_id, k, l, i, j, w, 0::DOUBLE FROM u WHERE w = 0
  UNION SELECT u.pair_id, u.k, u.l, u.i, u.j, u.w, least(a.v + u.del, b.v + u.ins, CASE WHEN u.ox IS NULL OR u.oy IS NULL THEN NULL WHEN u.whole THEN c.v + u.ren ELSE c.v + d.v END)
  FROM (SELECT DISTINCT w + 1 AS w FROM t) s JOIN u ON u.w = s.w
  LEFT JOIN recurring.t a ON a.pair_id = u.pair_id AND a.k = u.k AND a.l = u.l AND a.i = u.i + 1 AND a.j = u.j
  LEFT JOIN recurring.t b ON b.pair_id = u.pair_id AND b.k = u.k AND b.l = u.l AND b.i = u.i AND b.j = u.j + 1
  LEFT JOIN recurring.t c ON c.pair_id = u.pair_id AND c.k = u.k AND c.l = u.l AND c.i = u.ji AND c.j = u.jj
  LEFT JOIN recurring.t d ON d.pair_id = u.pair_id AND d.k = u.ox AND d.l = u.oy AND d.i = u.i AND d.j = u.j)"""


DISTANCE = "SELECT p.pair_id, p.left_id, p.right_id, t.v AS distance FROM pairs p JOIN t ON t.pair_id = p.pair_id AND t.k = 0 AND t.l = 0 AND t.i = 0 AND t.j = 0"
