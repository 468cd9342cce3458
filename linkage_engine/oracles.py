"""DuckDB SQL that derives trees, cuts and hierarchies in another way than the engine.

The tree comes from a recursion over all pairs: its working rows are the vertices outside the
tree with their best edge, and each step takes the smallest under (w, u, v).
"""

from __future__ import annotations

from linkage_engine.sources.synthetic import A, B, P

SQ = "list_sum(list_transform(list_zip(a.f, b.f), lambda z: (z[1] - z[2]) * (z[1] - z[2])))::BIGINT"
MANHATTAN = "list_sum(list_transform(list_zip(a.f, b.f), lambda z: abs(z[1] - z[2])))::BIGINT"
CHEBYSHEV = "list_max(list_transform(list_zip(a.f, b.f), lambda z: abs(z[1] - z[2])))::BIGINT"
CUBES = "list_sum(list_transform(list_zip(a.f, b.f), lambda z: abs(z[1] - z[2]) ** 3))::BIGINT"
CANBERRA = "list_sum(list_transform(list_zip(a.f, b.f), lambda z: CASE WHEN abs(z[1]) + abs(z[2]) > 0 THEN abs(z[1] - z[2])::DOUBLE / (abs(z[1]) + abs(z[2])) ELSE 0.0 END))"
HAMMING = "bit_count(xor(a.f, b.f))::BIGINT"


def cosine(f: str, g: str) -> str:
    """1 less the cosine; 1 where a side has no length."""
    dot = lambda x, y: f"list_sum(list_transform(list_zip({x}, {y}), lambda z: z[1]::DOUBLE * z[2]))"
    size = f"sqrt({dot(f, f)}) * sqrt({dot(g, g)})"
    return f"CASE WHEN {size} > 0 THEN 1 - {dot(f, g)} / ({size}) ELSE 1.0 END"


COSINE = cosine("a.f", "b.f")
ANGULAR = f"acos(greatest(-1.0, least(1.0, 1 - ({COSINE})))) / pi()"
CORRELATION = cosine(*(f"list_transform({x}.f, lambda x: x - list_avg({x}.f))" for x in "ab"))
LEVENSHTEIN = "levenshtein(a.f, b.f)::BIGINT"
JACCARD = "1000000 - CASE WHEN len(list_distinct(list_concat(a.f, b.f))) > 0 THEN (1000000 * len(list_intersect(a.f, b.f)) // len(list_distinct(list_concat(a.f, b.f)))) ELSE 1000000 END"


def walk_cte(points: str, weight: str = SQ) -> str:
    """CTEs pts, d and prim(step, x, p, w): the order in which vertices join the tree."""
    return f"""
WITH RECURSIVE pts AS MATERIALIZED ({points}),
d AS MATERIALIZED (SELECT a.id AS a, b.id AS b, {weight} AS w FROM pts a JOIN pts b ON a.id <> b.id),
grow(step, x, p, w, nx) AS (
  SELECT 1, x, p, w, first_value(x) OVER (ORDER BY w, least(x, p), greatest(x, p)) FROM
    (SELECT b AS x, a AS p, w FROM d WHERE a = (SELECT min(id) FROM pts))
  UNION ALL
  SELECT step, x, p, w, first_value(x) OVER (ORDER BY w, least(x, p), greatest(x, p)) FROM
    (SELECT g.step + 1 AS step, g.x, CASE WHEN d.w < g.w OR (d.w = g.w AND d.a < g.p) THEN d.a ELSE g.p END AS p, least(d.w, g.w) AS w
     FROM grow g JOIN d ON d.a = g.nx AND d.b = g.x WHERE g.x <> g.nx)
),
prim AS (SELECT step, x, p, w FROM grow WHERE x = nx),
path AS (SELECT 0 AS step, min(id) AS x, NULL::BIGINT AS w FROM pts UNION ALL SELECT step, x, w FROM prim)"""


def tree(points: str, weight: str = SQ) -> str:
    return walk_cte(points, weight) + " SELECT least(x, p)::BIGINT AS u, greatest(x, p)::BIGINT AS v, w::BIGINT AS w FROM prim"


def pairs(points: str, weight: str, finish: str = "{}::BIGINT AS w") -> str:
    """Every pair with its weight."""
    return f"WITH p AS MATERIALIZED ({points}) SELECT a.id AS u, b.id AS v, {finish.format('(' + weight + ')')} FROM p a JOIN p b ON a.id < b.id"


def scaled_tree(points: str, weight: str, finish: str = "w", scale: int = 1_000_000) -> str:
    """The tree under weights that are no whole numbers, reported as whole multiples of 1 / scale."""
    return walk_cte(points, weight).replace("NULL::BIGINT", "NULL::DOUBLE") + f" SELECT least(x, p)::BIGINT AS u, greatest(x, p)::BIGINT AS v, floor({finish} * {scale} + 0.5)::BIGINT AS w FROM prim"


def rounds(s: int, k: int, column: str) -> str:
    """(round, blocks, edges, vertices) worked out on splits: blocks of a group join the splits that they share, and a
    forest has an edge less than vertices for each joined part."""
    return f"""
WITH RECURSIVE sz AS (SELECT (vec_id % {s})::INTEGER AS i, count(*) AS n FROM embeddings GROUP BY 1),
blk AS (SELECT row_number() OVER (ORDER BY a.i, b.i) - 1 AS g, a.i AS a, b.i AS b FROM range({s}) a(i) JOIN range({s}) b(i) ON a.i < b.i
  UNION ALL SELECT {s * (s - 1) // 2} + i // 2, i, i FROM range({s}) r(i)),
turn AS (SELECT 0 AS round, {s * (s - 1) // 2 + (s + 1) // 2} AS blocks, 1 AS div UNION ALL SELECT round + 1, (blocks + {k - 1}) // {k}, div * {k} FROM turn WHERE blocks > 1),
e AS (SELECT round, g // div AS grp, a, b FROM blk, turn),
n AS (SELECT round, grp, a AS x, b AS y FROM e UNION SELECT round, grp, b, a FROM e),
reach AS (SELECT round, grp, x, x AS y FROM n UNION SELECT r.round, r.grp, r.x, n.y FROM reach r JOIN n ON n.round = r.round AND n.grp = r.grp AND n.x = r.y),
part AS (SELECT round, grp, x, min(y) AS low FROM reach GROUP BY 1, 2, 3),
held AS (SELECT round, grp, low, sum(n) AS n FROM part JOIN sz ON i = x GROUP BY 1, 2, 3)
SELECT round::INTEGER AS round, {column} FROM held GROUP BY 1"""


def cut(points: str, h: int, weight: str = SQ) -> str:
    """Clusters at a height: runs of the walk between larger weights."""
    return walk_cte(points, weight) + f""",
runs AS (SELECT x AS id, sum(CASE WHEN w > {h} THEN 1 ELSE 0 END) OVER (ORDER BY step) AS r FROM path)
SELECT id::BIGINT AS id, (min(id) OVER (PARTITION BY r))::BIGINT AS cluster FROM runs"""


def cut_by_count(points: str, c: int, weight: str = SQ) -> str:
    return walk_cte(points, weight) + f""",
heavy AS (SELECT step FROM prim ORDER BY w DESC, least(x, p) DESC, greatest(x, p) DESC LIMIT {c - 1}),
runs AS (SELECT x AS id, sum(CASE WHEN step IN (SELECT step FROM heavy) THEN 1 ELSE 0 END) OVER (ORDER BY step) AS r FROM path)
SELECT id::BIGINT AS id, (min(id) OVER (PARTITION BY r))::BIGINT AS cluster FROM runs"""


def labels(points: str, h: int, weight: str = SQ) -> str:
    """Clusters at a height by label propagation on all close pairs; no tree is involved."""
    return f"""
WITH RECURSIVE pts AS MATERIALIZED ({points}),
near AS MATERIALIZED (SELECT a.id AS a, b.id AS b FROM pts a JOIN pts b ON a.id <> b.id WHERE {weight} <= {h}),
reach(id, seen) AS (SELECT id, id FROM pts UNION SELECT n.b, r.seen FROM reach r JOIN near n ON n.a = r.id)
SELECT id::BIGINT AS id, min(seen)::BIGINT AS cluster FROM reach GROUP BY id"""


def hierarchy(points: str, weight: str = SQ) -> str:
    """Merge list from the walk: an edge joins the runs around it whose edges all rank below."""
    return walk_cte(points, weight) + """,
ranked AS MATERIALIZED (SELECT step, x, p, w, row_number() OVER (ORDER BY w, least(x, p), greatest(x, p)) AS r FROM prim),
spans AS (SELECT e.step, e.r, e.w,
  coalesce((SELECT max(o.step) FROM ranked o WHERE o.step < e.step AND o.r > e.r), 0) AS lo,
  coalesce((SELECT min(o.step) FROM ranked o WHERE o.step > e.step AND o.r > e.r), (SELECT count(*) FROM pts)) AS hi FROM ranked e),
sides AS (SELECT s.r, s.w, s.hi - s.lo AS size,
  (SELECT min(x) FROM path q WHERE q.step >= s.lo AND q.step < s.step) AS l,
  (SELECT min(x) FROM path q WHERE q.step >= s.step AND q.step < s.hi) AS m FROM spans s)
SELECT r::BIGINT AS step, least(l, m)::BIGINT AS "left", greatest(l, m)::BIGINT AS "right", w::BIGINT AS height, size::BIGINT AS size FROM sides"""


def q(x: str, scale: float = 1) -> str:
    return f"floor(({x})::DOUBLE * {float(scale)} + 0.5)::BIGINT"


def embeddings(dims: int, where: str = "true") -> str:
    return f"SELECT vec_id::BIGINT AS id, list_transform(embedding[1:{dims}], lambda x: {q('x', 1000)}) AS f FROM embeddings WHERE {where}"


def uniform_list(key: str, dims: int) -> str:
    return "[" + ", ".join(f"((({key} * {key}) % {P}) * {A[j]} + {key} * {B[j]}) % {P}" for j in range(dims)) + "]"


def uniform(dims: int, n: int) -> str:
    return f"SELECT event_id::BIGINT AS id, {uniform_list('event_id', dims)} AS f FROM events WHERE event_id < {n}"


def clustered(dims: int, n: int) -> str:
    u = uniform_list("event_id", dims)
    parts = ", ".join(f"{q(f'e.embedding[{j + 1}]', 4000)} + (({u})[{j + 1}] % 101) - 50" for j in range(dims))
    return f"SELECT event_id::BIGINT AS id, [{parts}] AS f FROM events JOIN embeddings e ON e.vec_id = event_id % 10 WHERE event_id < {n}"


LINES = "SELECT *, row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS id FROM lineitem"


def lineitem(dims: int) -> str:
    days = lambda c: f"date_diff('day', DATE '1992-01-01', {c}::DATE)"
    five = f"{q('l_quantity')}, floor(l_extendedprice / 100)::BIGINT, {q('l_discount', 100)}, {q('l_tax', 100)}, {days('l_shipdate')}"
    if dims == 5:
        return f"SELECT id::BIGINT AS id, [{five}] AS f FROM ({LINES})"
    more = f"floor(o_totalprice / 1000)::BIGINT, {days('o_orderdate')}, p_size::BIGINT, floor(p_retailprice)::BIGINT, l_linenumber::BIGINT"
    return f"SELECT id::BIGINT AS id, [{five}, {more}] AS f FROM ({LINES}) JOIN orders ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey"


PATTERNS = f"""WITH o AS (SELECT o_custkey AS c, count(*) AS n, sum({q('o_totalprice', 100)})::BIGINT AS total, max({q('o_totalprice', 100)}) AS top, date_diff('day', min(o_orderdate)::DATE, max(o_orderdate)::DATE) AS span FROM orders GROUP BY 1),
l AS (SELECT o_custkey AS c, count(DISTINCT l_partkey) AS parts FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1)
SELECT o.c::BIGINT AS id, [n, total // 100000, top // 100000, coalesce(parts, 0), span // greatest(n - 1, 1)] AS f FROM o LEFT JOIN l USING (c)"""
USER_VALUES = f"SELECT user_id::BIGINT AS id, list(n ORDER BY part, t) AS f FROM (SELECT u.user_id, k.t, part, CASE WHEN part = 0 THEN count(e.event_type) ELSE coalesce(sum({q('e.value', 100)}), 0)::BIGINT END AS n FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT DISTINCT event_type AS t FROM events) k CROSS JOIN (SELECT unnest([0, 1]) AS part) p LEFT JOIN events e ON e.user_id = u.user_id AND e.event_type = k.t GROUP BY 1, 2, 3) GROUP BY user_id"
SIGNS = "SELECT vec_id::BIGINT AS id, list_sum(list_transform(range(1, 63), lambda k: CASE WHEN embedding[k] > 0 THEN (1::BIGINT << (k - 1)::INTEGER) ELSE 0 END))::BIGINT AS f FROM embeddings"
PAGES = "SELECT page_id::BIGINT AS id, list_distinct(string_split(html, ' ')) AS f FROM pages WHERE html IS NOT NULL"
TALKS = "SELECT conv_id::BIGINT AS id, list_distinct(flatten(list(string_split(text, ' ')))) AS f FROM conversations WHERE text IS NOT NULL GROUP BY conv_id"
CUSTOMERS = f"SELECT o_custkey::BIGINT AS id, [count(*), sum({q('o_totalprice', 100)})::BIGINT // 100000, max({q('o_totalprice', 100)}) // 100000] AS f FROM orders GROUP BY o_custkey"
USERS = "SELECT user_id::BIGINT AS id, list(n ORDER BY t) AS f FROM (SELECT u.user_id, k.t, count(e.event_id) AS n FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT DISTINCT event_type AS t FROM events) k LEFT JOIN events e ON e.user_id = u.user_id AND e.event_type = k.t GROUP BY 1, 2) GROUP BY user_id"
SERIES = "SELECT l_suppkey::BIGINT AS id, [" + ", ".join(f"sum(CASE WHEN month(l_shipdate) = {m} THEN {q('l_quantity')} ELSE 0 END)::BIGINT" for m in range(1, 13)) + "] AS f FROM lineitem GROUP BY l_suppkey"
def large_set(kind: str, dims: int, n: int) -> str:
    ids = f"(SELECT id AS event_id FROM ({LINES}) WHERE id < {n})"
    return (uniform(dims, n) if kind == "uniform" else clustered(dims, n)).replace("FROM events", f"FROM {ids} AS events")
