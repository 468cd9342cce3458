"""Operators around the methods: one query each, with its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from linkage_engine import oracles as O
from linkage_engine import workloads as W
from linkage_engine.functions import scalars as S
from linkage_engine.functions.metrics import flat_dist_expr
from linkage_engine.operators import aggregates as A
from linkage_engine.operators import joins as J
from linkage_engine.operators import points as P
from linkage_engine.operators import relational as R
from linkage_engine.operators import windows as N
from linkage_engine.plans import baselines, boruvka, scale
from linkage_engine.plans import blocks as B
from linkage_engine.plans import splits as X
from linkage_engine.sources import synthetic, tables
from linkage_engine.storage import new_path

#: The event types of the given tables, for SQL, whose columns are named in its text.
_TYPES = ("click", "error", "purchase", "signup", "view")
QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def _points(spark, sf_dir):
    return W.embeddings(spark, sf_dir, 5)


def _edges(spark, sf_dir):
    """Supplier-part edges weighted by quantity; pairs repeat."""
    li = tables.load(spark, sf_dir, "lineitem")
    return li.select(F.col("l_suppkey").cast("long").alias("u"), (F.col("l_partkey") + 100_000).cast("long").alias("v"), F.col("l_quantity").cast("long").alias("w"))


_E = "(SELECT l_suppkey::BIGINT AS u, (l_partkey + 100000)::BIGINT AS v, l_quantity::BIGINT AS w FROM lineitem)"
_PTS = f"({O.embeddings(5)})"
_L2 = "list_sum(list_transform(list_zip(a.f, b.f), lambda z: (z[1] - z[2]) * (z[1] - z[2])))::BIGINT"


def _flat(pts):
    return pts.select("id", F.posexplode("features").alias("dim", "x"))


def _flat_sql(pts: str) -> str:
    return f"SELECT id::BIGINT AS id, (generate_subscripts(f, 1) - 1)::INTEGER AS dim, unnest(f)::BIGINT AS x FROM {pts}"


# Sources


@query("source_load", "SELECT r_name, count(*)::BIGINT AS nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def _load(spark, sf_dir):
    n, r = tables.load(spark, sf_dir, "nation"), tables.load(spark, sf_dir, "region")
    return n.join(r, n.n_regionkey == r.r_regionkey).groupBy("r_name").agg(F.count(F.lit(1)).alias("nations"))


@query("source_edges", f"SELECT count(*)::BIGINT AS n, sum(w)::BIGINT AS total FROM {_E}")
def _edge_list(spark, sf_dir):
    path = new_path(spark, "edge-list")
    tables.write_result(_edges(spark, sf_dir), path)
    return tables.read_edges(spark, path).agg(F.count(F.lit(1)).alias("n"), F.sum("w").cast("long").alias("total"))


@query("source_synth_uniform", _flat_sql(f"(SELECT event_id AS id, {O.uniform_list('event_id', 5)} AS f FROM events)"))
def _synth(spark, sf_dir):
    return _flat(W.uniform(spark, sf_dir, 5))


@query("source_synth_clustered", _flat_sql(f"({O.clustered(5, 1000)})"))
def _synth_clustered(spark, sf_dir):
    return _flat(synthetic.synth_points(spark, 1000, 5, "clustered", tables.load(spark, sf_dir, "embeddings")))


# Projections and predicates


@query("assemble_lineitem", _flat_sql(f"({O.lineitem(5)})"))
def _assemble(spark, sf_dir):
    return _flat(W.lineitem_points(spark, sf_dir, 5))


@query("rescale_minmax", f"WITH p AS ({_flat_sql(_PTS)}), b AS (SELECT dim, min(x) AS lo, max(x) - min(x) AS span FROM p GROUP BY 1) SELECT id, dim, floor((x - lo)::DOUBLE / span * 1000000 + 0.5)::BIGINT AS x FROM p JOIN b USING (dim)")
def _minmax(spark, sf_dir):
    return _flat(P.rescale(_points(spark, sf_dir), "minmax", 5)).withColumn("x", P.quantise(F.col("x"), 1_000_000))


@query("take_dims", _flat_sql(f"({O.embeddings(3)})"))
def _take(spark, sf_dir):
    return _flat(P.take_dims(_points(spark, sf_dir), 3))


@query("canonical_edges", f"SELECT DISTINCT least(u, v) AS u, greatest(u, v) AS v, w FROM {_E} WHERE u <> v")
def _canonical(spark, sf_dir):
    return P.canonical_edges(_edges(spark, sf_dir).select(F.col("v").alias("a"), F.col("u").alias("b"), "w")).distinct()


@query("edges_within", f"SELECT u, v, w FROM {_E} WHERE w <= 3")
def _within(spark, sf_dir):
    return P.edges_within(_edges(spark, sf_dir), 3)


@query("edges_between", f"SELECT u, v, w FROM {_E} WHERE w >= 10 AND w < 12")
def _between(spark, sf_dir):
    return P.edges_between(_edges(spark, sf_dir), 10, 12)


@query("valid_points", "SELECT vec_id::BIGINT AS id, (vec_id % 7 = 0)::BOOLEAN AS bad FROM embeddings")
def _valid(spark, sf_dir):
    spoilt = tables.load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.when(F.col("vec_id") % 7 == 0, F.array(F.lit(float("nan")))).otherwise(F.slice("embedding", 1, 1).cast("array<double>")).alias("features"))
    return P.valid_points(spoilt, 1, "quarantine").select("id", "bad")


@query("text_filter", "SELECT doc_id::BIGINT AS doc_id, lang FROM documents WHERE text LIKE '%the%' AND contains(text, 'and') AND lang IN ('en', 'de')")
def _text(spark, sf_dir):
    docs = tables.load(spark, sf_dir, "documents")
    return P.text_filter(P.text_filter(docs, "text", like="%the%", words=["and"]), "lang", isin=["en", "de"]).select("doc_id", "lang")


@query("pick_columns", "SELECT s_suppkey::BIGINT AS id, s_name AS name, s_nationkey::BIGINT AS nation FROM supplier")
def _pick(spark, sf_dir):
    return P.pick_columns(tables.load(spark, sf_dir, "supplier"), {"id": ("s_suppkey", "bigint"), "name": ("s_name", "string"), "nation": ("s_nationkey", "bigint")})


# Joins


@query("route_points", "WITH p AS (SELECT vec_id % 4 AS s FROM embeddings), b AS (SELECT row_number() OVER (ORDER BY i.range, j.range) - 1 AS block, i.range AS l, j.range AS r FROM range(4) i JOIN range(4) j ON i.range < j.range), m AS (SELECT block, 0 AS side, l AS s FROM b UNION ALL SELECT block, 1, r FROM b UNION ALL SELECT 6 + range // 2, range % 2, range FROM range(4)) SELECT block::INTEGER AS block, side::INTEGER AS side, count(*)::BIGINT AS n FROM p JOIN m USING (s) GROUP BY 1, 2")
def _route(spark, sf_dir):
    pts = X.assign_splits(_points(spark, sf_dir), 4, "modulo")
    return B.route_points(pts, B.enumerate_blocks(spark, 4), 8).groupBy("block", "side").agg(F.count(F.lit(1)).alias("n"))


@query("all_pairs", f"SELECT a.id AS u, b.id AS v, {_L2} AS w FROM ({O.SERIES}) a JOIN ({O.SERIES}) b ON a.id < b.id")
def _all_pairs(spark, sf_dir):
    return baselines.all_pairs(W.supplier_series(spark, sf_dir)).withColumn("w", F.col("w").cast("long"))


@query("cross_split_pairs", f"SELECT least(a.id, b.id) AS u, greatest(a.id, b.id) AS v, {_L2} AS w FROM (SELECT * FROM {_PTS} WHERE id % 8 = 1) a CROSS JOIN (SELECT * FROM {_PTS} WHERE id % 8 = 2) b")
def _cross(spark, sf_dir):
    return J.cross_split_pairs(X.assign_splits(_points(spark, sf_dir), 8, "modulo"), 1, 2).withColumn("w", F.col("w").cast("long"))


_PE = "(SELECT l_suppkey % 500 AS u, l_partkey % 500 AS v, l_quantity::BIGINT AS w FROM lineitem)"


def _point_edges(spark, sf_dir):
    li = tables.load(spark, sf_dir, "lineitem")
    return li.select(F.pmod("l_suppkey", F.lit(500)).alias("u"), F.pmod("l_partkey", F.lit(500)).alias("v"), F.col("l_quantity").cast("long").alias("w"))


@query("attach_points", f"SELECT e.u::BIGINT AS u, e.v::BIGINT AS v, e.w, a.f[1]::BIGINT AS x, b.f[1]::BIGINT AS y FROM {_PE} e JOIN {_PTS} a ON a.id = e.u JOIN {_PTS} b ON b.id = e.v")
def _attach(spark, sf_dir):
    return J.attach_points(_point_edges(spark, sf_dir), _points(spark, sf_dir)).select("u", "v", "w", F.col("features_u")[0].alias("x"), F.col("features_v")[0].alias("y"))


@query("grid_join", f"SELECT a.id AS u, b.id AS v, {_L2} AS w FROM {_PTS} a JOIN {_PTS} b ON a.id < b.id WHERE {_L2} <= 20000")
def _grid(spark, sf_dir):
    return scale.grid_pairs(_points(spark, sf_dir), 20000).withColumn("w", F.col("w").cast("long"))


@query("touched_points", f"SELECT id FROM {_PTS} WHERE id IN (SELECT u FROM {_PE} UNION SELECT v FROM {_PE})")
def _touched(spark, sf_dir):
    return J.touched_points(_points(spark, sf_dir), _point_edges(spark, sf_dir)).select("id")


@query("isolated", f"SELECT id FROM {_PTS} WHERE id NOT IN (SELECT u FROM {_PE} WHERE w > 48 UNION SELECT v FROM {_PE} WHERE w > 48)")
def _isolated(spark, sf_dir):
    return J.isolated(_points(spark, sf_dir), _point_edges(spark, sf_dir).where("w > 48")).select("id")


@query("non_tree_edges", f"SELECT u, v, w FROM {_E} e WHERE NOT EXISTS (SELECT 1 FROM {_E} t WHERE t.w < 5 AND t.u = e.u AND t.v = e.v)")
def _non_tree(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return J.non_tree_edges(e, e.where("w < 5"))


@query("tree_diff", f"WITH a AS (SELECT u, v, min(w) AS wa FROM {_E} WHERE w < 20 GROUP BY 1, 2), b AS (SELECT u, v, min(w) AS wb FROM {_E} WHERE w > 10 GROUP BY 1, 2) SELECT u, v, coalesce(wa, -1) AS wa, coalesce(wb, -1) AS wb, CASE WHEN wb IS NULL THEN 'a' WHEN wa IS NULL THEN 'b' ELSE 'weight' END AS side FROM a FULL JOIN b USING (u, v) WHERE wa IS DISTINCT FROM wb")
def _diff(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return J.tree_diff(R.distinct_edges(e.where("w < 20")), R.distinct_edges(e.where("w > 10"))).na.fill(-1, ["wa", "wb"])


@query("label_points", f"SELECT id, coalesce(c, id) AS cluster FROM {_PTS} LEFT JOIN (SELECT u AS id, min(v) AS c FROM {_PE} WHERE w > 49 GROUP BY 1) USING (id)")
def _label(spark, sf_dir):
    found = _point_edges(spark, sf_dir).where("w > 49").groupBy(F.col("u").alias("id")).agg(F.min("v").alias("cluster"))
    return J.label_points(_points(spark, sf_dir), found).select("id", "cluster")


@query("asof_label", """
SELECT e.event_id::BIGINT AS event_id, coalesce((SELECT p.event_id FROM events p WHERE p.event_type = 'purchase' AND p.user_id = e.user_id AND (p.ts, p.event_id) <= (e.ts, e.event_id) ORDER BY p.ts DESC, p.event_id DESC LIMIT 1), -1)::BIGINT AS last_purchase
FROM events e WHERE e.event_type <> 'purchase'""")
def _asof(spark, sf_dir):
    ev = tables.load(spark, sf_dir, "events").select("event_id", "user_id", F.struct(S.micros("ts").alias("t"), "event_id").alias("at"), "event_type")
    bought = ev.where("event_type = 'purchase'").select("user_id", "at", F.col("event_id").alias("last_purchase"))
    return J.asof_label(ev.where("event_type != 'purchase'"), bought, "user_id", "at", "last_purchase").select("event_id", F.coalesce("last_purchase", F.lit(-1)).alias("last_purchase"))


@query("interval_join", "SELECT a.event_id::BIGINT AS a, b.event_id::BIGINT AS b FROM events a JOIN events b ON a.user_id = b.user_id AND epoch_us(b.ts) BETWEEN epoch_us(a.ts) - 3600000000 AND epoch_us(a.ts) + 7200000000 WHERE a.event_type = 'purchase' AND b.event_type = 'click'")
def _interval(spark, sf_dir):
    ev = tables.load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", S.micros("ts").alias("t"))
    a = ev.where("event_type = 'purchase'").select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"))
    b = ev.where("event_type = 'click'").select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"))
    return J.interval_join(a, b, "user_id", "ta", "tb", 3_600_000_000, 7_200_000_000).select("a", "b")


@query("star", f"SELECT r_name, c_mktsegment, count(*)::BIGINT AS n, sum({O.q('l_extendedprice', 100)})::BIGINT AS cents, max(p_size)::BIGINT AS size FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def _star(spark, sf_dir):
    names = ("lineitem", "orders", "customer", "part", "nation", "region")
    wide = J.star({n: tables.load(spark, sf_dir, n) for n in names})
    return wide.groupBy("r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.sum(P.quantise(F.col("l_extendedprice"), 100)).alias("cents"), F.max("p_size").cast("long").alias("size"))


@query("neighbours_lateral", f"SELECT id, other, w FROM (SELECT a.id AS id, b.id AS other, {_L2} AS w, row_number() OVER (PARTITION BY a.id ORDER BY {_L2}, b.id) AS r FROM ({O.SERIES}) a JOIN ({O.SERIES}) b ON a.id <> b.id) WHERE r <= 2")
def _lateral(spark, sf_dir):
    return J.neighbours_lateral(W.supplier_series(spark, sf_dir), 2).withColumn("w", F.col("w").cast("long"))


# Aggregations


@query("cheapest_edge", f"SELECT u AS c, min(w) AS w, u, arg_min(v, (w, v)) AS v FROM {_E} GROUP BY u")
def _cheapest(spark, sf_dir):
    return boruvka.cheapest_edge(_edges(spark, sf_dir).withColumn("c", F.col("u")))


@query("vertex_counts", f"SELECT g, count(DISTINCT x)::BIGINT AS exact FROM (SELECT w % 5 AS g, unnest([u, v]) AS x FROM {_E}) GROUP BY 1")
def _vertices(spark, sf_dir):
    return A.vertex_counts(_edges(spark, sf_dir).withColumn("g", F.col("w") % 5), "g").select("g", "exact")


@query("vertex_counts_error")
def _vertices_error(spark, sf_dir):
    return A.vertex_counts(_edges(spark, sf_dir).withColumn("g", F.col("w") % 5), "g").select("g", (F.abs(F.col("approximate") - F.col("exact")) / F.col("exact")).alias("relative_error"))


_FLAGS = "coalesce(l_returnflag, '-') AS l_returnflag, coalesce(l_linestatus, '-') AS l_linestatus, sum(l_quantity::BIGINT)::BIGINT AS total"


def _lines(spark, sf_dir):
    return tables.load(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", F.col("l_quantity").cast("long").alias("q"))


@query("round_cube", f"SELECT {_FLAGS}, grouping(l_returnflag, l_linestatus)::BIGINT AS level FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _cube(spark, sf_dir):
    return A.round_cube(_lines(spark, sf_dir), ["l_returnflag", "l_linestatus"], "q").na.fill("-")


@query("round_rollup", f"SELECT {_FLAGS}, grouping(l_returnflag, l_linestatus)::BIGINT AS level FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _rollup(spark, sf_dir):
    return A.round_rollup(_lines(spark, sf_dir), ["l_returnflag", "l_linestatus"], "q").na.fill("-")


@query("round_sets", f"SELECT {_FLAGS} FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def _sets(spark, sf_dir):
    return A.round_sets(_lines(spark, sf_dir), [["l_returnflag"], ["l_linestatus"], []], ["l_returnflag", "l_linestatus"], "q").na.fill("-")


@query("height_quantiles", f"SELECT unnest([0.1, 0.5, 0.9])::DOUBLE AS q, unnest(quantile_cont(w, [0.1, 0.5, 0.9]))::DOUBLE AS height FROM {_E}")
def _quantiles(spark, sf_dir):
    return A.height_quantiles(_edges(spark, sf_dir), [0.1, 0.5, 0.9])


@query("members", f"SELECT u AS cluster, list(DISTINCT v ORDER BY v)::VARCHAR AS members FROM {_E} WHERE w = 1 GROUP BY 1")
def _members(spark, sf_dir):
    rows = _edges(spark, sf_dir).where("w = 1").select(F.col("u").alias("cluster"), F.col("v").alias("id")).distinct()
    return A.members(rows).select("cluster", F.concat(F.lit("["), F.array_join(F.col("members").cast("array<string>"), ", "), F.lit("]")).alias("members"))


@query("usage_matrix", f"SELECT user_id::BIGINT AS user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}')::BIGINT AS \"{t}\"" for t in _TYPES) + " FROM events GROUP BY 1")
def _usage(spark, sf_dir):
    return W.usage_matrix(tables.load(spark, sf_dir, "events"))


@query("block_bounds", f"WITH p AS ({_flat_sql(_PTS)}) SELECT (id % 8)::INTEGER AS split, dim, min(x)::BIGINT AS lo, max(x)::BIGINT AS hi FROM p GROUP BY 1, 2")
def _bounds(spark, sf_dir):
    found = scale.block_bounds(X.assign_splits(_points(spark, sf_dir), 8, "modulo"))
    return found.select("split", "dim", F.col("lo").cast("long").alias("lo"), F.col("hi").cast("long").alias("hi"))


@query("conditional_counts", "SELECT l_returnflag, count(*) FILTER (l_quantity > 25)::BIGINT AS large, count(*) FILTER (l_discount = 0)::BIGINT AS full_price FROM lineitem GROUP BY 1")
def _conditional(spark, sf_dir):
    return A.conditional_counts(tables.load(spark, sf_dir, "lineitem"), "l_returnflag", {"large": F.col("l_quantity") > 25, "full_price": F.col("l_discount") == 0})


@query("height_histogram", f"SELECT (CASE WHEN w < 0 THEN 0 WHEN w >= 50 THEN 11 ELSE floor(w / 5) + 1 END)::BIGINT AS bin, count(*)::BIGINT AS n FROM {_E} GROUP BY 1")
def _histogram(spark, sf_dir):
    return A.height_histogram(_edges(spark, sf_dir), 0, 50, 10)


_SERIES2 = f"(SELECT month(l_shipdate) AS m, {O.q('l_quantity')} AS x, {O.q('l_tax', 100)} AS y FROM lineitem)"


@query("correlations", f"SELECT m::INTEGER AS m, round(corr(x, y), 6) AS corr, round(covar_pop(x, y), 6) AS covar, round(regr_slope(y, x), 6) AS slope FROM {_SERIES2} GROUP BY 1")
def _correlations(spark, sf_dir):
    rows = tables.load(spark, sf_dir, "lineitem").select(F.month("l_shipdate").alias("m"), P.quantise(F.col("l_quantity"), 1).alias("x"), P.quantise(F.col("l_tax"), 100).alias("y"))
    found = A.correlations(rows, "x", "y", "m")
    return found.select("m", *(F.round(c, 6).alias(c) for c in ("corr", "covar", "slope")))


@query("distinct_points", "SELECT min(id)::BIGINT AS id, count(*)::BIGINT AS copies FROM (SELECT event_id AS id, event_id % 40 AS a, event_type AS t FROM events) GROUP BY a, t")
def _distinct_points(spark, sf_dir):
    ev = tables.load(spark, sf_dir, "events").select(F.col("event_id").alias("id"), F.array((F.col("event_id") % 40).cast("string"), "event_type").alias("features"))
    return A.distinct_points(ev).select("id", "copies")


# Windows


@query("rank_edges", f"SELECT u, v, w, row_number() OVER o::INTEGER AS place, rank() OVER t::INTEGER AS tied_rank, dense_rank() OVER t::INTEGER AS dense, ntile(4) OVER o::INTEGER AS quarter, percent_rank() OVER t AS share, cume_dist() OVER t AS cumulative FROM (SELECT u, v, min(w) AS w FROM {_E} GROUP BY 1, 2) WINDOW o AS (PARTITION BY u ORDER BY w, u, v), t AS (PARTITION BY u ORDER BY w)".replace("row_number() OVER o::INTEGER", "(row_number() OVER o)::INTEGER").replace("rank() OVER t::INTEGER", "(rank() OVER t)::INTEGER").replace("dense_(rank() OVER t)", "(dense_rank() OVER t)").replace("ntile(4) OVER o::INTEGER", "(ntile(4) OVER o)::INTEGER"))
def _ranks(spark, sf_dir):
    return N.rank_edges(R.distinct_edges(_edges(spark, sf_dir)), "u")


@query("gaps", f"SELECT u, v, w, coalesce(w - lag(w) OVER o, -1)::BIGINT AS below, coalesce(lead(w) OVER o - w, -1)::BIGINT AS above FROM (SELECT u, v, min(w) AS w FROM {_E} GROUP BY 1, 2) WINDOW o AS (PARTITION BY u ORDER BY w, u, v)")
def _gaps(spark, sf_dir):
    return N.gaps(R.distinct_edges(_edges(spark, sf_dir)), "u").na.fill(-1, ["below", "above"])


@query("k_nearest", f"SELECT u AS id, v AS other, w, place::INTEGER AS place FROM (SELECT u, v, w, row_number() OVER (PARTITION BY u ORDER BY w, v) AS place FROM (SELECT u, v, min(w) AS w FROM {_E} GROUP BY 1, 2)) WHERE place <= 5")
def _nearest(spark, sf_dir):
    e = R.distinct_edges(_edges(spark, sf_dir))
    return N.k_nearest(e.select(F.col("u").alias("id"), F.col("v").alias("other"), "w"), 5)


@query("moving_profile", "SELECT event_id::BIGINT AS event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW)::BIGINT AS recent FROM events")
def _moving(spark, sf_dir):
    ev = tables.load(spark, sf_dir, "events").select("event_id", "user_id", S.micros("ts").alias("t"))
    return N.moving_profile(ev, "user_id", "t", 86_400_000_000).select("event_id", "recent")


@query("first_last", "SELECT event_id::BIGINT AS event_id, first_value(event_type) OVER w AS first_value, last_value(event_type) OVER w AS last_value, coalesce(nth_value(event_type, 2) OVER w, '-') AS nth_value FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def _first_last(spark, sf_dir):
    return N.first_last(tables.load(spark, sf_dir, "events"), "user_id", ["event_id"], "event_type").select("event_id", "first_value", "last_value", F.coalesce("nth_value", F.lit("-")).alias("nth_value"))


# Sorts, pages, sets


@query("sort_edges", f"SELECT u, v, w FROM {_E} ORDER BY w, u, v")
def _sort(spark, sf_dir):
    return R.sort_edges(_edges(spark, sf_dir))


@query("sort_blocks")
def _sort_blocks(spark, sf_dir):
    return R.sort_blocks(_edges(spark, sf_dir).withColumn("block", (F.col("w") % 4).cast("int")).repartition(4, "block"))


@query("heaviest", f"SELECT u, v, w FROM (SELECT u, v, min(w) AS w FROM {_E} GROUP BY 1, 2) ORDER BY w DESC, u DESC, v DESC LIMIT 25")
def _heaviest(spark, sf_dir):
    from linkage_engine.plans.dendrogram import heaviest

    return heaviest(R.distinct_edges(_edges(spark, sf_dir)), 25)


@query("page", "SELECT vec_id::BIGINT AS vec_id FROM embeddings ORDER BY vec_id LIMIT 30 OFFSET 100")
def _page(spark, sf_dir):
    return R.page(tables.load(spark, sf_dir, "embeddings").select("vec_id"), ["vec_id"], 100, 30)


@query("union_trees", f"SELECT u, v, w FROM {_E} WHERE w < 5 UNION ALL SELECT u, v, w FROM {_E} WHERE w < 8")
def _union(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return R.union_trees(e.where("w < 5"), e.where("w < 8"))


@query("shared_edges", f"SELECT u, v, w FROM {_E} WHERE w < 20 INTERSECT SELECT u, v, w FROM {_E} WHERE w > 15")
def _shared(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return R.shared_edges(e.where("w < 20"), e.where("w > 15"))


@query("shared_edges_all", f"SELECT u, v, w FROM {_E} WHERE w < 20 INTERSECT ALL SELECT u, v, w FROM {_E} WHERE w > 15")
def _shared_all(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return R.shared_edges(e.where("w < 20"), e.where("w > 15"), every=True)


@query("only_in", f"SELECT u, v, w FROM {_E} WHERE w < 20 EXCEPT SELECT u, v, w FROM {_E} WHERE w > 15")
def _only(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return R.only_in(e.where("w < 20"), e.where("w > 15"))


@query("only_in_all", f"SELECT u, v, w FROM {_E} WHERE w < 20 EXCEPT ALL SELECT u, v, w FROM {_E} WHERE w > 15")
def _only_all(spark, sf_dir):
    e = _edges(spark, sf_dir)
    return R.only_in(e.where("w < 20"), e.where("w > 15"), every=True)


@query("distinct_edges", f"SELECT u, v, min(w) AS w FROM {_E} GROUP BY 1, 2")
def _distinct(spark, sf_dir):
    return R.distinct_edges(_edges(spark, sf_dir))


# Scalar functions

for _m, _weight in {
    "sqeuclidean": O.SQ, "euclidean": f"sqrt({O.SQ})", "manhattan": O.MANHATTAN, "chebyshev": O.CHEBYSHEV, "minkowski:3": f"pow({O.CUBES}, 1.0::DOUBLE / 3)",
    "canberra": O.CANBERRA, "cosine": O.COSINE, "angular": O.ANGULAR, "correlation": O.CORRELATION,
}.items():

    def _distance(spark, sf_dir, name=_m):
        p = _points(spark, sf_dir)
        a, b = p.select(F.col("id").alias("u"), F.col("features").alias("fa")), p.select(F.col("id").alias("v"), F.col("features").alias("fb"))
        return a.join(b, F.col("u") < F.col("v")).select("u", "v", P.quantise(flat_dist_expr(F.col("fa"), F.col("fb"), name, 5), 100_000).alias("scaled"))

    query(f"distance_{_m.replace(':', '')}", O.pairs(O.embeddings(5), _weight, "floor({}::DOUBLE * 100000 + 0.5)::BIGINT AS scaled"))(_distance)


@query("block_arithmetic", "WITH s AS (SELECT vec_id % 12 AS k, count(embedding)::BIGINT AS n FROM embeddings GROUP BY 1) SELECT i.k::BIGINT AS i, j.k::BIGINT AS j, (11 * i.k - i.k * (i.k - 1) // 2 + j.k - i.k - 1)::BIGINT AS block, ((11 * i.k - i.k * (i.k - 1) // 2 + j.k - i.k - 1) // 4)::BIGINT AS merged, (i.n * j.n)::BIGINT AS distances FROM s i JOIN s j ON i.k < j.k")
def _arithmetic(spark, sf_dir):
    """Numbers of the pairs of twelve splits of the embeddings, and the distances of each."""
    sizes = X.assign_splits(_points(spark, sf_dir), 12, "modulo").groupBy(F.col("split").cast("long").alias("k")).agg(F.count("features").alias("n"))
    i, j = (sizes.select(F.col("k").alias(c), F.col("n").alias(f"n{c}")) for c in "ij")
    block = S.block_of_pair(F.col("i"), F.col("j"), 12)
    return i.join(j, F.col("i") < F.col("j")).select("i", "j", block.alias("block"), S.merged_block(block, 4).alias("merged"), (F.col("ni") * F.col("nj")).alias("distances"))


@query("vector_functions", f"SELECT id, f[2:3]::VARCHAR AS middle, list_min(f)::BIGINT AS low, list_max(f)::BIGINT AS high, len(list_filter(f, lambda x: x > 0))::BIGINT AS positive, list_sort(f)::VARCHAR AS sorted, list_position(f, list_max(f))::BIGINT AS peak FROM {_PTS}")
def _vector(spark, sf_dir):
    f = F.col("features")
    text = lambda c: F.concat(F.lit("["), F.array_join(c.cast("array<string>"), ", "), F.lit("]"))
    return _points(spark, sf_dir).select("id", text(F.slice(f, 2, 2)).alias("middle"), F.array_min(f).alias("low"), F.array_max(f).alias("high"), F.size(F.filter(f, lambda x: x > 0)).cast("long").alias("positive"), text(F.sort_array(f)).alias("sorted"), F.array_position(f, F.array_max(f)).alias("peak"))


@query("sparse_vectors", "SELECT user_id::BIGINT AS user_id, count(DISTINCT event_type)::BIGINT AS kinds, " + ", ".join(f"count(*) FILTER (event_type = '{k}') AS {k}_n" for k in _TYPES) + " FROM events GROUP BY 1")
def _sparse(spark, sf_dir):
    events = tables.load(spark, sf_dir, "events")
    names = list(W.event_types(events))
    use = W.usage_matrix(events, tuple(names))
    entries = S.sparse_vector(F.array(*(F.lit(n) for n in names)), F.array(*names))
    rows = use.select("user_id", entries.alias("m")).select("user_id", F.size(F.map_keys("m")).cast("long").alias("kinds"), S.densify(F.col("m"), names).alias("v"))
    return rows.select("user_id", "kinds", *(F.col("v")[i].alias(f"{n}_n") for i, n in enumerate(names)))


@query("text_functions", "SELECT item_id::BIGINT AS item_id, trim(regexp_replace(lower(text), '[^a-z0-9]+', ' ', 'g')) AS words, len(string_split(text, ' '))::BIGINT AS parts, lower(left(text, 8)) AS head FROM benchmark")
def _texts(spark, sf_dir):
    b = tables.load(spark, sf_dir, "benchmark")
    return b.select("item_id", S.simple_words(F.col("text")).alias("words"), F.size(F.split("text", " ")).cast("long").alias("parts"), F.lower(F.substring("text", 1, 8)).alias("head"))


@query("shingle_counts", "SELECT item_id::BIGINT AS item_id, len(list_distinct(list_transform(range(1, greatest(length(text) - 2, 1) + 1), lambda i: text[i:i + 2])))::BIGINT AS n FROM benchmark")
def _shingles(spark, sf_dir):
    return tables.load(spark, sf_dir, "benchmark").select("item_id", F.size(S.shingles(F.col("text"), 3)).cast("long").alias("n"))


@query("date_functions", "SELECT o_orderkey::BIGINT AS o_orderkey, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INTEGER AS days, year(o_orderdate)::INTEGER AS y, quarter(o_orderdate)::INTEGER AS q, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")
def _dates(spark, sf_dir):
    o = tables.load(spark, sf_dir, "orders")
    return o.select("o_orderkey", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp_ntz")), "yyyy-MM-dd").alias("month"))


@query("json_functions", "SELECT event_id::BIGINT AS event_id, len(json_keys(props))::BIGINT AS keys, json_valid(props) AS fine FROM events")
def _json(spark, sf_dir):
    parsed = F.from_json("props", "map<string,string>")
    return tables.load(spark, sf_dir, "events").select("event_id", F.size(F.map_keys(parsed)).cast("long").alias("keys"), parsed.isNotNull().alias("fine"))


@query("bit_functions", "SELECT event_id::BIGINT AS event_id, bit_count(xor(event_id, user_id))::INTEGER AS apart, (event_id << 2)::BIGINT AS up, (event_id >> 3)::BIGINT AS down FROM events")
def _bits(spark, sf_dir):
    e, u = F.col("event_id"), F.col("user_id")
    return tables.load(spark, sf_dir, "events").select("event_id", S.bits_apart(e, u).alias("apart"), F.shiftleft(e, 2).alias("up"), F.shiftright(e, 3).alias("down"))


@query("conditional_functions", "SELECT event_id::BIGINT AS event_id, CASE WHEN value > 50 THEN 'high' ELSE 'low' END AS band, coalesce(nullif(event_type, 'view'), 'none') AS kind FROM events")
def _conditions(spark, sf_dir):
    ev = tables.load(spark, sf_dir, "events")
    return ev.select("event_id", F.when(S.first_valid(F.col("value"), F.lit(0.0)) > 50, "high").otherwise("low").alias("band"), F.coalesce(F.nullif(F.col("event_type"), F.lit("view")), F.lit("none")).alias("kind"))


@query("hash_functions", "SELECT doc_id::BIGINT AS doc_id, md5(text) AS digest, sha256(text) AS long_digest FROM documents")
def _hashes(spark, sf_dir):
    return tables.load(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("digest"), F.sha2("text", 256).alias("long_digest"))
