"""Hierarchies, cuts, measures and analyses on top of the trees."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine import oracles as O
from linkage_engine import workloads as W
from linkage_engine.api import single_linkage
from linkage_engine.functions.metrics import METRICS
from linkage_engine.operators import aggregates as A
from linkage_engine.operators import windows as N
from linkage_engine.plans import blocks as B
from linkage_engine.plans import dendrogram as D
from linkage_engine.plans import measures as M
from linkage_engine.plans import splits as S
from linkage_engine.plans.components import components
from linkage_engine.plans.merge import merge_until_one
from linkage_engine.sources.tables import load
from linkage_engine.storage import stash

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


def _tree(spark, sf_dir, pts=None):
    return single_linkage(pts if pts is not None else _points(spark, sf_dir), splits=2, allow_quadratic=True).mst


def _near_tree(pts):
    """Of a set of many events: splits of neighbouring points."""
    return single_linkage(pts, prune="cells").mst


_E5 = O.embeddings(5)


@query("dendrogram_heights", O.hierarchy(_E5))
def _dendrogram(spark, sf_dir):
    return D.dendrogram(_tree(spark, sf_dir)).withColumn("height", F.col("height").cast("long"))


for _h in (8000, 12000, 20000):
    query(f"cut_height_{_h}", O.labels(_E5, _h))(lambda s, d, h=_h: D.cut_height(_tree(s, d), h, _points(s, d)))
for _c in (2, 10, 50):
    query(f"cut_count_{_c}", O.cut_by_count(_E5, _c))(lambda s, d, c=_c: D.cut_count(_tree(s, d), c, _points(s, d)))


#: Fixed value: the sets have ten seeds, point i is around seed i mod 10 and ids begin at 0.
_SEEDS = "SELECT event_id::BIGINT AS id, (event_id % 10)::BIGINT AS cluster FROM events"


@query("cut_count_seeds", _SEEDS)
def _seeds(spark, sf_dir):
    pts = W.clustered(spark, sf_dir, 5)
    return D.cut_count(_near_tree(pts), 10, pts)


@query("cut_max_gap", _SEEDS)
def _gap(spark, sf_dir):
    pts = W.clustered(spark, sf_dir, 5)
    return D.cut_max_gap(_near_tree(pts), pts)


@query("divisive_levels", " UNION ALL ".join(f"SELECT {c}::INTEGER AS level, * FROM ({O.cut_by_count(_E5, c) if c > 1 else 'SELECT vec_id::BIGINT AS id, (SELECT min(vec_id) FROM embeddings)::BIGINT AS cluster FROM embeddings'})" for c in (1, 2, 3)))
def _divisive(spark, sf_dir):
    return D.divisive(_tree(spark, sf_dir), 3, _points(spark, sf_dir))


@query("cophenetic_suppliers", O.walk_cte(O.SERIES) + " SELECT i.x::BIGINT AS a, j.x::BIGINT AS b, (SELECT max(w) FROM path m WHERE m.step > least(i.step, j.step) AND m.step <= greatest(i.step, j.step))::BIGINT AS height FROM path i JOIN path j ON i.x < j.x")
def _cophenetic(spark, sf_dir):
    pts = W.supplier_series(spark, sf_dir)
    pairs = pts.select(F.col("id").alias("a")).join(pts.select(F.col("id").alias("b")), F.col("a") < F.col("b"))
    return D.cophenetic(_tree(spark, sf_dir, pts), pairs, 100_000).withColumn("height", F.col("height").cast("long"))


@query("prim_walk", O.walk_cte(_E5) + " SELECT step::BIGINT AS step, x::BIGINT AS vertex, coalesce(w, -1)::BIGINT AS w FROM path")
def _walk(spark, sf_dir):
    return D.walk(_tree(spark, sf_dir)).withColumn("w", F.coalesce(F.col("w").cast("long"), F.lit(-1)))


@query("prim_runs", O.cut(_E5, 12000))
def _runs(spark, sf_dir):
    return D.prim_runs(D.walk(_tree(spark, sf_dir)), 12000)


@query("walk_max", O.walk_cte(_E5) + " SELECT step::BIGINT AS step, x::BIGINT AS vertex, coalesce(w, -1)::BIGINT AS w, coalesce(max(w) OVER (ORDER BY step ROWS BETWEEN 5 PRECEDING AND CURRENT ROW), -1)::BIGINT AS top FROM path")
def _walk_max(spark, sf_dir):
    return N.walk_max(D.walk(_tree(spark, sf_dir)), 5).select("step", "vertex", F.coalesce(F.col("w").cast("long"), F.lit(-1)).alias("w"), F.coalesce(F.col("top").cast("long"), F.lit(-1)).alias("top"))


@query("components_documents_exact_copies", "SELECT doc_id::BIGINT AS node, (min(doc_id) OVER (PARTITION BY text))::BIGINT AS component FROM documents QUALIFY count(*) OVER (PARTITION BY text) > 1")
def _copies(spark, sf_dir):
    docs = load(spark, sf_dir, "documents").select("doc_id", F.sha2("text", 256).alias("h"))
    first = docs.groupBy("h").agg(F.min("doc_id").alias("u"))
    return components(docs.join(first, "h").where("doc_id != u").select("u", F.col("doc_id").alias("v")))


@query("block_table", """
WITH s AS (SELECT (vec_id % 7)::INTEGER AS i, count(embedding)::BIGINT AS n FROM embeddings GROUP BY 1), p AS (SELECT a.i, b.i AS j, a.n, b.n AS m, 6 * a.i - a.i * (a.i - 1) // 2 + b.i - a.i - 1 AS g FROM s a JOIN s b ON a.i < b.i)
SELECT g::INTEGER AS block, 'bipartite' AS kind, 0::INTEGER AS side, i AS split, n AS points FROM p UNION ALL SELECT g::INTEGER, 'bipartite', 1, j, m FROM p
UNION ALL SELECT (21 + i // 2)::INTEGER, 'complete', (i % 2)::INTEGER, i, n FROM s""")
def _blocks(spark, sf_dir):
    """The block table of seven splits of the embeddings, with the points that each row routes."""
    sizes = S.assign_splits(_points(spark, sf_dir), 7, "modulo").groupBy("split").agg(F.count("features").alias("points"))
    return B.enumerate_blocks(spark, 7).join(sizes, "split").select("block", "kind", "side", "split", "points")


@query("edge_budget", "SELECT s::INTEGER AS splits, (s * (s - 1) // 2 + (s + 1) // 2)::INTEGER AS blocks, (s * v - s * (s + 1) // 2)::BIGINT AS edges, (v * (v - 1) // 2)::BIGINT AS pairs FROM (SELECT unnest([2, 3, 5, 8, 16, 28]) AS s), (SELECT count(*) AS v FROM embeddings)")
def _budget(spark, sf_dir):
    v = _points(spark, sf_dir).agg(F.count("features")).first()[0]  # of the vectors, which are read for it
    return M.budgets(spark, v, [2, 3, 5, 8, 16, 28])


@query("round_plan", """
WITH RECURSIVE s AS (SELECT vec_id % 16 AS i, count(embedding) AS n FROM embeddings GROUP BY 1),
g AS (SELECT 15 * a.i - a.i * (a.i - 1) // 2 + b.i - a.i - 1 AS g, a.n + b.n AS n FROM s a JOIN s b ON a.i < b.i UNION ALL SELECT 120 + i // 2, sum(n) FROM s GROUP BY 1),
r AS (SELECT 0 AS round, 1 AS k UNION ALL SELECT round + 1, 2 * k FROM r WHERE k < 128)
SELECT round::INTEGER AS round, count(*)::INTEGER AS blocks, max(n)::BIGINT AS most FROM (SELECT round, g // k AS g, sum(n) AS n FROM r CROSS JOIN g GROUP BY 1, 2) GROUP BY 1""")
def _rounds(spark, sf_dir):
    """Blocks of each round of sixteen splits of the embeddings, and the points, as routed, under the largest."""
    pts = S.assign_splits(_points(spark, sf_dir), 16, "modulo")
    n = S.block_count(16)
    sizes = B.route_points(pts, B.enumerate_blocks(spark, 16), n).groupBy("block").agg(F.count("features").alias("n"))
    plan = M.round_plan(spark, n, 2).select("round")
    under = sizes.crossJoin(F.broadcast(plan)).groupBy("round", F.expr("block div shiftleft(1, round)").alias("g")).agg(F.sum("n").alias("n"))
    return under.groupBy("round").agg(F.count(F.lit(1)).cast("int").alias("blocks"), F.max("n").alias("most"))


def _loads(spark, sf_dir, s=8):
    pts = S.assign_splits(_points(spark, sf_dir), s, "modulo")
    return B.block_loads(B.route_points(pts, B.enumerate_blocks(spark, s), S.block_count(s)), METRICS["sqeuclidean"])


_SIZES = "WITH c AS (SELECT (vec_id % 8)::INTEGER AS i, count(*) AS n FROM embeddings GROUP BY 1), p AS (SELECT row_number() OVER (ORDER BY a.i, b.i) - 1 AS g, a.n AS m, b.n AS n FROM c a JOIN c b ON a.i < b.i), t AS (SELECT g::INTEGER AS block, (m + n)::BIGINT AS points, (m * n)::BIGINT AS distances, (m + n - 1)::BIGINT AS edges FROM p UNION ALL SELECT (28 + i // 2)::INTEGER, sum(n)::BIGINT, sum(n * (n - 1) // 2)::BIGINT, sum(n - 1)::BIGINT FROM c GROUP BY i // 2) "


@query("pairs_per_block", _SIZES + "SELECT * FROM t")
def _pairs(spark, sf_dir):
    return _loads(spark, sf_dir).select("block", "points", "distances", "edges")


@query("load_balance", _SIZES + "SELECT count(*)::BIGINT AS blocks, sum(distances)::BIGINT AS distances, max(distances)::BIGINT AS most, avg(distances) AS mean, max(distances) / avg(distances) AS ratio FROM t")
def _balance(spark, sf_dir):
    return M.balance(_loads(spark, sf_dir))


@query("memory_bound", _SIZES + "SELECT block, points * (2 * (8 * 5 + 8) + 16) AS bytes FROM t")
def _memory(spark, sf_dir):
    return _loads(spark, sf_dir).select("block", "bytes")


def _measured(spark, sf_dir, s, k):
    pts = S.assign_splits(_points(spark, sf_dir), s, "modulo").select("id", "features")
    return single_linkage(pts, splits=s, k_merge=k, order="modulo", measure=True, allow_quadratic=True)


def _ran(spark, sf_dir, s, k):
    result = _measured(spark, sf_dir, s, k)
    result.mst.count()
    return result.rounds


for _s, _k in ((4, 2), (8, 4), (16, 8)):
    query(f"round_trajectory_s{_s}_k{_k}", O.rounds(_s, _k, "count(DISTINCT grp)::INTEGER AS blocks, sum(n - 1)::BIGINT AS edges"))(lambda s, d, a=_s, k=_k: _ran(s, d, a, k).select("round", "blocks", "edges"))


@query("vertices_per_round", O.rounds(8, 2, "count(DISTINCT grp)::INTEGER AS blocks, sum(n)::BIGINT AS vertices"))
def _vertices(spark, sf_dir):
    """Vertices of all blocks, each counted once in every block that has it."""
    return _ran(spark, sf_dir, 8, 2).select("round", "blocks", "vertices")


@query("shuffle_estimate", O.rounds(4, 2, "(24 * sum(n - 1))::BIGINT AS bytes"))
def _bytes(spark, sf_dir):
    return _ran(spark, sf_dir, 4, 2).select("round", "bytes")


@query("first_round_drop", "SELECT 2::INTEGER AS k, floor(10000 * (max(edges) FILTER (round = 0) - max(edges) FILTER (round = 1)) / max(edges) FILTER (round = 0))::BIGINT AS per_ten_thousand FROM (" + O.rounds(4, 2, "sum(n - 1)::BIGINT AS edges") + ")")
def _drop(spark, sf_dir):
    share = M.first_round_drop(_ran(spark, sf_dir, 4, 2))
    return spark.createDataFrame([(2, int(share * 10_000))], "k int, per_ten_thousand long")


@query("hardness_by_kind", "SELECT kind, d::INTEGER AS d, v::BIGINT AS points, (v * (v - 1) // 2)::BIGINT AS distances, (6 * v - 21)::BIGINT AS edges, (v - 1)::BIGINT AS tree FROM (SELECT count(*) AS v FROM events), (SELECT unnest(['clustered', 'uniform']) AS kind), (SELECT unnest([5, 10]) AS d)")
def _hardness(spark, sf_dir):
    """Work and edges of both kinds of sets in 5 and 10 dimensions: the kind changes neither; bench.py has the seconds.

    Each block is solved once; its edges are counted and merged.  ``distances`` are the pairs that the blocks answer for.
    """
    n, parts, out = S.block_count(6), [], None
    for kind, make in (("clustered", W.clustered), ("uniform", W.uniform)):
        for d in (5, 10):
            cut = S.assign_splits(make(spark, sf_dir, d), 6, "modulo")
            solved = B.solve_blocks(B.route_points(cut, B.enumerate_blocks(spark, 6), n), METRICS["sqeuclidean"], "auto")
            parts.append((kind, d, cut, solved.withColumn("set", F.lit(f"{kind} {d}"))))
    trees = stash(reduce(DataFrame.unionAll, [p[-1] for p in parts]), "block-trees")  # the blocks of all sets side by side
    for kind, d, cut, _ in parts:
        edges = trees.where(F.col("set") == f"{kind} {d}").drop("set")
        sizes = cut.groupBy("split").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(B.enumerate_blocks(spark, 6)), "split")
        side = lambda k: F.coalesce(F.sum(F.when(F.col("side") == k, F.col("n"))), F.lit(0))
        blocks = sizes.groupBy("block", "kind").agg(side(0).alias("a"), side(1).alias("b"))
        pairs = F.when(F.col("kind") == "bipartite", F.col("a") * F.col("b")).otherwise(F.expr("a * (a - 1) div 2 + b * (b - 1) div 2"))
        points = F.sum(F.when(F.col("kind") == "complete", F.col("a") + F.col("b")))
        one = merge_until_one(edges, n, 2).agg(F.count(F.lit(1)).alias("tree"))
        row = blocks.agg(points.alias("points"), F.sum(pairs).alias("distances")).crossJoin(edges.agg(F.count(F.lit(1)).alias("edges"))).crossJoin(one)
        row = row.select(F.lit(kind).alias("kind"), F.lit(d).alias("d"), "points", "distances", "edges", "tree")
        out = row if out is None else out.unionAll(row)
    return out


@query("cpu_share")
def _cpu_share(spark, sf_dir):
    """Kernel seconds in the seconds of the tasks, for the local stage and the first merge; no SQL, they are times."""
    loads = _loads(spark, sf_dir).agg(F.sum("seconds").alias("kernel"), F.sum("task_seconds").alias("task")).select(F.lit("local").alias("stage"), "kernel", "task")
    pts = S.assign_splits(_points(spark, sf_dir), 8, "modulo")
    trees = B.solve_blocks(B.route_points(pts, B.enumerate_blocks(spark, 8), S.block_count(8)), METRICS["sqeuclidean"])
    merged = M.merge_loads(trees, 2, S.block_count(8)).agg(F.sum("seconds").alias("kernel"), F.sum("task_seconds").alias("task")).select(F.lit("merge").alias("stage"), "kernel", "task")
    return loads.unionAll(merged).withColumn("share", F.col("kernel") / F.col("task"))


@query("loading_copies", "SELECT (8 * count(*))::BIGINT AS routed FROM embeddings")
def _copies_of_input(spark, sf_dir):
    pts = S.assign_splits(_points(spark, sf_dir), 8, "modulo")
    return B.route_points(pts, B.enumerate_blocks(spark, 8), S.block_count(8)).agg(F.count(F.lit(1)).alias("routed"))


@query("exactness", "SELECT 0::BIGINT AS different")
def _exact(spark, sf_dir):
    pts = _points(spark, sf_dir)
    n = M.exactness(_tree(spark, sf_dir, pts), single_linkage(pts, splits=5, k_merge=4, allow_quadratic=True).mst)
    return spark.createDataFrame([(n,)], "different long")


@query("chaining_share", f"SELECT count(*)::BIGINT AS clusters, max(n)::BIGINT AS largest, sum(n)::BIGINT AS points FROM (SELECT cluster, count(*) AS n FROM ({O.cut(_E5, 12000)}) GROUP BY 1)")
def _chaining(spark, sf_dir):
    return A.chaining_share(D.cut_height(_tree(spark, sf_dir), 12000, _points(spark, sf_dir)))


@query("cluster_profile", f"WITH c AS ({O.labels(_E5, 12000)}), p AS (SELECT id, unnest(f) AS x, generate_subscripts(f, 1) - 1 AS dim FROM ({_E5})) SELECT cluster, dim::INTEGER AS dim, count(*)::BIGINT AS size, min(x)::BIGINT AS lo, max(x)::BIGINT AS hi, sum(x)::BIGINT AS total, floor(1000 * (sum(x)::DOUBLE / count(*)) + 0.5)::BIGINT AS centroid FROM p JOIN c USING (id) GROUP BY 1, 2")
def _profile(spark, sf_dir):
    pts = _points(spark, sf_dir)
    found = A.cluster_profile(pts, D.cut_height(_tree(spark, sf_dir), 12000, pts))
    return found.withColumn("centroid", F.floor(1000 * F.col("centroid") + 0.5).cast("long"))


@query("cluster_radius", f"WITH c AS ({O.labels(_E5, 12000)}), p AS (SELECT cluster, id, unnest(f) AS x, generate_subscripts(f, 1) AS dim FROM ({_E5}) JOIN c USING (id)), m AS (SELECT cluster, dim, avg(x) AS c FROM p GROUP BY 1, 2), q AS (SELECT cluster, id, sum((x - c) * (x - c)) AS sq FROM p JOIN m USING (cluster, dim) GROUP BY 1, 2) SELECT cluster, count(*)::BIGINT AS size, floor(1000 * sqrt(max(sq)) + 0.5)::BIGINT AS radius FROM q GROUP BY 1")
def _radius(spark, sf_dir):
    pts = _points(spark, sf_dir)
    found = A.cluster_radius(pts, D.cut_height(_tree(spark, sf_dir), 12000, pts))
    return found.withColumn("radius", F.floor(1000 * F.col("radius") + 0.5).cast("long"))


@query("cluster_members", f"SELECT cluster, list(id ORDER BY id)::VARCHAR AS members FROM ({O.labels(_E5, 12000)}) GROUP BY 1")
def _members(spark, sf_dir):
    found = A.members(D.cut_height(_tree(spark, sf_dir), 12000, _points(spark, sf_dir)))
    return found.select("cluster", F.concat(F.lit("["), F.array_join(F.col("members").cast("array<string>"), ", "), F.lit("]")).alias("members"))


@query("cluster_rollup", f"SELECT coalesce(e.label, -1)::INTEGER AS label, coalesce(c.cluster, -1)::BIGINT AS cluster, count(*)::BIGINT AS total, grouping(e.label, c.cluster)::BIGINT AS level FROM ({O.labels(_E5, 12000)}) c JOIN embeddings e ON e.vec_id = c.id GROUP BY ROLLUP (e.label, c.cluster)")
def _rollup(spark, sf_dir):
    found = D.cut_height(_tree(spark, sf_dir), 12000, _points(spark, sf_dir))
    rows = found.join(load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), "label"), "id").withColumn("one", F.lit(1).cast("long"))
    return A.round_rollup(rows, ["label", "cluster"], "one").na.fill(-1, ["label", "cluster"])


@query("cluster_topk", O.walk_cte(_E5) + " SELECT id::BIGINT AS id, other::BIGINT AS other, w::BIGINT AS w, place::INTEGER AS place FROM (SELECT a AS id, b AS other, w, row_number() OVER (PARTITION BY a ORDER BY w, b) AS place FROM d) WHERE place <= 3")
def _topk(spark, sf_dir):
    pts = _points(spark, sf_dir)
    routed = B.route_points(S.assign_splits(pts, 8), B.enumerate_blocks(spark, 8), S.block_count(8))
    return N.k_nearest(B.nearest_in_blocks(routed, METRICS["sqeuclidean"], 3), 3).withColumn("w", F.col("w").cast("long"))


@query("recommend_mates", f"""
WITH c AS ({O.cut_by_count(O.CUSTOMERS, 40)}), b AS (SELECT DISTINCT o_custkey AS id, l_partkey AS part FROM orders JOIN lineitem ON l_orderkey = o_orderkey),
n AS (SELECT cluster, part, count(*) AS buyers FROM b JOIN c USING (id) GROUP BY 1, 2)
SELECT cluster, part::BIGINT AS part, buyers::BIGINT AS buyers, place::INTEGER AS place FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY buyers DESC, part) AS place FROM n) WHERE place <= 3""")
def _recommend(spark, sf_dir):
    """Parts that most mates of a cluster of customers bought."""
    from pyspark.sql import Window

    pts = W.customers(spark, sf_dir)
    found = D.cut_count(_tree(spark, sf_dir, pts), 40, pts)
    bought = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("id"), F.col("l_partkey").alias("part")).distinct()
    counts = bought.join(found, "id").groupBy("cluster", "part").agg(F.count(F.lit(1)).alias("buyers"))
    w = Window.partitionBy("cluster").orderBy(F.desc("buyers"), "part")
    return counts.withColumn("place", F.row_number().over(w)).where("place <= 3")


@query("recovered_seeds_rand", "SELECT 1.0::DOUBLE AS adjusted_rand")
def _rand(spark, sf_dir):
    pts = W.clustered(spark, sf_dir, 5)
    truth = pts.select("id", F.pmod("id", F.lit(10)).alias("cluster"))
    return spark.createDataFrame([(M.adjusted_rand(D.cut_count(_near_tree(pts), 10, pts), truth),)], "adjusted_rand double")


@query("approximate_accuracy")
def _accuracy(spark, sf_dir):
    from linkage_engine.plans.scale import approx_single_linkage

    pts = W.clustered(spark, sf_dir, 5)
    return M.accuracy(approx_single_linkage(pts), _near_tree(pts))
