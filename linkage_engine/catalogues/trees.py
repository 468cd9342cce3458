"""Trees: workloads, variants and baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from linkage_engine import oracles as O
from linkage_engine import workloads as W
from linkage_engine.api import single_linkage
from linkage_engine.functions.metrics import flat_dist_expr
from linkage_engine.plans import baselines, boruvka, general, incremental, scale
from linkage_engine.plans.baselines import all_pairs

QUERIES: dict = {}
ORACLES: dict = {}


def _whole(tree):
    """Weights of whole-number features, as whole numbers."""
    return tree.select("u", "v", F.col("w").cast("long").alias("w"))


def _add(name: str, make, sql: str | None = None) -> None:
    """Without SQL: whole tables on which the recursion over all pairs does not end; tested against brute force."""
    QUERIES[name] = lambda spark, sf_dir: _whole(make(spark, sf_dir))
    if sql is not None:
        ORACLES[name] = sql


def _linkage(points, **options):
    return lambda spark, sf_dir: single_linkage(points(spark, sf_dir), **({"splits": 8, "allow_quadratic": True} | options)).mst


_E5, _E10, _E64 = ((lambda spark, sf_dir, d=d: W.embeddings(spark, sf_dir, d)) for d in (5, 10, 64))
_SQL10 = O.tree(O.embeddings(10))

for _d, _pts in ((5, _E5), (10, _E10), (64, _E64)):
    _add(f"mst_embeddings_d{_d}", _linkage(_pts), O.tree(O.embeddings(_d)))
for _name, _options in {
    "mst_k4": {"k_merge": 4},
    "mst_k8": {"k_merge": 8},
    "mst_single_shot": {"k_merge": "all"},
    "mst_fused_first": {"fuse_first": True},
    "mst_odd_splits": {"splits": 5},
    "mst_one_split": {"splits": 1},
    "mst_many_splits": {"splits": 28, "k_merge": 8},
    "mst_planned_splits": {"splits": None},
    "mst_chosen_factor": {"k_merge": None},
    "mst_disk_rounds": {"materialize": "disk", "splits": 4},
    "mst_memory_rounds": {"materialize": "memory", "splits": 4},
    "mst_checkpoint_rounds": {"materialize": "checkpoint", "splits": 4},
    "mst_local_kruskal": {"local": "kruskal"},
    "mst_local_boruvka": {"local": "boruvka"},
    "mst_kruskal_merge": {"merge_kernel": "kruskal"},
    "mst_modulo_splits": {"order": "modulo"},
    "mst_even_splits": {"order": "even"},
    "mst_range_splits": {"order": "range"},
    "mst_spatial_splits": {"order": "spatial"},
    "mst_pruned_blocks": {"order": "spatial", "prune": "box"},
    "mst_dedup": {"dedup": True},
}.items():
    _add(_name, _linkage(_E10, **_options), _SQL10)

_add("mst_serial_prim", lambda s, d: baselines.serial_prim(_E10(s, d)), _SQL10)
_add("mst_allpairs_kruskal", lambda s, d: baselines.allpairs_kruskal(_E10(s, d)), _SQL10)
_add("mst_boruvka_dataframe", lambda s, d: baselines.allpairs_boruvka(_E10(s, d)), _SQL10)
_add("mst_filter_kruskal", lambda s, d: boruvka.filter_kruskal(all_pairs(_E10(s, d))), _SQL10)
_add("mst_of_edge_list", lambda s, d: boruvka.mst_of_edges(all_pairs(_E10(s, d)), "boruvka"), _SQL10)
_add("mst_manhattan", _linkage(_E10, metric="manhattan"), O.tree(O.embeddings(10), O.MANHATTAN))
_add("mst_chebyshev", _linkage(_E10, metric="chebyshev"), O.tree(O.embeddings(10), O.CHEBYSHEV))
_add("mst_dataframe_merge", _linkage(_E10, merge_kernel="dataframe", splits=4), _SQL10)
_add("mst_minkowski3", _linkage(_E5, metric="minkowski:3"), O.tree(O.embeddings(5), O.CUBES))
_add("mst_hamming_signs", _linkage(W.sign_words, metric="hamming"), O.tree(O.SIGNS, O.HAMMING))
_add("mst_sql_metric", _linkage(_E5, metric="sql:aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0L, (s, x) -> s + x)", splits=4), O.tree(O.embeddings(5), O.MANHATTAN))
_add("mst_of_weight_fn", lambda s, d: general.tree_of_weights(_E5(s, d), lambda a, b: flat_dist_expr(a, b, "chebyshev", 5), 4), O.tree(O.embeddings(5), O.CHEBYSHEV))


def _scaled(name: str, points, metric: str, sql: str) -> None:
    """Trees under weights that are no whole numbers, by the metric's own distance."""

    def run(spark, sf_dir):
        found = single_linkage(points(spark, sf_dir), metric=metric, splits=6, allow_quadratic=True).distances
        return found.select("u", "v", F.floor(F.col("w") * 1_000_000 + 0.5).cast("long").alias("w"))

    QUERIES[name], ORACLES[name] = run, sql


_scaled("mst_euclidean", _E10, "euclidean", O.scaled_tree(O.embeddings(10), O.SQ, "sqrt(w)"))
_scaled("mst_canberra", _E10, "canberra", O.scaled_tree(O.embeddings(10), O.CANBERRA))
_scaled("mst_cosine", _E10, "cosine", O.scaled_tree(O.embeddings(10), O.COSINE))
_scaled("mst_angular", _E10, "angular", O.scaled_tree(O.embeddings(10), O.ANGULAR))
_scaled("mst_correlation", _E10, "correlation", O.scaled_tree(O.embeddings(10), O.CORRELATION))
_scaled("mst_supplier_correlation", W.supplier_series, "correlation", O.scaled_tree(O.SERIES, O.CORRELATION))
_add("mst_custom_metric", _linkage(_E5, metric=lambda x, many: abs(many - x[:, None]).sum(axis=0)), O.tree(O.embeddings(5), O.MANHATTAN))

for _d in (5, 10):
    _add(f"mst_clustered_d{_d}", _linkage(lambda s, d, k=_d: W.clustered(s, d, k)))
    _add(f"mst_uniform_d{_d}", _linkage(lambda s, d, k=_d: W.uniform(s, d, k)))
    _add(f"mst_lineitem_d{_d}", _linkage(lambda s, d, k=_d: W.lineitem_points(s, d, k)))
_add("mst_customers", _linkage(W.customers), O.tree(O.CUSTOMERS))
_add("mst_customers_d5", _linkage(W.customer_patterns), O.tree(O.PATTERNS))
_add("mst_users", _linkage(W.users, splits=3), O.tree(O.USERS))
_add("mst_users_value", _linkage(W.user_values, splits=3), O.tree(O.USER_VALUES))
_add("mst_conversations_jaccard", _linkage(W.conversation_words, metric="jaccard_ppm", splits=4), O.tree(O.TALKS, O.JACCARD))
_add("mst_supplier_series", _linkage(W.supplier_series, splits=3), O.tree(O.SERIES))
_add("mst_documents_levenshtein", _linkage(W.document_prefixes, metric="levenshtein", splits=4))
_add("mst_documents_jaccard", _linkage(W.document_words, metric="jaccard_ppm", splits=4))

_add("mst_pages_jaccard", _linkage(W.page_words, metric="jaccard_ppm", splits=4), O.tree(O.PAGES, O.JACCARD))
_add("mst_max_height", lambda s, d: single_linkage(_E5(s, d), max_height=9000).mst, O.walk_cte(O.embeddings(5)) + " SELECT least(x, p)::BIGINT AS u, greatest(x, p)::BIGINT AS v, w::BIGINT AS w FROM prim WHERE w <= 9000")
_add("mst_max_height_manhattan", lambda s, d: single_linkage(_E5(s, d), metric="manhattan", max_height=150).mst, O.walk_cte(O.embeddings(5), O.MANHATTAN) + " SELECT least(x, p)::BIGINT AS u, greatest(x, p)::BIGINT AS v, w::BIGINT AS w FROM prim WHERE w <= 150")
_add("mst_max_height_euclidean", lambda s, d: single_linkage(_E5(s, d), metric="euclidean", max_height=90).mst, O.walk_cte(O.embeddings(5)) + " SELECT least(x, p)::BIGINT AS u, greatest(x, p)::BIGINT AS v, w::BIGINT AS w FROM prim WHERE w <= 8100")
for _kind in ("uniform", "clustered"):
    _add(f"mst_large_{_kind}", _linkage(lambda s, d, k=_kind: W.large_set(s, d, k, 5), splits=4))


def _incremental(spark, sf_dir):
    pts = _E10(spark, sf_dir)
    old, new = pts.where("id < 400"), pts.where("id >= 400")
    return incremental.extend_tree(single_linkage(old, splits=4, allow_quadratic=True).mst, old, new)


_add("mst_incremental", _incremental, _SQL10)
_add("max_height_linkage", lambda s, d: scale.linkage_below(W.clustered(s, d, 5), 4000))


def _approximate(spark, sf_dir):
    return _whole(scale.approx_single_linkage(_E10(spark, sf_dir)))


QUERIES["approximate_linkage"] = _approximate
