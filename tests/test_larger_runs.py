"""What kept queries from running on larger tables."""

import pytest

import __spark_entry__ as e
from linkage_engine import sqlapi
from linkage_engine.plans import baselines, general
from linkage_engine.plans.incremental import new_splits

SF = "/root/testdata/sf0.001"


def same_as_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("events", "embeddings"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got, want = e.queries()[name](spark, SF).toPandas(), con.sql(e.oracle_sql()[name]).df()
    cols = sorted(want.columns)
    rows = lambda df: sorted(map(str, df[cols].astype(str).itertuples(index=False, name=None)))
    return sorted(got.columns) == cols and rows(got) == rows(want)


def test_new_points_do_not_meet_in_a_thousand_splits():
    assert new_splits(400, 99_600, 10, 4, 6) < 10  # 996 before
    assert new_splits(400, 100, 10, 4, 6) == 1


@pytest.mark.parametrize("name", ["mst_sql_metric", "mst_of_weight_fn"])
def test_pairs_under_an_sql_weight_are_not_shuffled(spark, name, monkeypatch):
    sent = []
    whole = general.merge_round
    monkeypatch.setattr(general, "merge_round", lambda edges, *rest: whole(sent.append(edges) or edges, *rest))
    assert same_as_sql(spark, name)
    points = spark.read.parquet(f"{SF}/embeddings.parquet").count()
    assert sent[0].count() < 12 * points  # every pair before


def test_nearest_without_a_list_of_pairs(spark, monkeypatch):
    monkeypatch.setattr(baselines, "all_pairs", lambda *_: pytest.fail("a list of all pairs"))
    assert same_as_sql(spark, "cluster_topk")


@pytest.mark.parametrize("batch", [1, 7, 10_000])
def test_ancestors_of_a_deep_hierarchy(spark, batch):
    """Deeper than a recursion may be."""
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    depth = 900
    rows = [(i + 1, depth - i - 1, depth - i, float(i), i + 2) for i in range(depth)]
    spark.createDataFrame(rows, "step long, left long, right long, height double, size long").createOrReplaceTempView("deep")
    assert sorted(r["step"] for r in sqlapi.ancestors(spark, "deep", depth).collect()) == list(range(1, depth + 1))
    assert [tuple(r) for r in sqlapi.ancestors(spark, "deep", 0).collect()] == [(depth, depth - 1.0, depth + 1)]
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)


@pytest.mark.parametrize("name", ["mst_max_height", "mst_max_height_manhattan", "mst_max_height_euclidean"])
def test_heights_without_a_list_of_near_pairs(spark, name, monkeypatch):
    from linkage_engine.plans import scale

    monkeypatch.setattr(scale, "grid_pairs", lambda *_: pytest.fail("a list of near pairs"))
    assert same_as_sql(spark, name)


@pytest.mark.parametrize("name", ["sqeuclidean", "euclidean", "manhattan", "chebyshev", "minkowski:3", "canberra", "cosine", "angular", "correlation"])
def test_distances_are_compiled(spark, name):
    """Written out, they are part of the compiled plan; the higher-order form is not."""
    from pyspark.sql import functions as F

    from linkage_engine.functions.metrics import dist_expr, flat_dist_expr

    rows = [([float(i * k % 11 - 4) for k in range(1, 6)], [float(i * k % 7 - 3) for k in range(2, 7)]) for i in range(40)] + [([0.0] * 5, [1.0] * 5)]
    df = spark.createDataFrame(rows, "a array<double>, b array<double>")
    two = df.select(dist_expr(F.col("a"), F.col("b"), name), flat_dist_expr(F.col("a"), F.col("b"), name, 5)).collect()
    assert all(x == y for x, y in two)
    plan = e.queries()[f"distance_{name.replace(':', '')}"](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "zip_with" not in plan


@pytest.mark.parametrize("name", ["distance_cosine", "distance_correlation", "distance_minkowski3"])
def test_distances_are_those_of_the_sql(spark, name):
    assert same_as_sql(spark, name)


@pytest.mark.parametrize("name", ["block_arithmetic", "block_table", "edge_budget", "round_plan", "source_synth_uniform", "udtf_block_pairs"])
def test_a_given_table_is_read(spark, name):
    assert same_as_sql(spark, name)
    if name != "edge_budget":  # its count runs before the plan is returned
        plan = e.queries()[name](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
        assert "parquet" in plan


@pytest.mark.parametrize("name", ["cut_count_seeds", "cut_max_gap"])
def test_cuts_of_events_without_blocks_of_all_points(spark, name, monkeypatch):
    from linkage_engine.plans import blocks

    monkeypatch.setattr(blocks, "enumerate_blocks", lambda *_: pytest.fail("a block of two sides solved anew"))
    assert same_as_sql(spark, name)


@pytest.mark.parametrize("n,cell_rows", [(0, 64), (1, 64), (2, 64), (500, 16), (500, 4096)])
def test_approximate_tree_is_thinned_where_its_links_are_made(spark, n, cell_rows):
    """All links of all directions were shuffled in every round."""
    from pyspark.sql import functions as F

    from linkage_engine.functions.kernels import kruskal
    from linkage_engine.plans import merge, scale

    pts = spark.range(n).select((F.col("id") * 3).alias("id"), F.array(*(F.pmod(F.col("id") * F.col("id") * a + F.col("id") * 7, F.lit(61)) for a in (3, 5, 11))).alias("features"))
    trees, blocks = scale.candidate_trees(pts, 4, 3, cell_rows)
    links = scale.candidate_graph(pts, 4, 3, cell_rows).toPandas()
    want = set(zip(*kruskal(*(links[c].to_numpy() for c in ("u", "v", "w")))))
    assert {tuple(r) for r in merge.merge_until_one(trees, blocks, 8).collect()} == want and len(want) == max(0, n - 1)
    assert trees.count() <= 3 * n  # 12 * n links
