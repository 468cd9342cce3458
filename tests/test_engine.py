import random
import struct

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkage_engine import workloads as W
from linkage_engine.api import single_linkage
from linkage_engine.functions.metrics import METRICS
from linkage_engine.operators.points import valid_points
from linkage_engine.plans import dendrogram as D
from linkage_engine.plans import measures as M
from linkage_engine.plans.boruvka import boruvka, filter_kruskal
from linkage_engine.plans.baselines import all_pairs
from linkage_engine.plans.components import components
from linkage_engine.plans.incremental import extend_tree
from linkage_engine.plans.scale import linkage_below
from linkage_engine.sources import tables
from linkage_engine.storage import new_path

SF = "/root/testdata/sf0.001"


def frame(spark, points):
    rows = [(int(i), [float(x) for x in (p if isinstance(p, tuple) else (p,))]) for i, p in points]
    return spark.createDataFrame(rows, "id long, features array<double>")


def edges(df):
    return sorted((r["u"], r["v"], r["w"]) for r in df.select("u", "v", "w").collect())


TOY = [(0, 0), (1, 1), (2, 3), (3, 7), (4, 15)]
TOY_TREE = [(0, 1, 1), (1, 2, 4), (2, 3, 16), (3, 4, 64)]


@pytest.mark.parametrize("options", [{"splits": 1}, {"splits": 3}, {"splits": 8}, {"splits": 4, "k_merge": "all"}, {"splits": 4, "fuse_first": True, "k_merge": 4}, {"splits": 2, "materialize": "disk"}, {"splits": 3, "merge_kernel": "kruskal"}])
def test_any_plan_gives_the_same_tree(spark, options):
    assert edges(single_linkage(frame(spark, TOY), allow_quadratic=True, **options).mst) == TOY_TREE


@pytest.mark.parametrize("n,expected", [(0, []), (1, []), (2, [(0, 1, 1)])])
def test_tiny_inputs(spark, n, expected):
    assert edges(single_linkage(frame(spark, TOY[:n]), splits=2, allow_quadratic=True).mst) == expected


def test_bad_points(spark):
    bad = spark.createDataFrame([(1, [1.0]), (2, None), (3, [float("nan")]), (4, [float("inf")]), (5, [1.0, 2.0])], "id long, features array<double>")
    assert [r["id"] for r in valid_points(bad, 1, "drop").collect()] == [1]
    assert {r["id"] for r in valid_points(bad, 1, "quarantine").where("bad").collect()} == {2, 3, 4, 5}
    with pytest.raises(Exception, match="bad point"):
        valid_points(bad, 1).collect()


def test_quadratic_runs_must_be_asked_for(spark, monkeypatch):
    monkeypatch.setattr("linkage_engine.api.QUADRATIC_LIMIT", 3)
    with pytest.raises(ValueError, match="distances"):
        single_linkage(frame(spark, TOY))


def test_trajectory_and_balance(spark):
    pts = W.embeddings(spark, SF, 5)
    r = single_linkage(pts, splits=4, order="modulo", measure=True, allow_quadratic=True)
    assert r.mst.count() == 499
    assert [(x["blocks"], x["edges"]) for x in r.rounds.orderBy("round").collect()] == [(8, 1990), (4, 1742), (2, 997), (1, 499)]
    assert abs(M.first_round_drop(r.rounds) - (1990 - 1742) / 1990) < 1e-9


def test_hierarchy_equals_naive_agglomeration(spark):
    rnd = random.Random(3)
    pts = [(i, (rnd.randrange(40), rnd.randrange(40))) for i in range(60)]
    df = frame(spark, pts)
    r = single_linkage(df, splits=3, allow_quadratic=True)
    got = [(x["left"], x["right"], x["height"]) for x in r.dendrogram().orderBy("step").collect()]
    x = np.array([p for _, p in pts], dtype=float).T
    assert got == D.agglomerative_reference(np.array([i for i, _ in pts]), x, METRICS["sqeuclidean"].kernel)
    assert r.dendrogram().agg(F.max("size")).first()[0] == 60
    runs = {(a["id"], a["cluster"]) for a in D.prim_runs(D.walk(r.mst), 25.0).collect()}
    assert runs == {(a["id"], a["cluster"]) for a in r.cut_height(25.0).collect()}


def test_chaining(spark):
    pts = [(i, (2 * i, 0)) for i in range(6)] + [(100, (-1, 0)), (101, (-1, 1)), (102, (-1, -1)), (200, (11, 0)), (201, (11, 1)), (202, (11, -1))]
    r = single_linkage(frame(spark, pts), splits=3, allow_quadratic=True)
    two = {}
    for x in r.cut_count(2).collect():
        two.setdefault(x["cluster"], set()).add(x["id"])
    assert two == {5: {5, 200, 201, 202}, 0: {0, 1, 2, 3, 4, 100, 101, 102}}


def test_scale_options_are_exact(spark):
    rnd = random.Random(5)
    pts = [(i, (rnd.randrange(30), rnd.randrange(30))) for i in range(150)]
    df = frame(spark, pts)
    plain = edges(single_linkage(df, splits=1, allow_quadratic=True).mst)
    assert edges(single_linkage(df, splits=6, order="spatial", prune="box", allow_quadratic=True).mst) == plain
    assert edges(single_linkage(df, splits=3, dedup=True, allow_quadratic=True).mst) == plain
    assert edges(linkage_below(df, 4)) == [e for e in plain if e[2] <= 4]
    old, new = df.where("id < 100"), df.where("id >= 100")
    assert edges(extend_tree(single_linkage(old, splits=2, allow_quadratic=True).mst, old, new, s=3)) == plain
    pairs = all_pairs(df)
    assert edges(boruvka(pairs)) == plain and edges(filter_kruskal(pairs)) == plain


@pytest.mark.parametrize("chunk", [1 << 20, 1])
def test_components(spark, chunk):
    rnd = random.Random(1)
    links = [(rnd.randrange(200), rnd.randrange(200)) for _ in range(120)] + [(300 + i, 301 + i) for i in range(40)] + [(500, 501 + i) for i in range(30)] + [(7, 7)]
    up = {}

    def find(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(links, "u long, v long"), chunk=chunk).collect()}
    assert got == {x: find(x) for x in up}
    assert components(spark.createDataFrame([], "u long, v long"), chunk=chunk).count() == 0


def test_sources(spark, tmp_path):
    (tmp_path / "a.bin").write_bytes(struct.pack("<6d", *range(6)))
    (tmp_path / "b.bin").write_bytes(struct.pack("<3d", 6, 7, 8))
    got = {r["id"]: r["features"] for r in tables.read_vectors(spark, f"file://{tmp_path}/*.bin", 3).collect()}
    assert got == {0: [0, 1, 2], 1: [3, 4, 5], 2: [6, 7, 8]}
    (tmp_path / "p.csv").write_text("1,2.5\n2,3.5\n")
    assert tables.read_points(spark, str(tmp_path / "p.csv"), "csv", "id long, x double").count() == 2
    with pytest.raises(ValueError):
        tables.read_points(spark, "x", "csv", "")
    path = new_path(spark, "trees")
    tables.write_block_trees(single_linkage(frame(spark, TOY), splits=2, allow_quadratic=True).mst.withColumn("block", F.lit(3)), path)
    assert edges(spark.read.parquet(path).where("block = 3")) == TOY_TREE


def test_measures(spark):
    assert M.speedups({50: 8.0, 100: 4.0}) == {50: 50.0, 100: 100.0}
    assert M.efficiencies({1: 8.0, 4: 2.5})[4] == pytest.approx(0.8)
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 3)], "id long, cluster long")
    assert M.adjusted_rand(a, a) == 1.0


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 499
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", ["mst_k4", "dendrogram_heights", "cut_count_10", "route_points", "tree_diff", "round_cube", "asof_label", "grid_join"])
def test_queries_against_sql(spark, name):
    import duckdb

    import __spark_entry__ as e

    con = duckdb.connect()
    for t in ("events", "embeddings", "lineitem", "orders"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = e.queries()[name](spark, SF).toPandas()
    want = con.sql(e.oracle_sql()[name]).df()
    cols = sorted(want.columns)
    rows = lambda df: sorted(map(str, df[cols].astype(str).itertuples(index=False, name=None)))
    assert sorted(got.columns) == cols and rows(got) == rows(want)


def test_a_chain_of_disk_jobs_gives_the_same_tree(spark, tmp_path):
    from linkage_engine.plans import diskjobs

    pts = spark.range(40).select("id", F.array(((F.col("id") * 17) % 41).cast("double"), ((F.col("id") * 5) % 13).cast("double")).alias("features"))
    pts.write.parquet(f"{tmp_path}/points")
    path, jobs = diskjobs.run(f"{tmp_path}/points", str(tmp_path), s=2, master="local[2]")
    want = single_linkage(pts, splits=3, allow_quadratic=True).mst
    assert jobs == 2 and sorted(map(tuple, spark.read.parquet(path).select("u", "v", "w").collect())) == sorted(map(tuple, want.collect()))


def test_shuffle_bytes_by_round(tmp_path):
    import json

    metrics = lambda read, written: {"Shuffle Read Metrics": {"Remote Bytes Read": 1, "Local Bytes Read": read - 1}, "Shuffle Write Metrics": {"Shuffle Bytes Written": written}, "Executor Run Time": 7}
    rows = [
        {"Event": "SparkListenerJobStart", "Stage IDs": [0, 1], "Properties": {"spark.job.description": "s2:0"}},
        {"Event": "SparkListenerTaskEnd", "Stage ID": 0, "Task Metrics": metrics(1, 30)},
        {"Event": "SparkListenerTaskEnd", "Stage ID": 1, "Task Metrics": metrics(30, 20)},
        {"Event": "SparkListenerJobStart", "Stage IDs": [1, 2], "Properties": {"spark.job.description": "s2:1"}},
        {"Event": "SparkListenerTaskEnd", "Stage ID": 2, "Task Metrics": metrics(20, 0)},
        {"Event": "SparkListenerTaskEnd", "Stage ID": 2, "Task Metrics": None},
    ]
    log = tmp_path / "log"
    log.write_text("\n".join(map(json.dumps, rows)))
    assert M.shuffle_by_round(str(log)) == {"s2:0": {"read": 31, "written": 50, "run_ms": 14}, "s2:1": {"read": 20, "written": 0, "run_ms": 7}}
    assert [x["longest_ms"] for x in M.shuffle_by_stage(str(log))] == [7, 7, 7]


def test_new_points_are_cut_like_old_ones(spark):
    rnd = random.Random(6)
    pts = spark.createDataFrame([(i, [float(rnd.randrange(90)), float(rnd.randrange(90))]) for i in range(130)], "id long, features array<double>")
    want = sorted(map(tuple, single_linkage(pts, splits=3, allow_quadratic=True).mst.collect()))
    for cut in (10, 60, 129):
        old, new = pts.where(f"id < {cut}"), pts.where(f"id >= {cut}")
        tree = single_linkage(old, splits=2, allow_quadratic=True).mst
        assert sorted(map(tuple, extend_tree(tree, old, new, s=2).collect())) == want


def test_stashed_tables_can_be_swept(spark, tmp_path):
    from linkage_engine import storage

    a, b = storage.stash(spark.range(3), "one"), storage.stash(spark.range(4), "two")
    storage.discard(a)
    assert b.count() == 4 and b._stash_path in storage._stashed[spark.sparkContext.applicationId]
    some = storage._stashed[spark.sparkContext.applicationId]
    storage._stashed[spark.sparkContext.applicationId] = {b._stash_path}
    assert storage.sweep(spark) == 1 and storage.sweep(spark) == 0
    storage._stashed[spark.sparkContext.applicationId] = some - {a._stash_path, b._stash_path}


def test_a_cluster_without_a_shared_folder_is_refused():
    from linkage_engine import storage

    class Conf:
        def __init__(self, own):
            self.own = own

        def get(self, key, default=None):
            return self.own.get(key, default)

        def contains(self, key):
            return key in self.own

    class Session:
        def __init__(self, **own):
            self.conf = Conf({k.replace("_", "."): v for k, v in own.items()})
            self.sparkContext = self

        def getConf(self):
            return self.conf

    assert storage.scratch_root(Session(spark_master="yarn", spark_checkpoint_dir="hdfs://x/y/")) == "hdfs://x/y"
    assert storage.scratch_root(Session(spark_master="yarn", spark_sql_warehouse_dir="s3a://x/w")) == "s3a://x/w/_scratch"
    with pytest.raises(ValueError):
        storage.scratch_root(Session(spark_master="yarn"))


def test_views_of_clusters(spark):
    pts = spark.createDataFrame([(i, [float(i * i)]) for i in range(6)], "id long, features array<double>")
    names = tables.as_views(single_linkage(pts, splits=2, allow_quadratic=True), "seen_", height=9.0)
    assert names[2] == "seen_clusters" and spark.sql("SELECT count(DISTINCT cluster) AS n FROM seen_clusters").first()["n"] == 4


def test_cophenetic_correlation(spark):
    a = spark.createDataFrame([(0, 1, 1.0), (0, 2, 4.0), (1, 2, 4.0)], "a long, b long, height double")
    assert abs(M.cophenetic_correlation(a, a.withColumn("height", F.col("height") * 2 + 1)) - 1) < 1e-12


def test_too_many_boxes_are_refused(spark):
    from linkage_engine.plans.scale import kept_blocks

    with pytest.raises(ValueError, match="512"):
        kept_blocks(spark.range(1), None, 513, METRICS["sqeuclidean"])


def test_the_rest_works_without_the_subpackage(tmp_path):
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "linkage_engine", tmp_path / "linkage_engine", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    (tmp_path / "linkage_engine" / "llm" / "__pycache__").mkdir(parents=True)  # what a deleted folder may leave
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); print(len(q), len(e.oracle_sql()), any(k.startswith('op') for k in q), 'pipeline' in q)"], cwd=tmp_path, capture_output=True, text=True, timeout=120)
    n, with_sql, ops, pipeline = said.stdout.split()
    assert int(n) > 190 and int(with_sql) > 170 and (ops, pipeline) == ("False", "False"), said.stderr
