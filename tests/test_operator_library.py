import math

import pytest
from pyspark.sql import functions as F

from linkage_engine import sqlapi
from linkage_engine.api import single_linkage
from linkage_engine.functions.metrics import METRICS, dist_expr, metric
from linkage_engine.operators import aggregates as A
from linkage_engine.operators import joins as J
from linkage_engine.operators import points as P
from linkage_engine.plans import measures as M
from linkage_engine.plans import scale
from linkage_engine.plans.dendrogram import cut_max_gap
from linkage_engine.storage import discard, new_path, stash
from linkage_engine.streaming.streams import Progress, StreamedTree, stream_extend, write_stream


@pytest.fixture(scope="module")
def pts(spark):
    return spark.createDataFrame([(i, [float(i % 7), float(i * i % 11)]) for i in range(80)], "id long, features array<double>")


def test_rescale(pts):
    z = P.rescale(pts, "zscore", 2)
    for d in (0, 1):
        m, s = z.agg(F.avg(F.col("features")[d]), F.stddev_pop(F.col("features")[d])).first()
        assert abs(m) < 1e-9 and abs(s - 1) < 1e-9
    box = P.rescale(pts, "minmax", 2).agg(F.min(F.col("features")[1]), F.max(F.col("features")[1])).first()
    assert tuple(box) == (0.0, 1.0)
    sizes = {round(math.hypot(*r["features"]), 9) for r in P.rescale(pts, "unit", 2).collect()}
    assert sizes <= {0.0, 1.0}


@pytest.mark.parametrize("name", ["sqeuclidean", "manhattan", "chebyshev", "canberra", "cosine", "correlation", "angular"])
def test_expressions_equal_kernels(spark, name):
    import numpy as np

    a, b = [1.0, -2.0, 3.5], [0.5, 4.0, -1.0]
    row = spark.createDataFrame([(a, b)], "a array<double>, b array<double>")
    want = float(METRICS[name].kernel(np.array(a), np.array(b)[:, None])[0])
    assert row.select(dist_expr(F.col("a"), F.col("b"), name)).first()[0] == pytest.approx(want, abs=1e-12)
    assert metric(name).name == name


def test_asof_takes_the_latest_at_or_before(spark):
    left = spark.createDataFrame([("k", 5), ("k", 1), ("x", 9)], "k string, t int")
    right = spark.createDataFrame([("k", 2, "a"), ("k", 5, "b"), ("k", 6, "c")], "k string, t int, v string")
    assert {(r["k"], r["t"], r["v"]) for r in J.asof_label(left, right, "k", "t", "v").collect()} == {("k", 5, "b"), ("k", 1, None), ("x", 9, None)}


def test_approximate_tree_spans_and_is_close(pts):
    exact = single_linkage(pts, splits=2, allow_quadratic=True)
    rough = scale.approx_single_linkage(pts, k=6, tables=4)
    assert rough.count() == 79
    got = M.accuracy(rough, exact.mst).first()
    assert got["weight_ratio"] >= 1 and got["recall"] > 0.5
    assert A.chaining_share(cut_max_gap(exact.mst, pts)).first()["points"] == 80


def test_stash_and_discard(spark, pts):
    kept = stash(pts, "points")
    assert kept.count() == 80 and kept.schema == pts.schema
    discard(kept)
    with pytest.raises(Exception):
        spark.read.parquet(kept._stash_path).count()


def test_streamed_tree_repeats_a_batch_safely(spark, pts):
    root = new_path(spark, "stream")
    pts.where("id < 50").coalesce(1).write.parquet(f"{root}/in")
    pts.where("id >= 50").coalesce(1).write.mode("append").parquet(f"{root}/in")
    seen = Progress()
    spark.streams.addListener(seen)
    state = StreamedTree(spark, f"{root}/state", splits=2)
    stream = spark.readStream.schema("id long, features array<double>").option("maxFilesPerTrigger", 1).parquet(f"{root}/in")
    stream_extend(stream, state, f"{root}/checkpoint").awaitTermination()
    tree = lambda df: sorted((r["u"], r["v"], r["w"]) for r in df.collect())
    want = tree(single_linkage(pts, splits=3, allow_quadratic=True).mst)
    assert tree(state.latest()) == want
    state.apply(pts.where("id >= 50"), 1)
    assert tree(state.latest()) == want
    write_stream(spark.readStream.schema("id long, features array<double>").parquet(f"{root}/in"), f"{root}/out", f"{root}/checkpoint2").awaitTermination()
    assert spark.read.parquet(f"{root}/out").count() == 80
    spark.streams.removeListener(seen)


def test_ancestors_climb_to_the_root(spark, pts):
    few = pts.where("id < 12")
    r = single_linkage(few, splits=2, allow_quadratic=True)
    merges = r.dendrogram().orderBy("step").collect()
    stash(r.dendrogram(), "dendrogram").createOrReplaceTempView("few_merges")
    for vertex in (0, 7):
        name, want = vertex, []
        for m in merges:
            if name in (m["left"], m["right"]):
                want.append(m["step"])
                name = m["left"]
        assert sorted(x["step"] for x in sqlapi.ancestors(spark, "few_merges", vertex).collect()) == want
