"""Pairs below a height: metrics that do not bound coordinates are refused, not cut."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkage_engine.api import single_linkage
from linkage_engine.functions import metrics
from linkage_engine.functions.metrics import edit_distance
from linkage_engine.plans import dendrogram as D
from linkage_engine.plans.scale import linkage_below
from linkage_engine.plans.splits import choose_merge_factor, merge_fits, ranked
from linkage_engine.workloads import event_types


@pytest.mark.parametrize("metric", ["cosine", "angular", "correlation", "canberra"])
def test_metrics_without_a_box_are_refused(spark, metric):
    pts = spark.createDataFrame([(0, [1.0, 0.0]), (1, [5.0, 0.0])], "id long, features array<double>")
    with pytest.raises(ValueError):
        linkage_below(pts, 0.1, metric)
    with pytest.raises(ValueError, match="bound"):
        single_linkage(pts, metric=metric, max_height=0.1)


def test_others_are_exact(spark):
    pts = spark.createDataFrame([(0, [1.0, 0.0]), (1, [1.5, 0.0]), (2, [9.0, 0.0])], "id long, features array<double>")
    for metric in ("sqeuclidean", "euclidean", "manhattan", "chebyshev", "minkowski:3"):
        assert [(r["u"], r["v"]) for r in linkage_below(pts, 0.6, metric).collect()] == [(0, 1)]


def _square(a, b):
    return sum((x - y) ** 2 for x, y in zip(a, b))


DISTANCE = {
    "sqeuclidean": _square, "euclidean": lambda a, b: _square(a, b) ** 0.5, "manhattan": lambda a, b: sum(abs(x - y) for x, y in zip(a, b)),
    "chebyshev": lambda a, b: max(abs(x - y) for x, y in zip(a, b)), "minkowski:3": lambda a, b: sum(abs(x - y) ** 3 for x, y in zip(a, b)) ** (1 / 3),
}


@pytest.mark.parametrize("metric", DISTANCE)
def test_weights_and_distances_are_those_of_the_whole_tree(spark, metric):
    rnd = random.Random(8)
    data = [(i, [float(rnd.randrange(12)), float(rnd.randrange(12))]) for i in range(40)] + [(90, [1e8, -1e8]), (91, [1e8, -1e8])]
    pts = spark.createDataFrame(data, "id long, features array<double>")
    full = single_linkage(pts, metric=metric, splits=3, allow_quadratic=True)
    for h in (0, 1, 2.5):
        some = single_linkage(pts, metric=metric, max_height=h)
        near = lambda r: {(e["u"], e["v"], round(e["w"], 9)) for e in r.distances.collect() if e["w"] <= h + 1e-9}
        assert near(some) == near(full) and some.distances.count() == len(near(full))
        kept = {(e["u"], e["v"]) for e in some.mst.collect()}
        assert {(e["u"], e["v"], e["w"]) for e in full.mst.collect() if (e["u"], e["v"]) in kept} == {(e["u"], e["v"], e["w"]) for e in some.mst.collect()}
        assert all(abs(DISTANCE[metric](dict(data)[e["u"]], dict(data)[e["v"]]) - e["w"]) < 1e-6 for e in some.distances.collect())


@pytest.mark.parametrize("option", [{"splits": 3}, {"dedup": True}, {"prune": "box"}, {"measure": True}])
def test_options_that_a_height_does_not_take(spark, option):
    pts = spark.createDataFrame([(0, [1.0])], "id long, features array<double>")
    with pytest.raises(ValueError, match="does not take"):
        single_linkage(pts, max_height=1, **option)
    with pytest.raises(ValueError, match="0 or more"):
        single_linkage(pts, max_height=-1)


def test_edit_distance():
    rnd = random.Random(2)
    for _ in range(400):
        a, b = ("".join(rnd.choices("ab\u00e9\U0001f600 ", k=rnd.randrange(0, 70))) for _ in range(2))
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row = row, [i]
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        assert edit_distance(a, b) == row[-1]


@pytest.mark.parametrize("side", [1, 60, 1 << 20])
def test_edit_distances_side_by_side(monkeypatch, side):
    monkeypatch.setattr(metrics, "SIDE_BY_SIDE", side)
    rnd = random.Random(4)
    text = lambda: "".join(rnd.choices("ab\u00e9 ", k=rnd.randrange(0, 40)))
    for _ in range(60):
        x, others = text(), [text() for _ in range(rnd.randrange(0, 12))]
        assert metrics.edit_distances(x, others).tolist() == [edit_distance(x, y) for y in others]
        many = np.empty((1, len(others)), dtype=object)
        many[0, :] = others
        known = np.array([rnd.randrange(60) for _ in others], dtype=float)
        got, want = metrics.METRICS["levenshtein"].kernel((x,), many, known), metrics.METRICS["levenshtein"].kernel((x,), many)
        assert all(g == w or (np.isinf(g) and w > k) for g, w, k in zip(got, want, known))


def test_jaccard_skips_only_what_is_ruled_out():
    rnd = random.Random(4)
    for _ in range(100):
        sets = [frozenset(rnd.sample(range(30), rnd.randrange(0, 20))) for _ in range(9)]
        many = np.empty((1, 8), dtype=object)
        many[0, :] = sets[1:]
        known = np.array([rnd.randrange(1_000_001) for _ in range(8)], dtype=float)
        got, want = metrics.METRICS["jaccard_ppm"].kernel((sets[0],), many, known), metrics.METRICS["jaccard_ppm"].kernel((sets[0],), many)
        assert all(g == w or (np.isinf(g) and w > k) for g, w, k in zip(got, want, known))


def test_merge_factor_is_chosen_for_the_points_there_are(spark):
    pts = spark.range(3000).select("id", F.array(F.col("id").cast("double")).alias("features"))
    r = single_linkage(pts, splits=8, allow_quadratic=True, k_merge=None, cores=8)
    assert r.k_merge == choose_merge_factor(3000, 8, 8)
    assert choose_merge_factor(100_000, 8) != choose_merge_factor(0, 8)


def test_trees_that_no_task_holds(spark):
    assert merge_fits(100_000) and not merge_fits(100_000_000)
    pts = spark.range(60).select("id", F.array(((F.col("id") * 37) % 61).cast("double")).alias("features"))
    want = sorted(map(tuple, single_linkage(pts, splits=4, allow_quadratic=True).mst.collect()))
    for other in ({"merge_kernel": "dataframe"}, {"metric": "sql:pow(a[0] - b[0], 2)"}):
        assert sorted(map(tuple, single_linkage(pts, splits=4, allow_quadratic=True, **other).mst.collect())) == want


def test_unknown_metric(spark):
    pts = spark.createDataFrame([(0, [1.0])], "id long, features array<double>")
    with pytest.raises(ValueError, match="unknown metric"):
        single_linkage(pts, metric="nosuch")


def test_ranks_and_gaps_over_partitions(spark):
    rnd = random.Random(1)
    data = [(i, i + 1, float(rnd.randrange(1, 500))) for i in range(300)]
    tree = spark.createDataFrame(data, "u long, v long, w double").repartition(7)
    w = sorted((x[2], x[0], x[1]) for x in data)
    got = {(r["w"], r["u"], r["v"]): r["_rank"] for r in ranked(tree, [F.col("w"), F.col("u"), F.col("v")]).collect()}
    assert got == {x: k for k, x in enumerate(w)}
    ratio, k = max((w[k][0] / w[k - 1][0], k) for k in range(150, 300))
    assert tuple(D.largest_gap(tree).first()) == (w[k - 1][0], w[k][0])


def test_too_many_event_types(spark):
    events = spark.range(30).select(F.col("id").alias("user_id"), F.col("id").cast("string").alias("event_type"))
    assert len(event_types(events)) == 30
    with pytest.raises(ValueError):
        event_types(events, 29)
