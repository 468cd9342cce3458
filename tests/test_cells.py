"""Trees by cells: the same edges as any other plan, with no side solved twice."""

import numpy as np
import pytest

from linkage_engine.api import single_linkage
from linkage_engine.functions import boxtree
from linkage_engine.functions.boxtree import box_tree, cross_tree
from linkage_engine.functions.kernels import boruvka, prim_complete
from linkage_engine.functions.metrics import METRICS
from linkage_engine.plans import blocks, cells


def points(kind, n, dims):
    rng = np.random.default_rng(7)
    x = {"far": rng.integers(-20, 20, (dims, n)) + 5000 * (np.arange(n) % 4), "grid": rng.integers(0, 6, (dims, n)), "even": rng.integers(0, 1000, (dims, n)), "one": np.zeros((dims, n), np.int64)}[kind]
    return rng.permutation(3 * n)[:n].astype(np.int64), x.astype(float)


@pytest.mark.parametrize("kind", ["far", "grid", "even", "one"])
@pytest.mark.parametrize("metric", ["sqeuclidean", "manhattan", "chebyshev"])
def test_between_two_sides(kind, metric):
    dist = METRICS[metric].kernel
    ids, x = points(kind, 400, 3)
    for side in ((x[0] > np.median(x[0])).astype(int), ids % 2, np.zeros(400, int)):
        own = [np.concatenate(c) for c in zip(*(box_tree(ids[side == k], x[:, side == k], dist) for k in (0, 1)))]
        both = [np.concatenate(c) for c in zip(own, cross_tree(ids, x, side, *own, dist))]
        assert set(zip(*boruvka(*both))) == set(zip(*prim_complete(ids, x, dist)))


@pytest.mark.parametrize("kind", ["far", "grid", "even", "one"])
def test_tree_of_cells(spark, kind, monkeypatch):
    monkeypatch.setattr(blocks, "BOX_POINTS", 64)
    ids, x = points(kind, 600, 3)
    pts = spark.createDataFrame([(int(i), f) for i, f in zip(ids, x.T.tolist())], "id long, features array<double>")
    got = {(r["u"], r["v"], r["w"]) for r in single_linkage(pts, prune="cells").mst.collect()}
    assert got == set(zip(*prim_complete(ids, x, METRICS["sqeuclidean"].kernel)))


def test_few_points(spark):
    for n in (0, 1, 2):
        pts = spark.createDataFrame([(i, [1.0, float(i)]) for i in range(n)], "id long, features array<double>")
        assert single_linkage(pts, prune="cells").mst.count() == max(0, n - 1)


def test_far_sides_are_hardly_measured(monkeypatch):
    """One edge between two clusters; solving both anew took all their near pairs."""
    ids, x = points("far", 4000, 3)
    side = (np.arange(4000) % 4 > 1).astype(int)
    dist = METRICS["sqeuclidean"].kernel
    own = [np.concatenate(c) for c in zip(*(box_tree(ids[side == k], x[:, side == k], dist) for k in (0, 1)))]
    pairs = []
    whole = boxtree._Round.measure
    monkeypatch.setattr(boxtree._Round, "measure", lambda self, p, q: pairs.append(len(p)) or whole(self, p, q))
    assert len(cross_tree(ids, x, side, *own, dist)[0]) == 1
    crossed = sum(pairs)
    pairs.clear()
    box_tree(ids, x, dist)
    assert 10 * crossed < sum(pairs)


def test_more_parts_than_splits(spark, monkeypatch):
    monkeypatch.setattr(blocks, "BOX_POINTS", 64)
    x = np.array([(1000 * i, 1000 * j) for i in range(30) for j in range(30)], float).T
    assert len(cells._parts([(3 * i, 3 * j) for i in range(30) for j in range(30)])) > cells.MOST_BOXES
    pts = spark.createDataFrame(list(enumerate(x.T.tolist())), "id long, features array<double>")
    got = {(r["u"], r["v"], r["w"]) for r in single_linkage(pts, prune="cells").mst.collect()}
    assert got == set(zip(*prim_complete(np.arange(900), x, METRICS["sqeuclidean"].kernel)))
