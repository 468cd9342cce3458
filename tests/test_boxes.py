"""The kernel over boxes against Prim's, alone and in the plans."""

import numpy as np
import pytest

from linkage_engine.api import single_linkage
from linkage_engine.functions.boxtree import box_tree
from linkage_engine.functions.kernels import kruskal, prim_complete, solve_block
from linkage_engine.functions.metrics import metric
from linkage_engine.plans import blocks, scale
from linkage_engine.plans.scale import linkage_below


def edges(found):
    return sorted(zip(*(x.tolist() for x in found)))


@pytest.mark.parametrize("name", ["sqeuclidean", "manhattan", "chebyshev", "minkowski:3"])
def test_box_tree_is_the_tree(name, monkeypatch):
    from linkage_engine.functions import boxtree

    rng, dist = np.random.default_rng(3), metric(name).kernel
    for n, d, width, most in ((1, 2, 9, 1 << 22), (2, 1, 3, 1 << 22), (17, 3, 2, 1 << 22), (40, 2, 5, 1 << 22), (70, 4, 9, 9), (300, 5, 40, 50)):
        monkeypatch.setattr(boxtree, "MOST_PAIRS", most)
        ids, x = rng.permutation(4 * n)[:n], rng.integers(0, width, size=(d, n)).astype(float)
        x[:, ::3] += 500
        want = edges(prim_complete(ids, x, dist))
        assert edges(box_tree(ids, x, dist)) == want
        for h in (0.0, 2.0, 30.0):
            assert edges(box_tree(ids, x, dist, h)) == [e for e in want if e[2] <= h]


def test_blocks_of_boxes_hold_the_tree_of_both_sides():
    rng, dist = np.random.default_rng(5), metric("sqeuclidean").kernel
    ids, x = np.arange(60), rng.integers(0, 20, size=(3, 60)).astype(float)
    sides = {0: (ids[:25], x[:, :25]), 1: (ids[25:], x[:, 25:])}
    assert edges(solve_block("bipartite", sides, dist, "box")[0]) == edges(prim_complete(ids, x, dist))
    assert edges(solve_block("complete", sides, dist, "box")[0]) == sorted(edges(prim_complete(*sides[0], dist)) + edges(prim_complete(*sides[1], dist)))
    assert edges(kruskal(*solve_block("bipartite", {1: sides[1]}, dist, "box")[0])) == []


def test_points_that_are_all_near_make_no_list_of_pairs(spark, monkeypatch):
    """Nearly all pairs lie below the height: a list of them was made before."""
    monkeypatch.setattr(scale, "grid_pairs", lambda *_: pytest.fail("a list of near pairs"))
    rng = np.random.default_rng(7)
    x = rng.integers(0, 50, size=(3, 400)).astype(float)
    pts = spark.createDataFrame([(i, x[:, i].tolist()) for i in range(400)], "id long, features array<double>")
    want = edges(prim_complete(np.arange(400), x, metric("sqeuclidean").kernel))
    for h in (9.0, 10_000.0):
        assert sorted(map(tuple, linkage_below(pts, h).collect())) == [e for e in want if e[2] <= h]


def test_boxes_in_the_plan(spark, monkeypatch):
    monkeypatch.setattr(blocks, "BOX_POINTS", 8)
    pts = spark.range(90).selectExpr("id", "array(cast(id * id % 37 as double), cast(id * 11 % 41 as double)) as features")
    want = sorted(map(tuple, single_linkage(pts, splits=3, local="prim", allow_quadratic=True).mst.collect()))
    for options in ({"splits": 3}, {"splits": 1}, {"splits": 4, "local": "box"}, {"splits": 3, "dedup": True}, {"splits": 4, "prune": "box"}):
        assert sorted(map(tuple, single_linkage(pts, allow_quadratic=True, **options).mst.collect())) == want
    with pytest.raises(ValueError, match="bound"):
        single_linkage(pts, metric="cosine", local="box")


def test_near_neighbours_are_not_measured_in_every_round(monkeypatch):
    """Rounds of Boruvka measured nearly all near pairs again, as often as there are rounds."""
    from linkage_engine.functions import boxtree

    rng, dist = np.random.default_rng(11), metric("sqeuclidean").kernel
    ids, x = np.arange(3000), rng.integers(0, 200, size=(4, 3000)).astype(float)
    pairs = []
    whole = boxtree._Round.measure
    monkeypatch.setattr(boxtree._Round, "measure", lambda self, p, q: pairs.append(len(p)) or whole(self, p, q))
    new = np.unique(x, axis=1)
    boxtree._Round(boxtree._Boxes(new), np.arange(new.shape[1]), dist, np.inf).run()
    one = sum(pairs)
    pairs.clear()
    assert edges(box_tree(ids, x, dist)) == edges(prim_complete(ids, x, dist))
    assert sum(pairs) < 3 * one


@pytest.mark.parametrize("most", [0, 4, 1 << 20])
def test_heights_at_which_much_is_near_are_left_to_the_rounds(monkeypatch, most):
    from linkage_engine.functions import boxtree

    monkeypatch.setattr(boxtree, "PER_LEAF", most)
    monkeypatch.setattr(boxtree, "MOST_PAIRS", 40)
    rng, dist = np.random.default_rng(12), metric("sqeuclidean").kernel
    ids = rng.permutation(900)
    x = np.where(np.arange(900) < 300, rng.normal(size=(3, 900)), rng.normal(size=(3, 900)) * 1e4)
    assert edges(box_tree(ids, x, dist)) == edges(prim_complete(ids, x, dist))
