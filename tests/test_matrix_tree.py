"""The kernel of matrix products against Prim's, alone and in the plans."""

import numpy as np
import pytest

from linkage_engine.api import single_linkage
from linkage_engine.functions import matrixtree
from linkage_engine.functions.kernels import kruskal, prim_bipartite, prim_complete, solve_block
from linkage_engine.functions.matrixtree import matrix_tree
from linkage_engine.functions.metrics import metric
from linkage_engine.plans import blocks

DIST = metric("sqeuclidean").kernel


def edges(found):
    return sorted(zip(*(x.tolist() for x in found)))


def sets():
    rng = np.random.default_rng(3)
    yield "even", rng.integers(0, 1_000_003, size=(10, 700)).astype(float)
    yield "groups", rng.integers(-4000, 4000, size=(10, 7))[:, np.arange(700) % 7] + rng.integers(-50, 51, size=(10, 700)).astype(float)
    yield "ties", rng.integers(0, 3, size=(7, 500)).astype(float)
    yield "far from zero", rng.normal(size=(12, 500)) + 1e6
    yield "one far", np.append(rng.normal(size=(9, 400)), np.full((9, 1), 1e9), axis=1)
    yield "copies", np.repeat(rng.normal(size=(8, 30)), 20, axis=1)


@pytest.mark.parametrize("tile", [8, 64, 1024])
def test_matrix_tree_is_the_tree(tile, monkeypatch):
    monkeypatch.setattr(matrixtree, "TILE", tile)
    monkeypatch.setattr(matrixtree, "NEAR", 4)
    rng, found = np.random.default_rng(4), []
    for name, x in sets():
        n = x.shape[1]
        ids, side = rng.permutation(4 * n)[:n], rng.integers(0, 2, n)
        tree = matrix_tree(ids, x, None, DIST)
        assert tree is None or edges(tree) == edges(prim_complete(ids, x, DIST)), name
        a, b = side == 0, side == 1
        between = matrix_tree(ids, x, side, DIST)
        assert between is None or edges(between) == edges(prim_bipartite(ids[a], x[:, a], ids[b], x[:, b], DIST)), name
        found += [name] * (tree is not None and between is not None)
    assert {"even", "groups", "far from zero"} <= set(found)


def test_what_is_left_open_is_seen_to_be(monkeypatch):
    """Too many pairs to be weighed again: nothing is returned, and the block is solved all the same."""
    monkeypatch.setattr(matrixtree, "AT_LEAST", 1)
    rng = np.random.default_rng(5)
    x = rng.integers(0, 2, size=(7, 300)).astype(float)
    ids = np.arange(300)
    assert matrix_tree(ids, x, None, DIST) is None
    assert matrix_tree(ids[:1], x[:, :1], None, DIST) is None and matrix_tree(ids, 0 * x, None, DIST) is None
    sides = {0: (ids[:120], x[:, :120]), 1: (ids[120:], x[:, 120:])}
    want = edges(prim_complete(ids, x, DIST))
    own = solve_block("complete", sides, DIST, "matrix")[0]
    assert edges(own) == edges(solve_block("complete", sides, DIST)[0])
    between = solve_block("bipartite", sides, DIST, "matrix")[0]
    assert edges(kruskal(*(np.concatenate(c) for c in zip(own, between)))) == want


def test_matrix_products_in_the_plan(spark, monkeypatch):
    monkeypatch.setattr(blocks, "MATRIX_POINTS", 8)
    pts = spark.range(200).selectExpr("id", "transform(sequence(1, 9), j -> cast((id * id * j + id * 11) % 97 as double)) as features")
    want = sorted(map(tuple, single_linkage(pts, splits=3, local="prim", allow_quadratic=True).mst.collect()))
    for options in ({"splits": 3}, {"splits": 1, "metric": "euclidean"}, {"splits": 4, "local": "matrix"}, {"splits": 3, "dedup": True}):
        assert sorted(map(tuple, single_linkage(pts, allow_quadratic=True, **options).mst.collect())) == want
    with pytest.raises(ValueError, match="products"):
        single_linkage(pts, metric="manhattan", local="matrix")


def test_hardness_solves_each_block_once(spark, monkeypatch):
    """Every block was solved for the loads and again for the tree."""
    from linkage_engine.catalogue import QUERIES

    monkeypatch.setattr(blocks, "block_loads", lambda *_: pytest.fail("blocks solved for their loads alone"))
    rows = {(r["kind"], r["d"]): r for r in QUERIES["hardness_by_kind"](spark, "/root/testdata/sf0.001").collect()}
    v = spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    assert set(rows) == {(k, d) for k in ("clustered", "uniform") for d in (5, 10)}
    assert {tuple(r)[2:] for r in rows.values()} == {(v, v * (v - 1) // 2, 6 * v - 21, v - 1)}
