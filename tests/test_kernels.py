import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from linkage_engine.functions import kernels as K
from linkage_engine.functions.metrics import METRICS, edit_distance, metric
from linkage_engine.plans.blocks import decode_block
from linkage_engine.plans.splits import block_count, choose_merge_factor, edge_budget, plan_splits, rounds

SQ = METRICS["sqeuclidean"].kernel


def tree(ids, points):
    x = np.array(points, dtype=float).reshape(len(ids), -1).T
    return sorted(zip(*(a.tolist() for a in K.prim_complete(np.array(ids), np.ascontiguousarray(x), SQ))))


GRID = [(i, j) for i in range(3) for j in range(3)]
HAND = {
    "toy": (range(5), [0, 1, 3, 7, 15], [(0, 1, 1), (1, 2, 4), (2, 3, 16), (3, 4, 64)]),
    "square": (range(4), [(0, 0), (1, 0), (0, 1), (1, 1)], [(0, 1, 1), (0, 2, 1), (1, 3, 1)]),
    "grid": (range(9), GRID, [(0, 1, 1), (0, 3, 1), (1, 2, 1), (1, 4, 1), (2, 5, 1), (3, 6, 1), (4, 7, 1), (5, 8, 1)]),
    "dup": ([10, 11, 12, 5], [(2, 2)] * 3 + [(4, 2)], [(5, 10, 4), (10, 11, 0), (10, 12, 0)]),
}


@pytest.mark.parametrize("name", HAND)
def test_hand_sized_trees(name):
    ids, points, expected = HAND[name]
    assert tree(list(ids), points) == expected


def test_star_of_a_one_point_side():
    right = np.array([(3, 4), (6, 8), (5, 12)], dtype=float).T
    u, v, w = K.prim_bipartite(np.array([0]), np.zeros((2, 1)), np.array([1, 2, 3]), right, SQ)
    assert sorted(zip(u, v, w)) == [(0, 1, 25), (0, 2, 100), (0, 3, 169)]


points = st.lists(st.tuples(st.integers(0, 3), st.integers(0, 3)), max_size=24)


@settings(max_examples=60, deadline=None)
@given(points, st.integers(0, 24), st.randoms())
def test_all_kernels_give_the_same_tree(pts, cut, rnd):
    ids = np.array(rnd.sample(range(-50, 1000), len(pts)), dtype=np.int64)
    x = np.array(pts, dtype=float).reshape(len(pts), 2).T.copy()
    whole = K.all_edges(ids, x, SQ)
    results = [sorted(zip(*(a.tolist() for a in r))) for r in (K.prim_complete(ids, x, SQ), K.kruskal(*whole), K.boruvka(*whole))]
    assert results[0] == results[1] == results[2]
    assert len(results[0]) == max(len(pts) - 1, 0)
    sides = (ids[:cut], x[:, :cut], ids[cut:], x[:, cut:])
    listed = K.cross_edges(*sides, SQ)
    two = [sorted(zip(*(a.tolist() for a in r))) for r in (K.prim_bipartite(*sides, SQ), K.kruskal(*listed), K.boruvka(*listed))]
    assert two[0] == two[1] == two[2]


@pytest.mark.parametrize("s,n", [(1, 1), (2, 2), (3, 5), (4, 8), (5, 13), (6, 18), (7, 25), (28, 392)])
def test_block_numbers(s, n):
    assert block_count(s) == n
    pairs, singles = set(), []
    for g in range(n):
        kind, members = decode_block(g, s)
        pairs.add(tuple(members)) if kind == "bipartite" else singles.extend(members)
    assert pairs == {(i, j) for i in range(s) for j in range(i + 1, s)}
    assert singles == list(range(s))


def test_closed_forms():
    assert [edge_budget(500, s) for s in (4, 8, 16)] == [1990, 3964, 7864]
    assert rounds(128, 2) == [128, 64, 32, 16, 8, 4, 2, 1]
    assert rounds(8, 4) == [8, 2, 1]
    p = plan_splits(100_000, 10, cores=8)
    assert p.blocks >= 8 and p.distances == 100_000 * 99_999 // 2
    assert choose_merge_factor(100_000, 8) in (2, 4, 8)


def test_metrics():
    a, b = np.array([1.0, 2.0, 3.0]), np.array([[2.0], [0.0], [7.0]])
    value = lambda m: float(metric(m).kernel(a, b)[0])
    assert value("sqeuclidean") == 21 and value("manhattan") == 7 and value("chebyshev") == 4
    assert value("minkowski:3") == 1 + 8 + 64
    assert abs(value("canberra") - (1 / 3 + 1 + 0.4)) < 1e-12
    assert abs(value("cosine") - (1 - 23 / np.sqrt(14 * 53))) < 1e-12
    assert 0 <= value("angular") <= 1 and 0 <= value("correlation") <= 2
    assert edit_distance("kitten", "sitting") == 3 and edit_distance("", "ab") == 2
    one = np.empty((1, 1), dtype=object)
    one[0, 0] = ("x", "y")
    assert METRICS["jaccard_ppm"].kernel([("x", "z")], one)[0] == 1_000_000 - 333_333
    one[0, 0] = 0b1011
    assert METRICS["hamming"].kernel([0b0001], one)[0] == 2


@pytest.mark.parametrize("finish", [K.kruskal, K.boruvka])
def test_a_forest_of_batches_holds_no_edge_list(finish):
    rng, seen = np.random.default_rng(2), []

    def counted(u, v, w):
        seen.append(len(u))
        return finish(u, v, w)

    ids, x = rng.permutation(900)[:300], rng.integers(0, 30, size=(3, 300)).astype(float)
    every = np.triu_indices(300, 1)
    w = ((x[:, every[0]] - x[:, every[1]]) ** 2).sum(axis=0)
    u, v = np.minimum(ids[every[0]], ids[every[1]]), np.maximum(ids[every[0]], ids[every[1]])
    forest = K.Forest(counted, most=2000)
    for a in range(0, len(u), 500):
        forest.add(u[a : a + 500], v[a : a + 500], w[a : a + 500])
    key = lambda e: sorted(zip(*(c.tolist() for c in e)))
    assert key(forest.settle()) == key(K.kruskal(u, v, w))
    assert max(seen) < 3000 and sum(seen) < len(u)
