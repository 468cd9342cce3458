"""Trees of word sets by an index of their words."""

import numpy as np
import pytest

import __spark_entry__ as e
from linkage_engine.functions import setindex
from linkage_engine.functions.kernels import kruskal, prim_bipartite, prim_complete, solve_block
from linkage_engine.functions.metrics import METRICS


@pytest.mark.parametrize("rows", [0, 3, 1024])
def test_index_has_the_weights_of_the_sets(rows, monkeypatch):
    monkeypatch.setattr(setindex, "ROWS", rows)
    rng, plain = np.random.default_rng(1), METRICS["jaccard_ppm"].kernel
    sets = [rng.permutation(400)[: rng.integers(0, 300)] if k % 3 else rng.permutation(12)[: rng.integers(0, 6)] for k in range(60)]
    ids, side = rng.permutation(90)[:60], np.arange(60) % 2
    sides, dist = setindex.indexed(ids, side, np.array([len(x) for x in sets]), [np.concatenate(sets[:20]), np.concatenate(sets[20:])])
    held = np.empty((1, 60), dtype=object)
    held[0, :] = [frozenset(x.tolist()) for x in sets]
    a, b = ((ids[side == k], held[:, side == k]) for k in (0, 1))
    edges = lambda found: set(zip(*(x.tolist() for x in found)))
    assert edges(prim_bipartite(*sides[0], *sides[1], dist)) == edges(prim_bipartite(*a, *b, plain))
    assert edges(solve_block("bipartite", sides, dist, "kruskal")[0]) == edges(kruskal(*solve_block("bipartite", {0: a, 1: b}, plain, "kruskal")[0]))
    assert edges(prim_complete(*sides[1], dist)) == edges(prim_complete(*b, plain))


@pytest.mark.parametrize("sets", [[[], []], [[1], []], [[1, 2], [3]], [[1, 2], [2, 1]]])
def test_empty_and_equal_sets(sets):
    sides, dist = setindex.indexed(np.array([5, 9]), np.zeros(2, int), np.array([len(x) for x in sets]), [np.array(sum(sets, []), np.int64)])
    a, b = map(set, sets)
    assert dist(np.array([0]), np.array([[1]])).tolist() == [1_000_000 - (1_000_000 * len(a & b) // len(a | b) if a | b else 1_000_000)]


def test_blocks_get_numbers_and_not_words(spark, monkeypatch):
    """Sets of words were Python objects, some 90 bytes a word, of all pages of a block."""
    import duckdb

    from linkage_engine.plans import blocks

    sent = []
    whole = blocks.route_points
    monkeypatch.setattr(blocks, "route_points", lambda pts, *rest: whole(sent.append(dict(pts.dtypes)["features"]) or pts, *rest))
    sf = "/root/testdata/sf0.001"
    got = {tuple(r) for r in e.queries()["mst_pages_jaccard"](spark, sf).select("u", "v", "w").collect()}
    con = duckdb.connect()
    con.execute(f"create view pages as select * from '{sf}/pages.parquet'")
    assert got == set(con.execute(e.oracle_sql()["mst_pages_jaccard"]).fetchall())
    assert sent == ["array<bigint>"]


def test_numbers_differ_where_words_do(spark, monkeypatch):
    from pyspark.sql import functions as F

    from linkage_engine.plans import blocks

    pts = spark.createDataFrame([(1, ["a", "b", None]), (2, ["b", "c", "b"]), (3, [])], "id long, features array<string>")
    whole, seeds = F.xxhash64, []
    monkeypatch.setattr(blocks.F, "xxhash64", lambda w, k: F.length(w).cast("long") if not seeds.append(1) and len(seeds) < 2 else whole(w, k))
    sets = {r["id"]: set(r["features"]) for r in blocks.numbered_sets(pts).collect()}
    assert [len(sets[k]) for k in (1, 2, 3)] == [3, 2, 0] and len(sets[1] & sets[2]) == 1
