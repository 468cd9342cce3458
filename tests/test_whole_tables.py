"""Queries of whole tables against brute force; ids and texts go beyond the slices that were once read."""

import datetime as dt
import random

import pytest

from linkage_engine import workloads as W

EVENTS = list(range(590, 625))


@pytest.fixture(scope="module")
def sf(spark, tmp_path_factory):
    rnd = random.Random(3)
    root = str(tmp_path_factory.mktemp("whole"))
    put = lambda name, rows, schema: spark.createDataFrame(rows, schema).write.parquet(f"{root}/{name}.parquet")
    put("events", [(i, dt.datetime(2024, 1, 1) + dt.timedelta(minutes=i), i % 4, ("cart", "click", "purchase", "refund", "view")[i % 5]) for i in EVENTS], "event_id long, ts timestamp_ntz, user_id long, event_type string")
    put("embeddings", [(i, [rnd.random() * 2 - 1 for _ in range(10)], i % 3) for i in range(90)], "vec_id long, embedding array<double>, label int")
    day = dt.date(1995, 1, 1)
    put("lineitem", [(i // 2, i % 2, i % 7, i % 5, float(rnd.randrange(1, 50)), rnd.random() * 9e4, 0.05, 0.02, day + dt.timedelta(days=rnd.randrange(900))) for i in range(420)], "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_shipdate date")
    put("orders", [(i, i % 9, rnd.random() * 3e5, day) for i in range(210)], "o_orderkey long, o_custkey long, o_totalprice double, o_orderdate date")
    put("part", [(i, i + 1, 900.0 + i) for i in range(7)], "p_partkey long, p_size int, p_retailprice double")
    same = " ".join(f"w{i}" for i in range(150))
    tail = lambda: " ".join(rnd.choice(["one", "two", "drei", "käse", "é"]) for _ in range(12))
    texts = [(i, f"{same} {tail()}") for i in range(195, 210)] + [(300, ""), (301, None)]
    put("documents", texts, "doc_id long, text string")
    put("pages", [(i, t) for i, t in texts[:12]], "page_id long, html string")
    return root


def brute(points, weight):
    """Edges of the tree under (w, u, v)."""
    ids = sorted(points)
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    out = set()
    for w, u, v in sorted((weight(points[u], points[v]), u, v) for k, u in enumerate(ids) for v in ids[k + 1 :]):
        a, b = find(u), find(v)
        if a != b:
            up[b] = a
            out.add((u, v, w))
    return out


def squares(a, b):
    return sum((x - y) ** 2 for x, y in zip(a, b))


def jaccard(a, b):
    a, b = set(a.split(" ")), set(b.split(" "))
    return 1_000_000 - 1_000_000 * len(a & b) // len(a | b)


def levenshtein(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row = row, [i]
        for j, y in enumerate(b, 1):
            row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
    return row[-1]


def run(spark, sf, name):
    import __spark_entry__ as e

    return e.queries()[name](spark, sf)


def tree(spark, sf, name):
    return {(r["u"], r["v"], r["w"]) for r in run(spark, sf, name).collect()}


def points(df):
    return {r["id"]: list(r["features"]) for r in df.collect()}


POINTS = {
    "mst_clustered_d5": lambda s, d: W.clustered(s, d, 5), "mst_uniform_d10": lambda s, d: W.uniform(s, d, 10),
    "mst_lineitem_d5": lambda s, d: W.lineitem_points(s, d, 5), "mst_lineitem_d10": lambda s, d: W.lineitem_points(s, d, 10),
    "mst_large_uniform": lambda s, d: W.large_set(s, d, "uniform", 5), "mst_large_clustered": lambda s, d: W.large_set(s, d, "clustered", 5),
}


@pytest.mark.parametrize("name", POINTS)
def test_points(spark, sf, name):
    pts = points(POINTS[name](spark, sf))
    assert sorted(pts) == (EVENTS if "ed_d5" in name or "m_d10" in name and "item" not in name else list(range(420)))
    assert tree(spark, sf, name) == brute(pts, squares)


def test_below_a_height(spark, sf):
    want = {e for e in brute(points(W.clustered(spark, sf, 5)), squares) if e[2] <= 4000}
    assert tree(spark, sf, "max_height_linkage") == want


@pytest.mark.parametrize("name,table,weight", [("mst_documents_levenshtein", "documents", levenshtein), ("mst_documents_jaccard", "documents", jaccard), ("mst_pages_jaccard", "pages", jaccard)])
def test_texts(spark, sf, name, table, weight):
    texts = {r[0]: r[1] for r in spark.read.parquet(f"{sf}/{table}.parquet").collect() if r[1] is not None}
    assert tree(spark, sf, name) == brute(texts, weight)


def vectors(spark, sf):
    return points(W.embeddings(spark, sf, 5))


def test_streams_take_every_event(spark, sf):
    assert tree(spark, sf, "stream_extend_available_now") == brute(points(W.uniform(spark, sf, 5)), squares)
    assert sorted(r["id"] for r in run(spark, sf, "stream_assign").collect()) == EVENTS


def test_functions_take_every_vector(spark, sf):
    pts = vectors(spark, sf)
    pairs = {(u, v, squares(pts[u], pts[v])) for u in pts for v in pts if u < v}
    assert tree(spark, sf, "udf_distance") == pairs
    assert {(r["u"], r["v"], r["scaled"] // 100_000) for r in run(spark, sf, "distance_sqeuclidean").collect()} == pairs
    assert tree(spark, sf, "udaf_tree") == brute(pts, squares)
    assert max(r["size"] for r in run(spark, sf, "ancestors").collect()) == len(pts)


def test_groups_are_all_returned(spark, sf):
    pts = vectors(spark, sf)
    want = {(str(k), *e) for k in range(5) for e in brute({i: p for i, p in pts.items() if i % 5 == k}, squares)}
    assert {(r["part"], r["u"], r["v"], r["w"]) for r in run(spark, sf, "grouped_prim").collect()} == want
    assert run(spark, sf, "cogrouped_prim").first()["edges"] == 7 * len(pts) - 28


@pytest.mark.parametrize("name", ["cut_count_seeds", "cut_max_gap"])
def test_cuts_take_every_event(spark, sf, name):
    assert {r["id"]: r["cluster"] for r in run(spark, sf, name).collect()} == {i: 590 + i % 10 for i in EVENTS}


def test_usage_takes_every_event(spark, sf):
    kinds = ("cart", "click", "purchase", "refund", "view")
    got = {r["user_id"]: [r[f"{k}_n"] for k in kinds] for r in run(spark, sf, "sparse_vectors").collect()}
    assert got == {u: [sum(i % 4 == u and i % 5 == k for i in EVENTS) for k in range(5)] for u in range(4)}
