"""Trees under SQL weights: pairs go where they are weighed, and functions of arrays are written out."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkage_engine.catalogue import QUERIES
from linkage_engine.functions.kernels import kruskal
from linkage_engine.functions.writtenout import written_out
from linkage_engine.plans import general

SF = "/root/testdata/sf0.001"
MANHATTAN = "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0L, (s, x) -> s + x)"


@pytest.mark.parametrize("name", ["mst_sql_metric", "mst_of_weight_fn"])
def test_heavy_pairs_do_not_reach_python(spark, name, monkeypatch):
    """Every pair did."""
    want = sorted(map(tuple, QUERIES[name](spark, SF).collect()))
    n, sent, whole = len(want) + 1, [], general.merge_round
    monkeypatch.setattr(general, "BOUNDED", 100, raising=False)
    monkeypatch.setattr(general, "SPLIT_POINTS", 100, raising=False)
    assert sorted(map(tuple, QUERIES[name](spark, SF).collect())) == want
    monkeypatch.setattr(general, "_thinned", lambda batches: batches)
    monkeypatch.setattr(general, "merge_round", lambda edges, *rest: whole(sent.append(edges) or edges, *rest))
    QUERIES[name](spark, SF)
    assert n - 1 <= sent[-1].count() < n * (n - 1) // 2 // 4


@pytest.mark.parametrize("weight", [MANHATTAN, "CASE WHEN a[0] = b[0] THEN null ELSE abs(a[0] - b[0]) DIV 4 END", "0", "sqrt(abs(a[0] - b[0]) - 3)"])
def test_ties_copies_and_weights_that_are_no_numbers(spark, weight, monkeypatch):
    monkeypatch.setattr(general, "BOUNDED", 1, raising=False)
    pts = spark.range(140).select((F.col("id") * 3).alias("id"), F.array(*(F.pmod(F.col("id") * F.col("id") * a, F.lit(11)) for a in (3, 5))).alias("features"))
    a, b = (pts.select(F.col("id").alias(i), F.col("features").alias(f)) for i, f in ("ua", "vb"))
    pairs = a.join(b, F.col("u") < F.col("v")).select("u", "v", F.expr(weight).cast("double").alias("w")).toPandas()
    u, v, w = kruskal(*(pairs[c].to_numpy() for c in "uvw"))
    got = sorted((r["u"], r["v"]) for r in general.tree_of_weights(pts, weight, 3).collect())
    if not np.isnan(pairs["w"]).any():
        assert got == sorted(zip(u, v))
    known = {(p, q): x for p, q, x in pairs.itertuples(index=False)}
    assert len(got) == 139 and sorted(str(float(known[e])) for e in got) == sorted(str(float(x)) for x in w)


@pytest.mark.parametrize("weight", [
    MANHATTAN, "array_max(zip_with(a, b, (x, y) -> abs(x - y)))", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x, s -> s / size(a)))",
    "aggregate(transform(A, x -> cast(x as double) * -x), 1D, (b, x) -> b - x) + b[0]",
])
def test_written_out_is_the_same(spark, weight):
    rows = spark.range(50).select(*(F.array(*(F.pmod(F.col("id") * F.col("id") * k, F.lit(17)) - 8 for k in ks)).alias(c) for c, ks in (("a", (1, 3, 5)), ("b", (2, 7, 4)))))
    text = written_out(spark, weight, 3)
    if "b[0]" not in weight:
        assert "->" not in text
    assert all(x == y and type(x) is type(y) for x, y in rows.select(F.expr(weight), F.expr(text)).collect())


def test_what_is_not_known_is_left(spark):
    for weight in ("levenshtein(a, b)", "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0, (s, x) -> s + x)", "size(array_intersect(a, b))", "rand()"):
        assert written_out(spark, weight, 3) == weight
