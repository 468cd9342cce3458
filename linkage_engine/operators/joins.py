"""Joins that the methods and their users need."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.functions.metrics import dist_expr


def cross_split_pairs(split_pts: DataFrame, i: int, j: int, metric: str = "sqeuclidean") -> DataFrame:
    """(u, v, w) of all pairs between two splits: one bipartite block as an edge list."""
    a = split_pts.where(F.col("split") == i).select(F.col("id").alias("a"), F.col("features").alias("fa"))
    b = split_pts.where(F.col("split") == j).select(F.col("id").alias("b"), F.col("features").alias("fb"))
    return a.crossJoin(b).select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), dist_expr(F.col("fa"), F.col("fb"), metric).alias("w"))


def attach_points(edges: DataFrame, pts: DataFrame) -> DataFrame:
    """Edges with the features of both ends."""
    a = pts.select(F.col("id").alias("u"), F.col("features").alias("features_u"))
    b = pts.select(F.col("id").alias("v"), F.col("features").alias("features_v"))
    return edges.join(a, "u").join(b, "v")


def _ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("id"))


def touched_points(pts: DataFrame, edges: DataFrame) -> DataFrame:
    """Points that are an end of some edge."""
    return pts.join(_ends(edges), "id", "left_semi")


def isolated(pts: DataFrame, edges: DataFrame) -> DataFrame:
    """Points that are an end of no edge."""
    return pts.join(_ends(edges), "id", "left_anti")


def non_tree_edges(edges: DataFrame, tree: DataFrame) -> DataFrame:
    return edges.join(tree.select("u", "v"), ["u", "v"], "left_anti")


def tree_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(u, v, wa, wb, side) of edges that are not the same in both; side is 'a', 'b' or 'weight'."""
    x = a.select("u", "v", F.col("w").alias("wa"))
    y = b.select("u", "v", F.col("w").alias("wb"))
    side = F.when(F.col("wb").isNull(), "a").when(F.col("wa").isNull(), "b").otherwise("weight")
    return x.join(y, ["u", "v"], "full").where("not (wa <=> wb)").withColumn("side", side)


def label_points(pts: DataFrame, clusters: DataFrame) -> DataFrame:
    """Points with their cluster; a point without one is its own."""
    return pts.join(clusters, "id", "left").withColumn("cluster", F.coalesce("cluster", "id"))


def asof_label(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Left rows with the latest ``value`` of ``right`` at or before their time, by key.

    One sort of both sides together; on equal times the right row counts as earlier.
    """
    a = left.select("*", F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_value"))
    b = right.select(*(F.col(c) if c in (key, at) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.lit(0).alias("_side"), F.col(value).alias("_value"))
    w = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn(value, F.last("_value", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_value")


def interval_join(left: DataFrame, right: DataFrame, key: str, at_left: str, at_right: str, before: int, after: int) -> DataFrame:
    """Pairs with right time in [left - before, left + after], times in whole numbers: buckets, then the exact test."""
    width = max(before + after, 1)
    a = left.withColumn("_b", F.explode(F.sequence(F.floor((F.col(at_left) - before) / width), F.floor((F.col(at_left) + after) / width))))
    b = right.withColumn("_b", F.floor(F.col(at_right) / width))
    return a.join(b, [key, "_b"]).where(F.col(at_right).between(F.col(at_left) - before, F.col(at_left) + after)).drop("_b")


def star(tables: dict[str, DataFrame]) -> DataFrame:
    """Line items with order, customer, part, nation and region; adaptive execution broadcasts what is small."""
    li, o, c = tables["lineitem"], tables["orders"], tables["customer"]
    p, n, r = tables["part"], tables["nation"], tables["region"]
    return (
        li.join(o, li.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(p, li.l_partkey == p.p_partkey)
        .join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)
    )


def neighbours_lateral(pts: DataFrame, k: int) -> DataFrame:
    """(id, other, w): k nearest points of each, by a correlated lateral join."""
    a, b = pts.alias("a"), pts.select(F.col("id").alias("other"), F.col("features").alias("f2")).alias("b")
    w = dist_expr(F.col("a.features").outer(), F.col("f2"))
    near = b.where(F.col("other") != F.col("a.id").outer()).select("other", w.alias("w")).orderBy("w", "other").limit(k)
    return a.lateralJoin(near).select(F.col("a.id").alias("id"), "other", "w")
