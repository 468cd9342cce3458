"""Aggregations over trees, clusters and their inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def cluster_profile(pts: DataFrame, clusters: DataFrame) -> DataFrame:
    """(cluster, dim, size, lo, hi, total, centroid) of every cluster and dimension."""
    each = pts.join(clusters, "id").select("cluster", F.posexplode("features").alias("dim", "x"))
    sums = each.groupBy("cluster", "dim").agg(F.count(F.lit(1)).alias("size"), F.min("x").alias("lo"), F.max("x").alias("hi"), F.sum("x").alias("total"))
    return sums.withColumn("centroid", F.col("total") / F.col("size"))


def cluster_radius(pts: DataFrame, clusters: DataFrame) -> DataFrame:
    """(cluster, size, radius): the largest distance of a member to the centroid; points stay in rows of one dimension."""
    each = pts.join(clusters, "id").select("cluster", "id", F.posexplode("features").alias("dim", "x"))
    middle = each.groupBy("cluster", "dim").agg(F.avg("x").alias("c"))
    apart = each.join(middle, ["cluster", "dim"]).groupBy("cluster", "id").agg(F.sum((F.col("x") - F.col("c")) * (F.col("x") - F.col("c"))).alias("sq"))
    return apart.groupBy("cluster").agg(F.count(F.lit(1)).alias("size"), F.sqrt(F.max("sq")).alias("radius"))


def vertex_counts(edges: DataFrame, by: str) -> DataFrame:
    """(by, exact, approximate) number of vertices of each group of edges."""
    ends = edges.select(by, F.explode(F.array("u", "v")).alias("x"))
    return ends.groupBy(by).agg(F.count_distinct("x").alias("exact"), F.approx_count_distinct("x").alias("approximate"))


def round_cube(df: DataFrame, keys: list[str], measure: str) -> DataFrame:
    """Sums over every combination of the keys, with the grouping id."""
    return df.cube(*keys).agg(F.sum(measure).alias("total"), F.grouping_id().alias("level"))


def round_rollup(df: DataFrame, keys: list[str], measure: str) -> DataFrame:
    return df.rollup(*keys).agg(F.sum(measure).alias("total"), F.grouping_id().alias("level"))


def round_sets(df: DataFrame, sets: list[list[str]], keys: list[str], measure: str) -> DataFrame:
    """Sums over chosen combinations of the keys."""
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *(F.col(c) for c in keys)).agg(F.sum(measure).alias("total"))


def height_quantiles(tree: DataFrame, qs: list[float]) -> DataFrame:
    """(q, height): exact percentiles of the heights."""
    one = tree.agg(*(F.percentile("w", q).alias(f"q{i}") for i, q in enumerate(qs)))
    return one.select(F.explode(F.array(*(F.struct(F.lit(q).alias("q"), F.col(f"q{i}").alias("height")) for i, q in enumerate(qs)))).alias("r")).select("r.q", "r.height")


def members(clusters: DataFrame) -> DataFrame:
    """(cluster, members): sorted ids of each cluster."""
    return clusters.groupBy("cluster").agg(F.sort_array(F.collect_list("id")).alias("members"))


def conditional_counts(df: DataFrame, by: str, tests: dict) -> DataFrame:
    """How many rows of each group pass each test."""
    return df.groupBy(by).agg(*(F.count_if(test).alias(name) for name, test in tests.items()))


def height_histogram(tree: DataFrame, lo: float, hi: float, bins: int) -> DataFrame:
    """(bin, n) of the heights; 0 and bins + 1 lie outside."""
    return tree.select(F.width_bucket(F.col("w").cast("double"), F.lit(float(lo)), F.lit(float(hi)), F.lit(bins)).alias("bin")).groupBy("bin").agg(F.count(F.lit(1)).alias("n"))


def correlations(series: DataFrame, x: str, y: str, by: str) -> DataFrame:
    """Correlation, covariance and regression slope of two columns by group."""
    return series.groupBy(by).agg(F.corr(x, y).alias("corr"), F.covar_pop(x, y).alias("covar"), F.regr_slope(y, x).alias("slope"))


def distinct_points(pts: DataFrame) -> DataFrame:
    """(id, features, copies): equal features under their smallest id."""
    return pts.groupBy("features").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("copies")).select("id", "features", "copies")


def chaining_share(clusters: DataFrame) -> DataFrame:
    """(clusters, largest, points): how much of all points the largest cluster holds."""
    return clusters.groupBy("cluster").count().agg(F.count(F.lit(1)).alias("clusters"), F.max("count").alias("largest"), F.sum("count").alias("points"))
