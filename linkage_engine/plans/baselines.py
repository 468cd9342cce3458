"""What the blocked method is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.functions.metrics import dist_expr
from linkage_engine.plans.boruvka import boruvka, mst_of_edges


def all_pairs(pts: DataFrame, metric: str = "sqeuclidean") -> DataFrame:
    """(u, v, w) of every pair: the edge list that the blocked method never makes."""
    a = pts.select(F.col("id").alias("u"), F.col("features").alias("fu"))
    b = pts.select(F.col("id").alias("v"), F.col("features").alias("fv"))
    return a.join(b, F.col("u") < F.col("v")).select("u", "v", dist_expr(F.col("fu"), F.col("fv"), metric).alias("w"))


def disk_rounds(pts: DataFrame, **options) -> DataFrame:
    """Blocked method, every step a finished job with its output on disk."""
    from linkage_engine.api import single_linkage

    return single_linkage(pts, materialize="disk", **options).mst


def memory_rounds(pts: DataFrame, **options) -> DataFrame:
    """Blocked method, every round kept in memory."""
    from linkage_engine.api import single_linkage

    return single_linkage(pts, materialize="memory", **options).mst


def serial_prim(pts: DataFrame, metric: str = "sqeuclidean") -> DataFrame:
    """One block in one task."""
    from linkage_engine.api import single_linkage

    return single_linkage(pts, metric=metric, splits=1).mst


def allpairs_kruskal(pts: DataFrame, metric: str = "sqeuclidean") -> DataFrame:
    """Every edge listed, one Kruskal pass over the sorted list."""
    return mst_of_edges(all_pairs(pts, metric), "kruskal")


def allpairs_boruvka(pts: DataFrame, metric: str = "sqeuclidean") -> DataFrame:
    """Every edge listed, DataFrame rounds over it."""
    return boruvka(all_pairs(pts, metric))


def merge_at_once(pts: DataFrame, **options) -> DataFrame:
    """Blocked method with a single merge of all block trees."""
    from linkage_engine.api import single_linkage

    return single_linkage(pts, k_merge="all", **options).mst
