"""Clustered and uniform points by whole-number arithmetic: the same in every engine.

Coordinate j of a uniform point is a quadratic residue of its id; a clustered point is a seed
vector with a small uniform offset.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkage_engine.operators.points import quantise

#: Modulus and multipliers of the arithmetic uniform points.
P = 1000003
A = [7919, 710375, 442750, 126732, 587699, 974422, 424670, 951644, 46228, 78434]
B = [130537, 968463, 857252, 875374, 768618, 353034, 786870, 861009, 341045, 194654]


def uniform_features(key: Column, dims: int) -> Column:
    square = F.pmod(key * key, F.lit(P))
    return F.array(*(F.pmod(square * F.lit(A[j]) + key * F.lit(B[j]), F.lit(P)).cast("long") for j in range(dims)))


def uniform_points(ids: DataFrame, dims: int) -> DataFrame:
    """(id, features) of a table with a column ``id`` below two million."""
    return ids.select("id", uniform_features(F.col("id"), dims).alias("features"))


def clustered_points(ids: DataFrame, seeds: DataFrame, dims: int, n_seeds: int = 10) -> DataFrame:
    """(id, features) around the first ``n_seeds`` vectors of ``seeds`` (vec_id, embedding)."""
    few = seeds.where(F.col("vec_id") < n_seeds).select(F.col("vec_id").alias("_s"), F.slice("embedding", 1, dims).alias("_e"))
    joined = ids.withColumn("_s", F.pmod(F.col("id"), F.lit(n_seeds))).join(F.broadcast(few), "_s")
    return joined.select("id", F.zip_with("_e", uniform_features(F.col("id"), dims), lambda e, x: quantise(e, 4000) + F.pmod(x, F.lit(101)) - 50).alias("features"))


def synth_points(spark: SparkSession, n: int, dims: int, kind: str = "uniform", seeds: DataFrame | None = None) -> DataFrame:
    """``n`` points of a kind, without any table but the seeds of the clustered kind."""
    ids = spark.range(n)
    return uniform_points(ids, dims) if kind == "uniform" else clustered_points(ids, seeds, dims)
