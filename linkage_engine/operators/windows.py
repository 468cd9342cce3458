"""Window operators over edges, pairs, walks and events."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rank_edges(edges: DataFrame, by: str) -> DataFrame:
    """Ranks of the edges of each group in the total order."""
    w = Window.partitionBy(by).orderBy("w", "u", "v")
    tied = Window.partitionBy(by).orderBy("w")
    return edges.select(
        *dict.fromkeys((by, "u", "v", "w")), F.row_number().over(w).alias("place"), F.rank().over(tied).alias("tied_rank"), F.dense_rank().over(tied).alias("dense"),
        F.ntile(4).over(w).alias("quarter"), F.percent_rank().over(tied).alias("share"), F.cume_dist().over(tied).alias("cumulative"),
    )


def gaps(edges: DataFrame, by: str) -> DataFrame:
    """Each edge with the step from the height before it and to the one after it."""
    w = Window.partitionBy(by).orderBy("w", "u", "v")
    return edges.select(*dict.fromkeys((by, "u", "v", "w")), (F.col("w") - F.lag("w").over(w)).alias("below"), (F.lead("w").over(w) - F.col("w")).alias("above"))


def k_nearest(pairs: DataFrame, k: int) -> DataFrame:
    """(id, other, w, place) of the k nearest of each id."""
    w = Window.partitionBy("id").orderBy("w", "other")
    return pairs.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def walk_max(walked: DataFrame, frame: int) -> DataFrame:
    """Largest weight among each step of a walk and the ``frame`` steps before it.

    Steps have no gaps, so a weight is sent to each step whose frame holds it.
    """
    sent = walked.select(F.explode(F.sequence("step", F.col("step") + frame)).alias("step"), F.col("w").alias("x"))
    top = sent.groupBy("step").agg(F.max("x").alias("top"))
    return walked.join(top, "step").select("step", "vertex", "w", "top")


def moving_profile(events: DataFrame, key: str, seconds: str, span: int) -> DataFrame:
    """Events of the same key within ``span`` seconds up to each event."""
    w = Window.partitionBy(key).orderBy(seconds).rangeBetween(-span, 0)
    return events.withColumn("recent", F.count(F.lit(1)).over(w))


def first_last(events: DataFrame, key: str, order: list[str], value: str, n: int = 2) -> DataFrame:
    """First, last and n-th value of each key, on every row."""
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return events.select(key, *order, F.first(value).over(w).alias("first_value"), F.last(value).over(w).alias("last_value"), F.nth_value(value, n).over(w).alias("nth_value"))
