"""Extending a tree by new points."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.functions.metrics import metric as find_metric
from linkage_engine.plans import blocks as B
from linkage_engine.plans import merge, splits


def new_splits(held: int, came: int, width: int, s: int, cores: int) -> int:
    """Splits of the new points: as large as the old ones, or as large as a task can take if that is more."""
    alike = -(-came // max(1, -(-held // s)))
    return max(1, min(alike, splits.plan_splits(came, width, cores).splits))


def extend_tree(tree: DataFrame, old: DataFrame, new: DataFrame, *, metric="sqeuclidean", s: int = 4, k: int = 2) -> DataFrame:
    """Exact tree of old and new points from the old tree.

    Only blocks that touch a new point are solved: the new points among themselves, and each
    old split against each new one.  New points are cut into splits of the size of the old ones, so a block
    has no more points when many arrive, but into no more splits than a task needs: each point goes to every split
    of the other side.  Ids must not occur on both sides.
    """
    spark = old.sparkSession
    m = find_metric(metric)
    held = old.agg(F.count(F.lit(1))).first()[0]
    came, width = new.agg(F.count(F.lit(1)), F.max(F.size("features")) if m.kind == "vector" else F.lit(16)).first()
    t = new_splits(held, came, width or 1, s, spark.sparkContext.defaultParallelism)
    fresh = splits.assign_splits(new.select("id", "features"), t).withColumn("split", F.col("split") + s)
    cut = splits.assign_splits(old.select("id", "features"), s).unionAll(fresh)
    crossed = [(i, j) for i in range(s + t) for j in range(max(i + 1, s), s + t)]
    rows = [(b, "bipartite", side, x[side]) for b, x in enumerate(crossed) for side in (0, 1)]
    rows += [(len(crossed) + i // 2, "complete", i % 2, s + i) for i in range(t)]
    n = len(crossed) + (t + 1) // 2
    table = spark.createDataFrame(rows, "block int, kind string, side int, split int")
    touched = B.solve_blocks(B.route_points(cut, table, n), m)
    kept = tree.select(F.lit(n).alias("block"), "u", "v", F.col("w").cast("double").alias("w"))
    return merge.merge_until_one(touched.unionAll(kept), n + 1, k)
