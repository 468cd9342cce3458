"""The engine in SQL and as functions: UDFs, table functions, aggregates, hierarchy queries."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkage_engine.functions.kernels import boruvka, kruskal, prim_bipartite, prim_complete
from linkage_engine.functions.metrics import metric as find_metric
from linkage_engine.plans.splits import block_count


def distance_udf(name: str):
    """Arrow twin of the distance expression: (array, array) -> double."""
    m = find_metric(name)

    @F.arrow_udf("double")
    def dist(a: pa.Array, b: pa.Array) -> pa.Array:
        out = [None if x is None or y is None else float(m.kernel(np.asarray(x, float), np.asarray(y, float)[:, None])[0]) for x, y in zip(a.to_pylist(), b.to_pylist())]
        return pa.array(out, pa.float64())

    return dist


class BlockPairs:
    """Rows (block, first, second) of the bipartite blocks of s splits."""

    def eval(self, s: int):
        g = 0
        for i in range(s):
            for j in range(i + 1, s):
                yield g, i, j
                g += 1


class LinkagePerPartition:
    """Tree of each partition of a table argument with id and features: (part, u, v, w)."""

    def __init__(self):
        self.ids, self.points, self.part = [], [], None

    def eval(self, row):
        self.part = row["part"]
        self.ids.append(row["id"])
        self.points.append(row["features"])

    def terminate(self):
        if len(self.ids) > 1:
            x = np.ascontiguousarray(np.array(self.points, dtype=float).T)
            for u, v, w in zip(*prim_complete(np.array(self.ids), x, find_metric("sqeuclidean").kernel)):
                yield self.part, int(u), int(v), float(w)


def register(spark: SparkSession) -> None:
    """Names for SQL: block_count, distance functions, block_pairs and linkage_per_partition."""
    for name in ("sqeuclidean", "manhattan", "chebyshev"):
        spark.udf.register(f"dist_{name}", distance_udf(name))

    @F.arrow_udf("long")
    def blocks(s: pa.Array) -> pa.Array:
        return pa.array([block_count(x) if x is not None else None for x in s.to_pylist()], pa.int64())

    spark.udf.register("block_count", blocks)
    spark.udtf.register("block_pairs", F.udtf(BlockPairs, returnType="block int, first int, second int"))
    spark.udtf.register("linkage_per_partition", F.udtf(LinkagePerPartition, returnType="part string, u long, v long, w double"))


def prim_grouped(pts: DataFrame, part: str) -> DataFrame:
    """(part, u, v, w): one tree for each value of ``part``, one task each."""

    def solve(table: pa.Table) -> pa.Table:
        x = np.ascontiguousarray(np.array(table["features"].to_pylist(), dtype=float).T)
        u, v, w = prim_complete(table["id"].to_numpy(), x, find_metric("sqeuclidean").kernel)
        return pa.table({"part": pa.array([table[part][0].as_py()] * len(u), pa.string()), "u": u, "v": v, "w": w})

    return pts.groupBy(part).applyInArrow(solve, "part string, u long, v long, w double")


def prim_cogrouped(left: DataFrame, right: DataFrame, part: str) -> DataFrame:
    """(u, v, w): bipartite tree of the two sides of each ``part``."""

    def solve(a: pa.Table, b: pa.Table) -> pa.Table:
        side = lambda t: (t["id"].to_numpy(), np.ascontiguousarray(np.array(t["features"].to_pylist(), dtype=float).T))
        u, v, w = prim_bipartite(*side(a), *side(b), find_metric("sqeuclidean").kernel) if a.num_rows and b.num_rows else boruvka(*(np.zeros(0, np.int64),) * 2, np.zeros(0))
        return pa.table({"u": u, "v": v, "w": w})

    left, right = (x.select(F.col(part).alias("_part"), F.col("id").alias("id"), F.col("features").cast("array<double>").alias("features")) for x in (left, right))
    return left.groupBy("_part").cogroup(right.groupBy("_part")).applyInArrow(solve, "u long, v long, w double")


def mst_agg(u: str, v: str, w: str) -> Column:
    """Aggregate: the forest of the edges of a group, as an array of (u, v, w)."""

    @F.pandas_udf("array<struct<u:long,v:long,w:double>>")
    def forest(u: pd.Series, v: pd.Series, w: pd.Series) -> list:
        a, b, c = kruskal(u.to_numpy(np.int64), v.to_numpy(np.int64), w.to_numpy(float))
        return [{"u": int(x), "v": int(y), "w": float(z)} for x, y, z in zip(a, b, c)]

    return forest(u, v, w)


def ancestors(spark: SparkSession, dendrogram_view: str, vertex: int) -> DataFrame:
    """(step, height, size) of the merges above a vertex, at any depth.

    A merge keeps the name of its left side, so one pass over the merges in order, whose state is the name of the vertex's
    cluster, meets them all; like the dendrogram it is a single sorted task.
    """

    def climb(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = int(vertex)
        for batch in batches:
            left, right = (batch.column(k).to_numpy() for k in (3, 4))
            own, at = [], 0
            while True:
                met = np.flatnonzero((left[at:] == name) | (right[at:] == name))
                if not len(met):
                    break
                # Merges that have the name on the left leave it as it is.
                turn = np.flatnonzero(left[at:][met] != name)
                some = met if not len(turn) else met[: turn[0] + 1]
                own.append(some + at)
                at += int(some[-1]) + 1
                name = int(left[at - 1])
            if own:
                yield batch.select([0, 1, 2]).take(pa.array(np.concatenate(own)))

    merges = spark.table(dendrogram_view).select("step", "height", "size", "left", "right")
    return merges.repartition(1).sortWithinPartitions("step").mapInArrow(climb, "step long, height double, size long")
