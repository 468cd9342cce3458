"""From the tree to the hierarchy: merge list, cuts, walk, cophenetic distances."""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.functions.kernels import DisjointSet
from linkage_engine.plans.components import components
from linkage_engine.plans.splits import ranked
from linkage_engine.schema import DENDROGRAM


def dendrogram(tree: DataFrame) -> DataFrame:
    """(step, left, right, height, size): clusters named by their smallest member, left < right.

    Sequential by nature: edges arrive sorted in one task, whose state is the vertices.
    """

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, low, step = DisjointSet(), {}, 0
        for batch in batches:
            rows = []
            for u, v, w in zip(*(batch.column(i).to_pylist() for i in range(3))):
                a, b = sets.find(u), sets.find(v)
                la, lb = low.get(a, a), low.get(b, b)
                sets.join(a, b)
                top = sets.find(a)
                low[top] = min(la, lb)
                step += 1
                rows.append((step, min(la, lb), max(la, lb), float(w), sets.size[top]))
            if rows:
                c = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.float64() if i == 3 else pa.int64()) for i, x in enumerate(c)], names=["step", "left", "right", "height", "size"])

    return tree.select("u", "v", "w").repartition(1).sortWithinPartitions("w", "u", "v").mapInArrow(scan, DENDROGRAM)


def _labelled(edges: DataFrame, pts: DataFrame) -> DataFrame:
    found = components(edges).withColumnRenamed("node", "id")
    return pts.select("id").join(found, "id", "left").select("id", F.coalesce("component", "id").alias("cluster"))


def cut_height(tree: DataFrame, h: float, pts: DataFrame) -> DataFrame:
    """(id, cluster) after all merges up to height ``h``; weights as stored in the tree."""
    return _labelled(tree.where(F.col("w") <= h), pts)


def heaviest(tree: DataFrame, n: int) -> DataFrame:
    """The n heaviest edges under the total order."""
    return tree.orderBy(F.desc("w"), F.desc("u"), F.desc("v")).limit(n)


def cut_count(tree: DataFrame, c: int, pts: DataFrame) -> DataFrame:
    """(id, cluster) with ``c`` clusters, fewer if there are fewer points."""
    gone = heaviest(tree, c - 1).select("u", "v") if c > 1 else None
    return _labelled(tree.join(gone, ["u", "v"], "left_anti") if gone is not None else tree, pts)


def cut_max_gap(tree: DataFrame, pts: DataFrame) -> DataFrame:
    """Cut at the largest ratio of consecutive heights in the upper half of the tree."""
    h = largest_gap(tree).first()
    return cut_height(tree, h["below"] if h else 0.0, pts)


def largest_gap(tree: DataFrame) -> DataFrame:
    """One row (below, above): heights around the largest ratio in the upper half of the tree.

    Edges are ranked over range partitions; a partition's first edge follows the last one of the partition before.
    """
    held = ranked(tree.select("w", "u", "v"), [F.col("w"), F.col("u"), F.col("v")])
    inner = F.lag("w").over(Window.partitionBy("_part").orderBy("w", "u", "v"))
    last = held.groupBy("_part").agg(F.max("w").alias("last"))
    before = last.select("_part", F.lag("last").over(Window.orderBy("_part")).alias("last"))
    steps = held.withColumn("inner", inner).join(F.broadcast(before), "_part")
    steps = steps.select("w", F.coalesce("inner", "last").alias("below"), (F.col("_rank") + 1).alias("r"), F.col("_total").alias("n")).where("r > n / 2 and below > 0")
    return steps.orderBy(F.desc(F.col("w") / F.col("below")), F.desc("r")).limit(1).select("below", F.col("w").alias("above"))


def divisive(tree: DataFrame, levels: int, pts: DataFrame) -> DataFrame:
    """(level, id, cluster) for 1 .. levels clusters, from the top down."""
    out = None
    for c in range(1, levels + 1):
        part = cut_count(tree, c, pts).select(F.lit(c).alias("level"), "id", "cluster")
        out = part if out is None else out.unionAll(part)
    return out


def walk(tree: DataFrame, root: int | None = None) -> DataFrame:
    """(step, vertex, w): vertices in the order in which Prim reaches them from ``root``; w of step 0 is null.

    Clusters at any height are runs of the walk between larger weights.
    """

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        near: dict[int, list] = {}
        for batch in batches:
            for u, v, w in zip(*(batch.column(i).to_pylist() for i in range(3))):
                near.setdefault(u, []).append((w, u, v, v))
                near.setdefault(v, []).append((w, u, v, u))
        if not near:
            return
        first = min(near) if root is None else root
        steps, seen, todo = [(0, first, None)], {first}, list(near.get(first, []))
        heapq.heapify(todo)
        while todo:
            w, _, _, x = heapq.heappop(todo)
            if x in seen:
                continue
            seen.add(x)
            steps.append((len(steps), x, float(w)))
            for e in near[x]:
                if e[3] not in seen:
                    heapq.heappush(todo, e)
        c = list(zip(*steps))
        yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.int64()), pa.array(c[2], pa.float64())], names=["step", "vertex", "w"])

    return tree.select("u", "v", "w").repartition(1).mapInArrow(scan, "step long, vertex long, w double")


def prim_runs(walked: DataFrame, h: float) -> DataFrame:
    """(id, cluster) from a walk: a running count of weights above ``h`` numbers the runs.

    The count runs inside range partitions; sums of the partitions before are added to it.
    """
    held = ranked(walked.select("step", "vertex", F.when(F.col("w") > h, 1).otherwise(0).alias("new")), [F.col("step")])
    inner = F.sum("new").over(Window.partitionBy("_part").orderBy("step").rowsBetween(Window.unboundedPreceding, 0))
    sums = held.groupBy("_part").agg(F.sum("new").alias("all"))
    before = sums.select("_part", F.coalesce(F.sum("all").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    runs = held.withColumn("inner", inner).join(F.broadcast(before), "_part").select(F.col("vertex").alias("id"), (F.col("inner") + F.col("before")).alias("run"))
    return runs.join(runs.groupBy("run").agg(F.min("id").alias("cluster")), "run").select("id", "cluster")


def cophenetic(tree: DataFrame, pairs: DataFrame, vertices: int) -> DataFrame:
    """(a, b, height) of vertex pairs: the largest weight between their places in the walk.

    Maxima over runs of 1, 2, 4 .. steps are made once; a pair needs two of them, by equi-joins.
    """
    walked = walk(tree)
    top = max(1, math.ceil(math.log2(max(vertices, 2))))
    frames = F.array(*(F.max("w").over(Window.orderBy("step").rowsBetween(0, (1 << j) - 1)) for j in range(top + 1)))
    table = walked.select("step", "vertex", frames.alias("most"))
    place = walked.select("step", "vertex")
    at = pairs.join(place.select(F.col("vertex").alias("a"), F.col("step").alias("sa")), "a").join(place.select(F.col("vertex").alias("b"), F.col("step").alias("sb")), "b")
    at = at.select("a", "b", (F.least("sa", "sb") + 1).alias("lo"), F.greatest("sa", "sb").alias("hi")).where("hi >= lo")
    at = at.withColumn("j", F.floor(F.log2((F.col("hi") - F.col("lo") + 1).cast("double"))).cast("int"))
    one = table.select(F.col("step").alias("lo"), F.col("most").alias("m1"))
    two = table.select(F.col("step").alias("_s"), F.col("most").alias("m2"))
    both = at.withColumn("_s", F.expr("hi - shiftleft(1, j) + 1")).join(one, "lo").join(two, "_s")
    return both.select("a", "b", F.greatest(F.expr("m1[j]"), F.expr("m2[j]")).alias("height"))


def agglomerative_reference(ids: np.ndarray, points: np.ndarray, dist) -> list[tuple[int, int, float]]:
    """Naive merging of the closest pair of clusters: (left, right, height); for tests on few points."""
    clusters = {int(i): [k] for k, i in enumerate(ids)}
    full = np.array([dist(points[:, k], points) for k in range(len(ids))])
    out = []
    while len(clusters) > 1:
        best = min((min((full[p, q], min(ids[p], ids[q]), max(ids[p], ids[q])) for p in clusters[a] for q in clusters[b]), a, b) for a in clusters for b in clusters if a < b)
        (w, _, _), a, b = best
        out.append((a, b, float(w)))
        clusters[a] += clusters.pop(b)
    return out
