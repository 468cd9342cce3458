"""Trees of dense graphs whose weights are Column expressions, without a kernel in Python."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkage_engine.functions.kernels import Forest, boruvka, labels_below
from linkage_engine.functions.writtenout import written_out
from linkage_engine.plans.blocks import BROADCAST_BLOCKS, enumerate_blocks
from linkage_engine.plans.merge import merge_round, merge_until_one
from linkage_engine.plans.splits import assign_splits, block_count
from linkage_engine.storage import discard, stash

#: Vertices of a split at most; more splits than were asked for are made for more.
SPLIT_POINTS = 8192
#: From so many vertices on, a tree over the edges to few vertices comes first, and one over those to more.
BOUNDED, FEW = 2048, 64
#: Shares of a tree's edges at whose heights its components are kept; with many more the code of the join is too long for the JVM to compile.
SHARES = (0.4, 0.55, 0.7, 0.85, 0.95)


def tree_of_weights(vertices: DataFrame, weight: str | Callable[[Column, Column], Column], s: int = 8, k: int | str = 2) -> DataFrame:
    """(u, v, w) of the complete graph over (id, features); ``weight`` is symmetric.

    ``weight`` is an SQL expression of ``a`` and ``b``, or a function of two Columns.  Every pair of vertices belongs to
    one block, whose edges are made where its vertices are and thinned to a forest as they come; block trees are merged as all others are.

    Every pair is weighed once.  Of many vertices, a tree of the edges to few of them is found first: a pair that is heavier than
    a height at which that tree already joins its ends closes a cycle of lighter edges, and goes where it is weighed.
    """
    pts, spark = vertices.select("id", "features"), vertices.sparkSession
    asked = [F.count(F.lit(1)).alias("n")]
    if isinstance(weight, str) and dict(pts.dtypes)["features"].startswith("array<"):
        asked += [F.min(F.size("features")).alias("least"), F.max(F.size("features")).alias("most"), F.max(F.exists("features", F.isnull)).alias("gaps")]
    seen = pts.agg(*asked).first().asDict()
    if seen.get("most") and seen["least"] == seen["most"] and not seen["gaps"]:
        weight = written_out(spark, weight, seen["most"])
    of = (lambda: F.expr(weight)) if isinstance(weight, str) else (lambda: weight(F.col("a"), F.col("b")))
    w = F.coalesce(of().cast("double"), F.lit(float("nan")))
    s = max(s, -(-seen["n"] // SPLIT_POINTS))
    heights, last = [], None
    for few in (FEW, max(FEW, math.isqrt(FEW * seen["n"] // 2))) if seen["n"] >= BOUNDED else ():  # about as many edges are left by the second one as of all pairs
        tree = stash(_tree_to_few(pts, few, seen["n"], w, heights, block_count(s)), "few")
        heights = _heights(tree)
        known = vertices.select("id", "features").join(_labels(tree, heights), "id", "left")
        pts = stash(known, "known")
        discard(tree, *([last] if last is not None else []))
        last = pts
    n = block_count(s)
    cut = assign_splits(pts, s)
    table = enumerate_blocks(spark, s)
    placed = cut.join(F.broadcast(table) if n <= BROADCAST_BLOCKS else table, "split")
    own = F.when(F.col("kind") == "complete", F.col("side")).otherwise(0).alias("half")  # what meets: the sides of a bipartite block, each side of a pack with itself
    left, right = (placed.where((F.col("kind") == "complete") | (F.col("side") == k)).select("block", own, "kind", *pts.columns).repartition(2 * n, "block", "half") for k in (0, 1))  # a given number stays: points are few, their pairs are not
    edges = _side(left, "u", "a", "p").join(_side(right, "v", "b", "q").drop("kind").hint("shuffle_hash"), ["block", "half"])
    edges = edges.where((F.col("kind") != "complete") | (F.col("u") < F.col("v"))).where(w <= _bound(heights))
    edges = edges.select("block", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), w.alias("w"))
    return merge_until_one(merge_round(edges.mapInArrow(_thinned, "block int, u long, v long, w double"), 1, n, "kruskal"), n, k, kernel="kruskal")


def _side(pts: DataFrame, name: str, features: str, labels: str) -> DataFrame:
    """Points under the names that they have in a pair."""
    return pts.withColumnsRenamed({"id": name, "features": features} | {c: labels + c[1:] for c in pts.columns if c.startswith("_")})


def _bound(heights: list[float]) -> Column:
    """The lowest of the heights at which both ends of a pair are one; NaN, which nothing is above, if there is none."""
    out = F.lit(float("nan"))
    for i, h in reversed(list(enumerate(heights))):
        out = F.when(F.col(f"p{i}") == F.col(f"q{i}"), F.lit(h)).otherwise(out)
    return out


def _tree_to_few(pts: DataFrame, few: int, n: int, w: Column, heights: list[float], parts: int) -> DataFrame:
    """Tree of the edges between all vertices and about ``few`` of them; those of a smaller number are among those of a larger one."""
    some = pts.where(F.pmod(F.xxhash64("id", F.lit(1)), F.lit(n)) < few)
    dealt = pts.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int")).repartition(parts, "block")
    pairs = _side(dealt, "u", "a", "p").join(F.broadcast(_side(some, "v", "b", "q")), (F.col("u") != F.col("v")) & (w <= _bound(heights)))
    edges = pairs.select("block", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), w.alias("w"))
    return merge_round(edges.mapInArrow(_thinned, "block int, u long, v long, w double"), parts, parts).select("u", "v", "w")


def _heights(tree: DataFrame) -> list[float]:
    """Ascending heights of a tree, the largest among them; any heights would do."""
    found = tree.where(~F.isnan("w")).agg(F.percentile_approx("w", list(SHARES)).alias("some"), F.max("w").alias("top")).first()
    return sorted({*(found["some"] or []), *([] if found["top"] is None else [found["top"]])})


def _labels(tree: DataFrame, heights: list[float]) -> DataFrame:
    """(id, _0, _1, ..): the component of each vertex at every height; one task, as the last merge of the tree is."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        if batches:
            u, v, w = (c.to_numpy() for c in pa.Table.from_batches(batches).columns)
            names, place = np.unique(np.concatenate([u, v]), return_inverse=True)
            label = labels_below(len(names), place[: len(u)], place[len(u) :], w, np.array(heights))
            for a in range(0, len(names), 65_536):
                yield pa.RecordBatch.from_arrays([pa.array(names[a : a + 65_536]), *(pa.array(x[a : a + 65_536]) for x in label)], names=["id", *(f"_{i}" for i in range(len(heights)))])

    return tree.repartition(1).mapInArrow(scan, ", ".join(["id long", *(f"_{i} int" for i in range(len(heights)))]))


def _thinned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A forest of the edges of each block in a partition; they are read as they are made and never shuffled."""
    forests: dict[int, Forest] = {}
    for batch in batches:
        block, u, v, w = (c.to_numpy() for c in batch.columns)
        for b in np.unique(block):
            at = block == b
            forests.setdefault(int(b), Forest(boruvka)).add(u[at], v[at], w[at])
    for b, forest in forests.items():
        u, v, w = forest.settle()
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), b, np.int32)), pa.array(u), pa.array(v), pa.array(w)], names=["block", "u", "v", "w"])
