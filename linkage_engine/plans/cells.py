"""Exact tree of many points in few dimensions: splits of neighbouring cells, and between splits only what their own
trees leave open.

The points are counted in cells of one side.  Runs of cells along a curve, of a bounded number of points, are the splits;
cells that do not touch others are never cut together with them.  Each split is solved once.  A pair of splits that a bound
does not rule out is searched for the edges between its sides, with the edges of both own trees as first bounds: only
points near the border are measured, and no side is solved again.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.functions.boxtree import cross_tree
from linkage_engine.functions.metrics import Metric
from linkage_engine.plans import blocks as B
from linkage_engine.plans import merge
from linkage_engine.plans.scale import MOST_BOXES, _box_distance, _minimax
from linkage_engine.plans.splits import merge_fits, point_bytes
from linkage_engine.storage import stash

#: Cells that are counted on the driver, the finest and the coarsest of their sides as powers of a half of the widest
#: dimension, dimensions that they cut, and the memory of a task.
MOST_CELLS, FINEST, COARSEST, CELL_DIMS, TASK_BYTES = 1 << 14, 8, 2, 5, 256 << 20


def _cells(pts: DataFrame, width: int) -> tuple[DataFrame, list]:
    """Points with their cell, and the cells (cell, n, features) with a point of each."""
    dims = min(width, CELL_DIMS)
    x = [F.col("features")[d].cast("double") for d in range(dims)]
    ends = pts.agg(*(F.min(c) for c in x), *(F.max(c) for c in x)).first()
    lo, hi = np.array(ends[:dims], float), np.array(ends[dims:], float)
    wide = max(float((hi - lo).max()), 1e-300)
    at = lambda b: [F.least(F.floor((c - F.lit(float(a))) / F.lit(wide) * (1 << b)), F.lit((1 << b) - 1)).cast("long") for c, a in zip(x, lo)]
    kinds = pts.agg(*(F.approx_count_distinct(F.xxhash64(*at(b))).alias(str(b)) for b in range(COARSEST, FINEST + 1))).first()
    fine = max(b for b in range(COARSEST, FINEST + 1) if b == COARSEST or kinds[str(b)] * 1.2 <= MOST_CELLS)
    celled = pts.select("id", "features", F.array(*at(fine)).alias("cell"))
    return celled, celled.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.min_by("features", "id").alias("features")).collect()


def _parts(cells: list[tuple]) -> list[list[tuple]]:
    """Cells that hang together, in parts that do not touch."""
    left, out = set(cells), []
    steps = [s for s in product((-1, 0, 1), repeat=len(cells[0])) if any(s)] if cells else []
    while left:
        part = todo = [left.pop()]
        for c in todo:
            for s in steps:
                other = tuple(a + b for a, b in zip(c, s))
                if other in left:
                    left.remove(other)
                    todo.append(other)
        out.append(part)
    return out


def _along(cell: tuple) -> int:
    """Place on a curve that keeps neighbours together."""
    return sum(((x >> b) & 1) << (b * len(cell) + d) for b in range(FINEST) for d, x in enumerate(cell))


def _splits(counts: dict[tuple, int], most: int) -> list[tuple[tuple, int, int]]:
    """(cell, first split, splits) of every cell: runs of at most ``most`` points; a cell that holds more is dealt over several."""
    out, split = [], 0
    for part in sorted(_parts(list(counts)), key=min):
        total = sum(counts[c] for c in part)
        each, held = total / -(-total // most), 0
        for c in sorted(part, key=_along):
            k = -(-counts[c] // most)
            if held and held + counts[c] / 2 > each or k > 1 and held:
                split, held = split + 1, 0
            out.append((c, split, k))
            held += counts[c]
            if k > 1:
                split, held = split + k, 0
        split += bool(held)
    return out


def _near(side: dict, reps: dict, most: dict, m: Metric) -> list[tuple[int, int]]:
    """Pairs of splits that can hold a tree edge: no path between them has only lighter steps than their boxes are apart."""
    live = sorted(side)
    pair = np.full((len(live), len(live)), np.inf)
    for a, i in enumerate(live):
        pair[a, a] = most.get(i, 0.0)
        for b in range(a + 1, len(live)):
            j = live[b]
            c = min(float(m.kernel(p, reps[j]).min()) for p in reps[i].T)
            pair[a, b] = pair[b, a] = max(c, most.get(i, 0.0), most.get(j, 0.0))
    bound = _minimax(pair)
    return [(i, j) for a, i in enumerate(live) for b, j in enumerate(live) if a < b and _box_distance(*side[i], *side[j], m) <= bound[a, b]]


def _crossed(routed: DataFrame, m: Metric) -> DataFrame:
    """(block, u, v, w): edges between the sides of each block, from rows of points and of the sides' own trees."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        table = pa.Table.from_batches(batches) if batches else None
        if table is None or not table.num_rows:
            return
        block, side, points = table["block"].to_numpy(), table["side"].to_numpy(), table["v"].is_null().to_numpy()
        for b in np.unique(block):
            at = np.flatnonzero((block == b) & points)
            rows = table.take(pa.array(at))
            x = np.ascontiguousarray(np.asarray(rows["features"].combine_chunks().flatten(), dtype=np.float64).reshape(len(at), -1).T)
            own = table.take(pa.array(np.flatnonzero((block == b) & ~points)))
            u, v, w = cross_tree(rows["id"].to_numpy(), x, side[at], *(own[c].to_numpy() for c in ("id", "v", "w")), m.kernel)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), b, np.int32)), pa.array(u), pa.array(v), pa.array(w)], names=["block", "u", "v", "w"])

    return routed.mapInArrow(scan, "block int, u long, v long, w double")


def cell_tree(pts: DataFrame, m: Metric, cores: int | None = None) -> DataFrame:
    """(u, v, w) of the tree, exact, for metrics that bound coordinates."""
    if not m.box:
        raise ValueError(f"cells do not bound {m.name} distances")
    spark = pts.sparkSession
    kept = stash(pts.select("id", "features"), "points")
    width = kept.agg(F.max(F.size("features")).alias("d")).first()["d"] or 1
    celled, rows = _cells(kept, width)
    counts = {tuple(r["cell"]): r["n"] for r in rows}
    v = sum(counts.values())
    fits = TASK_BYTES // (2 * point_bytes(width))
    each = max(min(fits, -(-v // (cores or spark.sparkContext.defaultParallelism))), -(-v // (MOST_BOXES // 4)), B.BOX_POINTS)
    placed = _splits(counts, each)
    s = max((first + k for _, first, k in placed), default=1)
    if s > MOST_BOXES:  # many parts of few points: neighbours on the curve share a split
        order = sorted(placed, key=lambda x: _along(x[0]))
        held, placed = 0, []
        for c, _, k in order:
            placed.append((c, held // each, k))
            held += counts[c]
        s = max(first + k for _, first, k in placed)
    table = spark.createDataFrame([(list(c), first, k) for c, first, k in placed], "cell array<long>, first int, k int")
    split = (F.col("first") + F.pmod(F.xxhash64("id"), F.col("k"))).cast("int")
    cut = stash(celled.join(F.broadcast(table), "cell").select("id", "features", split.alias("split")), "split-points")
    whole = spark.createDataFrame([(i, "complete", 0, i) for i in range(s)], "block int, kind string, side int, split int")
    own = stash(B.solve_blocks(B.route_points(cut, whole, s), m, "auto" if width <= B.BOX_DIMS else "box"), "own-trees")
    x = [F.col("features")[d].cast("double") for d in range(width)]
    ends = cut.groupBy("split").agg(F.min_by("features", "id").alias("f"), *(F.min(c) for c in x), *(F.max(c) for c in x)).collect()
    side = {r["split"]: (np.array(r[2 : 2 + width], float), np.array(r[2 + width :], float)) for r in ends}
    known = defaultdict(list)
    seen = {tuple(r["cell"]): r["features"] for r in rows}
    for c, first, k in placed:
        if k == 1:
            known[first].append(seen[c])
    for r in ends:
        known[r["split"]].append(r["f"])
    most = {r["block"]: r["w"] for r in own.groupBy("block").agg(F.max("w").alias("w")).collect()}
    near = _near(side, {i: np.array(f, float).T for i, f in known.items()}, most, m)
    n = s + len(near)
    trees = own
    if near:
        ways = spark.createDataFrame([(b, k, x[k]) for b, x in enumerate(near) for k in (0, 1)], "block int, side int, split int")
        points = cut.select("split", "id", "features", F.lit(None).cast("long").alias("v"), F.lit(None).cast("double").alias("w"))
        edges = own.select(F.col("block").alias("split"), F.col("u").alias("id"), F.lit(None).cast(cut.schema["features"].dataType).alias("features"), "v", "w")
        routed = points.unionAll(edges).join(F.broadcast(ways), "split").select("block", "side", "id", "features", "v", "w")
        cross = stash(_crossed(routed.repartitionById(len(near), "block"), m), "cross-edges")
        trees = own.unionAll(cross.select((F.col("block") + s).cast("int").alias("block"), "u", "v", "w"))
    return stash(merge.merge_until_one(trees, n, 8, kernel="boruvka" if merge_fits(v) else "dataframe"), "tree")
