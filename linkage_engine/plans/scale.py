"""What keeps an exact tree possible on more points, and the approximate way beyond it."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.functions.kernels import Forest
from linkage_engine.functions.kernels import boruvka as boruvka_of
from linkage_engine.functions.metrics import Metric, dist_expr, weight_expr
from linkage_engine.functions.metrics import metric as find_metric
from linkage_engine.plans import blocks as B
from linkage_engine.plans import merge
from linkage_engine.plans.splits import assign_splits, block_count, merge_fits, plan_splits, ranked
from linkage_engine.storage import stash


def collapse_duplicates(pts: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Points without equal features, and the zero edges from each smallest id to its equals.

    Among equal points every zero edge to the smallest id precedes the others, so these are
    the tree's own edges.  Needs a metric that is zero only for equal features.
    """
    keyed = stash(pts.select("id", "features"), "points")
    low = keyed.groupBy("features").agg(F.min("id").alias("id"), F.max("id").alias("top"))
    reps = stash(low.select("id", "features", "top"), "reps")
    zero = keyed.join(reps.where("id < top").select("features", F.col("id").alias("rep")), "features").where("id != rep")
    return reps.select("id", "features"), zero.select(F.col("rep").alias("u"), F.col("id").alias("v"), F.lit(0.0).alias("w"))


def block_bounds(split_pts: DataFrame) -> DataFrame:
    """(split, dim, lo, hi) of every split."""
    each = split_pts.select("split", F.posexplode("features").alias("dim", "x"))
    return each.groupBy("split", "dim").agg(F.min(F.col("x").cast("double")).alias("lo"), F.max(F.col("x").cast("double")).alias("hi"))


def _minimax(pair: np.ndarray) -> np.ndarray:
    """Smallest largest step over all paths, for every pair of splits."""
    b = pair.copy()
    for k in range(len(b)):
        b = np.minimum(b, np.maximum(b[:, k : k + 1], b[k : k + 1, :]))
    return b


def _box_distance(lo_a, hi_a, lo_b, hi_b, m: Metric) -> float:
    gap = np.maximum(np.maximum(lo_a - hi_b, lo_b - hi_a), 0.0)
    return float(m.kernel(np.zeros(len(gap)), gap[:, None])[0])


#: Splits of which all pairs are compared on the driver: 2 MB of figures a table.
MOST_BOXES = 512


def kept_blocks(split_pts: DataFrame, own: DataFrame, s: int, m: Metric) -> list[int]:
    """Bipartite blocks that can hold a tree edge.

    A block goes if its boxes are strictly farther apart than some path between its splits
    whose steps are all lighter.  Figures of splits and pairs of splits, s*s of them at most, meet on
    the driver, as the block table does.
    """
    if not m.box:
        raise ValueError("block bounds need a coordinate metric")
    if s > MOST_BOXES:
        raise ValueError(f"block bounds hold figures of all pairs of splits on the driver: {MOST_BOXES} splits at most, not {s}")
    box = block_bounds(split_pts).collect()
    dims = 1 + max((r["dim"] for r in box), default=0)
    lo, hi = np.full((s, dims), np.inf), np.full((s, dims), -np.inf)
    for r in box:
        lo[r["split"], r["dim"]], hi[r["split"], r["dim"]] = r["lo"], r["hi"]
    live = np.flatnonzero(np.isfinite(lo[:, 0]))
    mids = split_pts.sparkSession.createDataFrame([(int(i), ((lo[i] + hi[i]) / 2).tolist()) for i in live], "other int, mid array<double>")
    feats = F.transform("features", lambda x: x.cast("double"))
    near = split_pts.crossJoin(F.broadcast(mids)).where("split != other").groupBy("split", "other").agg(F.min_by(feats, F.struct(dist_expr(feats, F.col("mid")), F.col("id"))).alias("p"))
    ends = {(r["split"], r["other"]): np.array(r["p"]) for r in near.collect()}
    most = {r["split"]: r["w"] for r in own.groupBy("split").agg(F.max("w").alias("w")).collect()}
    pair = np.full((s, s), np.inf)
    for i in live:
        pair[i, i] = most.get(int(i), 0.0)
        for j in live:
            if i < j:
                c = float(m.kernel(ends[i, j], ends[j, i][:, None])[0])
                pair[i, j] = pair[j, i] = max(c, most.get(int(i), 0.0), most.get(int(j), 0.0))
    b = _minimax(pair)
    keep, g = [], 0
    for i in range(s):
        for j in range(i + 1, s):
            if np.isfinite(pair[i, j]) and _box_distance(lo[i], hi[i], lo[j], hi[j], m) <= b[i, j]:
                keep.append(g)
            g += 1
    return keep


def pruned_tree(split_pts: DataFrame, s: int, m: Metric, k: int, local: str = "prim") -> DataFrame:
    """Exact tree without the blocks that a bound rules out."""
    spark = split_pts.sparkSession
    split_pts = stash(split_pts.select("id", "features", "split"), "split-points")
    table, n, pairs = B.enumerate_blocks(spark, s), block_count(s), s * (s - 1) // 2
    whole = B.solve_blocks(B.route_points(split_pts, table.where("kind = 'complete'"), n), m, local)
    first = stash(whole, "own-trees")
    names = split_pts.select(F.col("id").alias("u"), "split")
    keep = kept_blocks(split_pts, first.join(names, "u").select("split", "w"), s, m)
    wanted = spark.createDataFrame([(g,) for g in keep], "block int")
    cross = table.where("kind = 'bipartite'").join(F.broadcast(wanted), "block").select("block", "kind", "side", "split")
    rest = B.solve_blocks(B.route_points(split_pts, cross, max(pairs, 1)), m, local)
    return merge.merge_until_one(first.unionAll(rest), n, k)


def grid_pairs(pts: DataFrame, h: float, metric: str = "sqeuclidean", dims: int = 3) -> DataFrame:
    """(u, v, w) of all pairs of a distance up to h, w the kernel's weight: each point meets its neighbouring cells.

    Cells have the side h (its root for squares), or a 2^40th of the largest coordinate if that is more.
    """
    m = find_metric(metric)
    if not m.box:
        raise ValueError(f"a small {metric} distance does not bound the coordinates, so cells would lose pairs")
    largest = F.array_max(F.transform("features", lambda x: F.abs(x.cast("double"))))
    seen = pts.agg(F.min(F.size("features")).alias("d"), F.max(largest).alias("x")).first()
    side = max(float(np.sqrt(h)) if metric == "sqeuclidean" else float(h), (seen["x"] or 0.0) / 2**40, 1e-300)
    dims = min(dims, seen["d"] or 1)
    cell = [F.floor(F.col("features")[d].cast("double") / side).cast("long") for d in range(dims)]
    left = pts.select(F.col("id").alias("u"), F.col("features").alias("fu"), F.array(*cell).alias("cell"))
    right = pts.select(F.col("id").alias("v"), F.col("features").alias("fv"), *(c.alias(f"c{d}") for d, c in enumerate(cell)))
    for d in range(dims):
        right = right.withColumn(f"c{d}", F.explode(F.array(*(F.col(f"c{d}") + o for o in (-1, 0, 1)))))
    right = right.select("v", "fv", F.array(*(F.col(f"c{d}") for d in range(dims))).alias("cell"))
    w = weight_expr(F.col("fu"), F.col("fv"), metric)
    return left.join(right, "cell").where("u < v").select("u", "v", w.alias("w")).where(F.col("w") <= m.weight(h))


def linkage_below(pts: DataFrame, h: float, metric: str = "sqeuclidean") -> DataFrame:
    """Tree edges up to the distance ``h``, exact, with the kernel's weights: equal points meet in one, the others are
    cut along a curve, and pairs of splits whose boxes are farther apart than ``h`` are no blocks.

    No list of near pairs is made: where points lie close, nearly all of them are within ``h``.
    """
    if h < 0:
        raise ValueError("a height is 0 or more")
    m = find_metric(metric)
    if not m.box:
        raise ValueError(f"a small {metric} distance does not bound the coordinates, so cells would lose pairs")
    apart, zero = collapse_duplicates(pts)
    if not h:
        return zero
    spark = pts.sparkSession
    seen = apart.agg(F.count(F.lit(1)).alias("v"), F.max(F.size("features")).alias("d")).first()
    s = min(MOST_BOXES, plan_splits(seen["v"], seen["d"] or 1, spark.sparkContext.defaultParallelism).splits)
    cut = assign_splits(apart, s, "spatial" if s > 1 else "hash")
    cut = stash(cut.select("id", "features", "split"), "split-points")
    box: dict[int, tuple[list, list]] = {}
    for r in block_bounds(cut).collect():
        lo, hi = box.setdefault(r["split"], ({}, {}))
        lo[r["dim"]], hi[r["dim"]] = r["lo"], r["hi"]
    side = {i: tuple(np.array([x[d] for d in sorted(x)]) for x in b) for i, b in box.items()}
    near = [(i, j) for i in sorted(side) for j in sorted(side) if i < j and _box_distance(*side[i], *side[j], m) <= m.weight(h)]
    rows = [(b, "bipartite", k, x[k]) for b, x in enumerate(near) for k in (0, 1)]
    rows += [(len(near) + i, "complete", 0, i) for i in range(s) if not any(i in x for x in near)]  # a block has the edges within its sides
    n = max(1, len(near) + s)
    table = spark.createDataFrame(rows, "block int, kind string, side int, split int")
    trees = B.solve_blocks(B.route_points(cut, table, n), m, "box", height=m.weight(h))
    return merge.merge_until_one(trees, n, 2, kernel="boruvka" if merge_fits(seen["v"]) else "dataframe").unionAll(zero)


def candidate_graph(pts: DataFrame, k: int = 8, tables: int = 8, cell_rows: int = 4096, seed: int = 5, dims: int | None = None) -> DataFrame:
    """Candidate edges by random projections: points are ranked along each direction, cut into cells of
    ``cell_rows`` and linked to the next ``k`` of their cell; the ends of neighbouring cells are linked too."""
    dims = dims or pts.agg(F.min(F.size("features")).alias("d")).first()["d"] or 1
    rng = np.random.default_rng(seed)
    out = None
    for t in range(tables):
        axis = F.array(*(F.lit(float(x)) for x in rng.normal(size=dims)))
        proj = F.aggregate(F.zip_with("features", axis, lambda x, a: x.cast("double") * a), F.lit(0.0), lambda s, x: s + x)
        along = pts.select("id", "features", proj.alias("p"))
        placed = ranked(along, [F.col("p"), F.col("id")])
        along = stash(placed.select("id", "features", "p", F.floor(F.col("_rank") / cell_rows).alias("cell")), "projected")
        w = Window.partitionBy("cell").orderBy("p", "id")
        ahead = F.array(*(F.struct(F.lead("id", j).over(w).alias("id"), F.lead("features", j).over(w).alias("f")) for j in range(1, k + 1)))
        links = along.select("id", "features", ahead.alias("ahead")).select("id", "features", F.explode("ahead").alias("n")).where("n.id is not null").select("id", "features", F.col("n.id").alias("b"), F.col("n.f").alias("fb"))
        ends = along.groupBy("cell").agg(F.min(F.struct("p", "id", "features")).alias("lo"), F.max(F.struct("p", "id", "features")).alias("hi"))
        nxt = Window.orderBy("cell")
        joins = ends.select(F.col("hi.id").alias("id"), F.col("hi.features").alias("features"), F.lead("lo.id").over(nxt).alias("b"), F.lead("lo.features").over(nxt).alias("fb")).where("b is not null")
        part = links.unionAll(joins)
        out = part if out is None else out.unionAll(part)
    return out.select(F.least("id", "b").alias("u"), F.greatest("id", "b").alias("v"), dist_expr(F.col("features"), F.col("fb")).alias("w")).where("u != v").dropDuplicates(["u", "v"])


def _projected(pts: DataFrame, tables: int, v: int, dims: int, seed: int, cell_rows: int) -> DataFrame:
    """(table, cell, p, id, features): points ranked along each of some directions, in cells of ``cell_rows``."""
    rng = np.random.default_rng(seed)
    axes = [F.array(*(F.lit(float(x)) for x in rng.normal(size=dims))) for _ in range(tables)]
    along = [F.aggregate(F.zip_with("features", axis, lambda x, a: x.cast("double") * a), F.lit(0.0), lambda s, x: s + x) for axis in axes]
    each = pts.select("id", "features", F.posexplode(F.array(*along)).alias("table", "p"))
    placed = ranked(each, [F.col("table"), F.col("p"), F.col("id")])
    return placed.select("table", F.floor((F.col("_rank") - F.col("table") * F.lit(v)) / cell_rows).alias("cell"), "p", "id", "features")


def _linked(placed: DataFrame, k: int, n: int) -> DataFrame:
    """(block, u, v, w): forest of the links of the cells of each block, every point with the next ``k`` of its cell."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        if not batches:
            return
        table = pa.Table.from_batches(batches)
        block, cell, p, ids = (table[c].to_numpy() for c in ("block", "number", "p", "id"))
        at = np.lexsort((ids, p, cell))
        x = np.asarray(table["features"].combine_chunks().flatten(), dtype=np.float64).reshape(len(at), -1)[at].T
        block, cell, ids = block[at], cell[at], ids[at]
        for b in np.unique(block):
            forest, on = Forest(boruvka_of), np.flatnonzero(block == b)
            for j in range(1, k + 1):
                left, right = on[:-j], on[j:]
                own = np.flatnonzero((cell[left] == cell[right]) & (ids[left] != ids[right]))
                left, right = left[own], right[own]
                w = np.zeros(len(own))
                for row in x:
                    w += (row[left] - row[right]) ** 2
                forest.add(np.minimum(ids[left], ids[right]), np.maximum(ids[left], ids[right]), w)
            u, v, w = forest.settle()
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), b, np.int32)), pa.array(u), pa.array(v), pa.array(w)], names=["block", "u", "v", "w"])

    number = (F.col("table") * F.lit(1 << 40) + F.col("cell")).alias("number")
    tagged = placed.select(F.pmod(F.xxhash64("table", "cell"), F.lit(n)).cast("int").alias("block"), number, "p", "id", "features")
    return tagged.repartitionById(n, "block").mapInArrow(scan, "block int, u long, v long, w double")


def candidate_trees(pts: DataFrame, k: int = 8, tables: int = 8, cell_rows: int = 4096, seed: int = 5, dims: int | None = None) -> tuple[DataFrame, int]:
    """Block trees (block, u, v, w) whose union has the tree of ``candidate_graph``, and the number of blocks: the links of
    the cells of a block are thinned to a forest where they are made."""
    pts = stash(pts.select("id", "features"), "points")
    seen = pts.agg(F.min(F.size("features")).alias("d"), F.count(F.lit(1)).alias("v")).first()
    dims, v = dims or seen["d"] or 1, seen["v"]
    n = max(1, -(-v // (16 * cell_rows))) * tables
    placed = stash(_projected(pts, tables, v, dims, seed, cell_rows), "projected")
    ends = placed.groupBy("table", "cell").agg(F.min(F.struct("p", "id", "features")).alias("lo"), F.max(F.struct("p", "id", "features")).alias("hi"))
    nxt = Window.partitionBy("table").orderBy("cell")
    joins = ends.select("table", F.col("hi.id").alias("a"), F.col("hi.features").alias("fa"), F.lead("lo.id").over(nxt).alias("b"), F.lead("lo.features").over(nxt).alias("fb")).where("b is not null and a != b")
    between = joins.select(F.col("table").alias("block"), F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), dist_expr(F.col("fa"), F.col("fb")).alias("w"))
    return stash(_linked(placed, k, n).unionAll(between), "candidate-trees"), n


def approx_single_linkage(pts: DataFrame, k: int = 8, tables: int = 8, seed: int = 5) -> DataFrame:
    """Spanning tree of the candidate graph: connected, not exact; see ``measures.accuracy``."""
    trees, n = candidate_trees(pts, k, tables, seed=seed)
    return stash(merge.merge_until_one(trees, n, 8, kernel="boruvka" if merge_fits(pts.count()) else "dataframe"), "tree")
