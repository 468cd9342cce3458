"""Single-linkage clustering of a point table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.functions.metrics import Metric, metric as find_metric
from linkage_engine.operators.points import valid_points
from linkage_engine.plans import blocks, cells, dendrogram, general, merge, scale
from linkage_engine.plans import splits as cutting

#: Above this many distances an exact all-pairs run must be asked for.
QUADRATIC_LIMIT = 10**14


class SingleLinkageResult:
    """The tree, and what follows from it."""

    def __init__(self, tree: DataFrame, pts: DataFrame, m: Metric, plan: cutting.Plan, k_merge, recorder: merge.Recorder | None):
        self._tree, self.points, self.metric, self.plan, self.k_merge, self._recorder = tree, pts, m, plan, k_merge, recorder

    @property
    def mst(self) -> DataFrame:
        """(u, v, w) with u < v; w is the kernel's weight (squares for Euclidean)."""
        return self._tree

    @property
    def distances(self) -> DataFrame:
        """(u, v, w) with the metric's own distance."""
        w = self.metric.finish(F.col("w")) if self.metric.finish else F.col("w")
        return self._tree.withColumn("w", w)

    @property
    def rounds(self) -> DataFrame:
        """Counts of the local stage and every merge; needs ``measure=True``."""
        if self._recorder is None:
            raise ValueError("run with measure=True")
        return self._recorder.table(self._tree.sparkSession)

    def dendrogram(self) -> DataFrame:
        return dendrogram.dendrogram(self._tree)

    def cut_height(self, h: float) -> DataFrame:
        return dendrogram.cut_height(self._tree, h, self.points)

    def cut_count(self, c: int) -> DataFrame:
        return dendrogram.cut_count(self._tree, c, self.points)


def single_linkage(
    pts: DataFrame, *, metric: str | Callable | Metric = "sqeuclidean", splits: int | None = None, k_merge: int | str | None = 2, local: str | None = None,
    order: str = "hash", materialize: str = "lazy", fuse_first: bool = False, dedup: bool = False, prune: str | None = None, measure: bool = False,
    on_bad: str = "fail", merge_kernel: str | None = None, allow_quadratic: bool = False, cores: int | None = None, max_height: float | None = None,
) -> SingleLinkageResult:
    """Exact single-linkage tree of (id, features).

    Without ``splits`` the number of splits follows from the number of points, the task memory
    and the cores.  ``dedup`` collapses equal points first; ``prune='box'`` skips blocks that a
    bound proves to hold no tree edge, ``prune='cells'`` cuts the points by cells and searches between splits only what their
    own trees leave open (coordinate metrics; it chooses the splits); ``max_height`` gives only the tree edges up to that distance, from near pairs alone.
    ``local`` is the kernel of a block: ``prim``, ``kruskal``, ``boruvka``, ``box`` or ``matrix``; by default ``box`` where boxes of few
    dimensions sort out pairs, ``matrix`` for Euclidean weights of many points in more dimensions, and ``prim`` elsewhere and in measured runs, which count the edges of bipartite trees.
    ``merge_kernel`` is ``boruvka`` (arrays of a task), ``kruskal`` (a stream of sorted edges) or ``dataframe``; by
    default the plan says whether the last merge fits a task.  A metric ``sql:<expression>`` is an SQL expression of the two feature columns ``a`` and ``b``.
    """
    spark = pts.sparkSession
    if isinstance(metric, str) and metric.startswith("sql:"):
        given = {"dedup": dedup, "prune": prune, "measure": measure, "fuse_first": fuse_first, "max_height": max_height}
        if used := [k for k, v in given.items() if v]:
            raise ValueError(f"a metric in SQL does not take {', '.join(used)}")
        s = splits or 8
        tree = general.tree_of_weights(pts.select("id", "features"), metric[4:], s, k_merge or 2)
        return SingleLinkageResult(tree, pts, Metric(metric, None), cutting.Plan(s, cutting.block_count(s), 0, 0, 0), k_merge, None)
    m = find_metric(metric)
    if local == "box" and not m.box:
        raise ValueError(f"boxes do not bound {m.name} distances")
    if local == "matrix" and m.name not in ("sqeuclidean", "euclidean"):
        raise ValueError(f"matrix products do not give {m.name} distances")
    local = local or ("prim" if measure else "auto")
    pts = work = pts.select("id", "features")
    if m.kind == "vector":
        pts = work = valid_points(pts, on_bad=on_bad)
    if max_height is not None:
        given = {"splits": splits, "dedup": dedup, "prune": prune, "measure": measure, "fuse_first": fuse_first}
        if used := [k for k, v in given.items() if v]:
            raise ValueError(f"max_height makes no blocks and collapses equal points by itself; it does not take {', '.join(used)}")
        return SingleLinkageResult(scale.linkage_below(pts, max_height, m.name), pts, m, cutting.Plan(0, 0, 0, 0, 0), k_merge, None)
    if prune == "cells":
        given = {"splits": splits, "dedup": dedup, "measure": measure, "fuse_first": fuse_first, "merge_kernel": merge_kernel}
        if used := [k for k, v in given.items() if v]:
            raise ValueError(f"cells choose their own splits and merges; they do not take {', '.join(used)}")
        return SingleLinkageResult(cells.cell_tree(pts, m, cores), pts, m, cutting.Plan(0, 0, 0, 0, 0), k_merge, None)
    if m.name == "jaccard_ppm" and dict(pts.dtypes)["features"] == "array<string>":
        work = blocks.numbered_sets(pts)
    plan = None
    if splits is None or k_merge is None or not allow_quadratic:
        seen = pts.agg(F.count(F.lit(1)).alias("v"), *([F.max(F.size("features")).alias("d")] if m.kind == "vector" else [F.lit(16).alias("d")])).first()
        plan = cutting.plan_splits(seen["v"], seen["d"] or 1, cores or spark.sparkContext.defaultParallelism)
        if plan.distances > QUADRATIC_LIMIT and not (allow_quadratic or dedup or prune):
            raise ValueError(f"{plan.distances:.3g} distances; use dedup, prune, max-height or approximate linkage, or allow_quadratic=True")
    s = splits or plan.splits
    merge_kernel = merge_kernel or ("boruvka" if plan is None or cutting.merge_fits(seen["v"]) else "dataframe")
    if k_merge is None:
        k_merge = cutting.choose_merge_factor(seen["v"], s, cores or spark.sparkContext.defaultParallelism)
    zero = None
    if dedup:
        work, zero = scale.collapse_duplicates(work)
    table = blocks.enumerate_blocks(spark, s)
    cut = cutting.assign_splits(work, s, order)
    n = cutting.block_count(s)
    recorder = merge.Recorder() if measure else None
    if measure and materialize == "lazy":
        materialize = "memory"
    if prune == "box":
        tree = scale.pruned_tree(cut, s, m, k_merge if k_merge != "all" else n, local)
    else:
        fuse = (k_merge if k_merge != "all" else n) if fuse_first else 1
        routed = blocks.route_points(cut, table, n, fuse)
        local_trees = blocks.solve_blocks(routed, m, local, fuse)
        tree = merge.merge_until_one(local_trees, -(-n // fuse), k_merge, materialize, recorder, merge_kernel)
    if zero is not None:
        tree = tree.unionAll(zero)
    return SingleLinkageResult(tree, pts, m, plan or cutting.Plan(s, n, 0, 0, 0), k_merge, recorder)
