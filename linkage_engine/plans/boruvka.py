"""Trees of edge tables that no single task can hold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.plans.components import components
from linkage_engine.storage import discard, stash


def _label(edges: DataFrame, label: DataFrame) -> DataFrame:
    a = label.select(F.col("node").alias("cu"), F.col("component").alias("ru"))
    b = label.select(F.col("node").alias("cv"), F.col("component").alias("rv"))
    out = edges.join(a, "cu", "left").join(b, "cv", "left")
    return out.select(F.coalesce("ru", "cu").alias("cu"), F.coalesce("rv", "cv").alias("cv"), "u", "v", "w").where("cu != cv")


def cheapest_edge(edges: DataFrame, component: str = "c") -> DataFrame:
    """(c, w, u, v): smallest edge of each component; partial minima before the shuffle."""
    return edges.groupBy(component).agg(F.min(F.struct("w", "u", "v")).alias("e")).select(component, "e.w", "e.u", "e.v")


def boruvka(edges: DataFrame) -> DataFrame:
    """(u, v, w) of the unique forest: each round every component takes its smallest edge.

    Components at least halve each round; no state on one machine.
    """
    live = stash(edges.select(F.col("u").alias("cu"), F.col("v").alias("cv"), "u", "v", "w").where("u != v"), "live")
    chosen = []
    while live.limit(1).count():
        ends = live.select(F.col("cu").alias("c"), "w", "u", "v").unionAll(live.select(F.col("cv").alias("c"), "w", "u", "v"))
        best = cheapest_edge(ends).select("u", "v", "w").distinct()
        named = best.join(live.select("u", "v", "cu", "cv").dropDuplicates(["u", "v"]), ["u", "v"])
        pick = stash(named.select("u", "v", "w", "cu", "cv"), "picked")
        chosen.append(pick.select("u", "v", "w"))
        label = components(pick, "cu", "cv")
        nxt = stash(_label(live, label), "live")
        discard(live)
        live = nxt
    out = edges.select("u", "v", F.col("w")).limit(0)
    for part in chosen:
        out = out.unionAll(part)
    return out


def filter_kruskal(edges: DataFrame, pivots: int = 3) -> DataFrame:
    """The same forest, light edges first: weights are cut at quantiles, what a lighter part connects is
    contracted, and heavier edges inside a contracted part never take part."""
    held = stash(edges.select("u", "v", "w"), "edges")
    qs = held.approxQuantile("w", [i / (pivots + 1) for i in range(1, pivots + 1)], 0.01)
    cuts = sorted({float(q) for q in qs})
    out = None
    for lo, hi in zip([None, *cuts], [*cuts, None]):
        part = held
        if lo is not None:
            part = part.where(F.col("w") > lo)
        if hi is not None:
            part = part.where(F.col("w") <= hi)
        live = part.select(F.col("u").alias("cu"), F.col("v").alias("cv"), "u", "v", "w")
        if out is not None:
            live = _label(live, components(out))
        # The forest of contracted edges: parallel ones compete under the order of the original edge.
        best = live.groupBy(F.least("cu", "cv").alias("a"), F.greatest("cu", "cv").alias("b")).agg(F.min(F.struct("w", "u", "v")).alias("e"))
        grown = _contracted_forest(stash(best.select("a", "b", "e.w", "e.u", "e.v"), "part"))
        out = stash(grown if out is None else out.unionAll(grown), "forest")
    return out


def _contracted_forest(table: DataFrame) -> DataFrame:
    live = table.select(F.col("a").alias("cu"), F.col("b").alias("cv"), "u", "v", "w")
    chosen = None
    while live.limit(1).count():
        ends = live.select(F.col("cu").alias("c"), "w", "u", "v").unionAll(live.select(F.col("cv").alias("c"), "w", "u", "v"))
        best = cheapest_edge(ends).select("u", "v").distinct()
        pick = stash(live.join(best, ["u", "v"]), "picked")
        chosen = pick.select("u", "v", "w") if chosen is None else chosen.unionAll(pick.select("u", "v", "w"))
        live = stash(_label(live, components(pick, "cu", "cv")), "live")
    return chosen if chosen is not None else table.select("u", "v", "w")


def mst_of_edges(edges: DataFrame, how: str = "dataframe") -> DataFrame:
    """Tree of any weighted edge table: by DataFrame rounds, or in one task when it is small."""
    from linkage_engine.plans.merge import merge_round

    if how == "dataframe":
        return boruvka(edges)
    return merge_round(edges.select(F.lit(0).alias("block"), "u", "v", F.col("w").cast("double").alias("w")), 2, 1, how).select("u", "v", "w")
