"""Merging block trees, K consecutive ones at a time, until one is left."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.functions.kernels import DisjointSet, boruvka, kruskal_filter
from linkage_engine.plans.splits import rounds
from linkage_engine.storage import stash


def _streamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Kruskal over edges that arrive sorted: state is the vertices of the group, not its edges."""
    sets, block = None, None
    for batch in batches:
        blocks = batch.column(0).to_numpy()
        for b in np.unique(blocks):
            at = np.flatnonzero(blocks == b)
            if b != block:
                sets, block = DisjointSet(), b
            part = batch.slice(int(at[0]), len(at))
            yield part.filter(pa.array(kruskal_filter(sets, part.column(1), part.column(2))))


def _contracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same forest by array Boruvka over the whole group: faster, memory in its edges."""
    batches = list(batches)
    if not batches:
        return
    table = pa.Table.from_batches(batches)
    blocks = table["block"].to_numpy()
    for b in np.unique(blocks):
        at = blocks == b
        u, v, w = boruvka(*(table[c].to_numpy()[at] for c in ("u", "v", "w")))
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), b, np.int32)), pa.array(u), pa.array(v), pa.array(w)], names=["block", "u", "v", "w"])


def remap(edges: DataFrame, k: int) -> DataFrame:
    """Block ids divided by the merge factor."""
    return edges.withColumn("block", F.expr(f"cast(block div {k} as int)"))


def merge_round(edges: DataFrame, k: int, n: int, kernel: str = "boruvka") -> DataFrame:
    """Forests of every K consecutive blocks; one shuffle placed by block id."""
    placed = remap(edges, k).repartitionById(-(-n // k), "block")
    if kernel == "kruskal":
        return placed.sortWithinPartitions("block", "w", "u", "v").mapInArrow(_streamed, "block int, u long, v long, w double")
    return placed.mapInArrow(_contracted, "block int, u long, v long, w double")


class Recorder:
    """Counts of every round: blocks, edges, vertices, bytes of edges moved."""

    def __init__(self):
        self.rows: list[tuple] = []

    def note(self, blocks: int, edges: DataFrame, seconds: float) -> None:
        each = edges.groupBy("block").agg(F.count(F.lit(1)).alias("e"))
        ends = edges.select("block", F.explode(F.array("u", "v")).alias("x")).distinct().groupBy("block").count()
        e = each.agg(F.coalesce(F.sum("e"), F.lit(0)).alias("e"), F.coalesce(F.max("e"), F.lit(0)).alias("m")).first()
        x = ends.agg(F.coalesce(F.sum("count"), F.lit(0)).alias("x")).first()["x"]
        self.rows.append((len(self.rows), blocks, int(e["e"]), int(e["m"]), int(x), int(e["e"]) * 24, float(seconds)))

    def table(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows, "round int, blocks int, edges long, largest long, vertices long, bytes long, seconds double")


def merge_until_one(edges: DataFrame, n: int, k: int | str = 2, materialize: str = "lazy", recorder: Recorder | None = None, kernel: str = "boruvka") -> DataFrame:
    """(u, v, w) of the single tree that ``n`` block trees merge into.

    The ``dataframe`` kernel takes DataFrame rounds over all block trees instead of merges in tasks, for trees whose
    vertices no task holds.  ``lazy`` leaves all rounds in one plan; ``memory`` persists every round; ``disk`` writes
    every round and reads it anew; ``checkpoint`` does so in the shared folder every few rounds.
    """
    import time

    k = max(n, 2) if k == "all" else k
    if k < 2:
        raise ValueError("the merge factor must be 2 or more")

    def settle(df: DataFrame, last: DataFrame | None, step: int) -> DataFrame:
        if materialize == "memory":
            df = df.persist()
            df.count()
            if last is not None:
                last.unpersist()
        elif materialize == "disk" or (materialize == "checkpoint" and step % 3 == 0):
            df = stash(df, "round")
        return df

    t = time.perf_counter()
    edges = settle(edges, None, 0)
    if kernel == "dataframe":
        from linkage_engine.plans.boruvka import boruvka as by_tables

        return by_tables(edges.select("u", "v", "w"))
    if recorder:
        recorder.note(n, edges, time.perf_counter() - t)
    for step, blocks in enumerate(rounds(n, k)[1:], 1):
        t = time.perf_counter()
        edges = settle(merge_round(edges, k, n, kernel), edges, step)
        n = blocks
        if recorder:
            recorder.note(n, edges, time.perf_counter() - t)
    return edges.select("u", "v", "w")
