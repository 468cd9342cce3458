"""Cutting the point set into splits, and choosing their number."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.storage import stash


def z_key(features, dims: int, bits: int = 8):
    """Z-order key of the first ``dims`` coordinates, each already scaled to 0 .. 2^bits - 1."""
    key = F.lit(0).cast("long")
    for b in range(bits - 1, -1, -1):
        for d in range(dims):
            key = F.shiftleft(key, 1).bitwiseOR(F.shiftright(features[d], b).bitwiseAND(F.lit(1).cast("long")))
    return key


def ranked(rows: DataFrame, order: list) -> DataFrame:
    """``rows`` with ``_part``, ``_rank`` from 0 along an order that has no ties, and ``_total``; no task holds more than
    a range partition, and one row for each of those is broadcast."""
    ranged = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id())
    held = stash(ranged, "ranged")
    count = held.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = count.withColumn("_before", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    total = count.agg(F.sum("_n").alias("_total"))
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order)) - 1
    out = held.withColumn("_place", place).join(F.broadcast(before.select("_part", "_before")), "_part").crossJoin(F.broadcast(total))
    return out.withColumn("_rank", F.col("_before") + F.col("_place")).drop("_before", "_place")


def _even(keyed: DataFrame, s: int, order: list) -> DataFrame:
    """Splits of sizes at most one apart along an order: ranks from counts per range partition."""
    split = F.floor(F.col("_rank") * s / F.col("_total")).cast("int")
    return ranked(keyed, order).select("id", "features", split.alias("split"))


def assign_splits(pts: DataFrame, s: int, how: str = "hash") -> DataFrame:
    """Points with a column ``split`` in 0 .. s-1; no assumption on the distribution of points.

    ``hash`` and ``modulo`` need no shuffle; ``even`` ranks ids over range partitions; ``range``
    cuts the id range; ``spatial`` cuts a Z-order of the coordinates into even pieces.
    """
    if s < 1:
        raise ValueError("at least one split is needed")
    if how == "hash":
        return pts.withColumn("split", F.pmod(F.xxhash64("id"), F.lit(s)).cast("int"))
    if how == "modulo":
        return pts.withColumn("split", F.pmod(F.col("id"), F.lit(s)).cast("int"))
    if how == "even":
        return _even(pts.select("id", "features"), s, [F.col("id")])
    if how == "range":
        return pts.repartitionByRange(s, "id").withColumn("split", F.spark_partition_id().cast("int"))
    if how == "spatial":
        dims, bits = 4, 8
        width = pts.agg(F.min(F.size("features")).alias("d")).first()["d"] or 1
        dims = min(dims, width)
        coords = [F.col("features")[d].cast("double") for d in range(dims)]
        box = pts.agg(*(F.min(c).alias(f"lo{d}") for d, c in enumerate(coords)), *(F.max(c).alias(f"hi{d}") for d, c in enumerate(coords)))
        scaled = F.array(*(F.least(F.floor((c - F.col(f"lo{d}")) / F.greatest(F.col(f"hi{d}") - F.col(f"lo{d}"), F.lit(1e-300)) * (1 << bits)), F.lit((1 << bits) - 1)).cast("long") for d, c in enumerate(coords)))
        keyed = pts.crossJoin(F.broadcast(box)).select("id", "features", z_key(scaled, dims, bits).alias("_z"))
        return _even(keyed, s, [F.col("_z"), F.col("id")])
    raise ValueError(f"unknown way to split: {how}")


def block_count(s: int) -> int:
    """Bipartite blocks of every pair of splits and packs of two complete ones."""
    return s * (s - 1) // 2 + (s + 1) // 2


def edge_budget(v: int, s: int) -> int:
    """Edges after the local stage when no split is empty."""
    return s * v - s * (s + 1) // 2


@dataclass(frozen=True)
class Plan:
    splits: int
    blocks: int
    points_per_split: int
    task_bytes: int
    distances: int


def point_bytes(d: int) -> int:
    """Bytes that a block task needs for a point: its Arrow row, the sorted points, Prim's copy and its scratch arrays."""
    return 24 * d + 200


def plan_splits(v: int, d: int, cores: int = 8, task_bytes: int = 256 << 20) -> Plan:
    """Fewest splits whose two-split block fits a task and that give every core a block."""
    per_point = point_bytes(d)
    s = max(1, math.ceil(2 * v * per_point / task_bytes))
    while block_count(s) < cores and v > 1000 * s:
        s += 1
    each = math.ceil(v / s) if v else 0
    return Plan(s, block_count(s), each, 2 * each * per_point, v * (v - 1) // 2)


def merge_fits(v: int, task_bytes: int = 1 << 30) -> bool:
    """Whether the last merge, which has two trees' edges and their vertices, fits a task."""
    return v * 300 <= task_bytes


def rounds(n: int, k: int) -> list[int]:
    """Block counts from the local stage to a single tree."""
    out = [n]
    while out[-1] > 1:
        out.append(-(-out[-1] // k))
    return out


def choose_merge_factor(v: int, s: int, cores: int = 8, edge_seconds: float = 1.5e-6, round_seconds: float = 0.15) -> int:
    """Merge factor of the least estimated time: the largest reducer of each round, and a cost per round."""
    n = block_count(s)
    options = {}
    for k in (2, 4, 8):
        cost = 0.0
        for blocks in rounds(n, k)[1:]:
            vertices = min(v, 2 * v / s * max(1.0, (n / blocks) ** 0.5))
            waves = -(-blocks // cores)
            cost += round_seconds + waves * k * vertices * edge_seconds
        options[k] = cost
    return min(options, key=lambda k: (options[k], k))
