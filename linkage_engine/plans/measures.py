"""Cost and accuracy measures."""

from __future__ import annotations

import json
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkage_engine.plans.splits import block_count, edge_budget, rounds


def total_time(run: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median wall-clock seconds of a whole run; the result is counted, not collected."""
    took = []
    for _ in range(repeats):
        t = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return statistics.median(took)


def speedups(seconds: dict[int, float]) -> dict[int, float]:
    """Speedup by cores relative to the fewest: p0 * t(p0) / t(p)."""
    p0 = min(seconds)
    return {p: p0 * seconds[p0] / t for p, t in seconds.items()}


def efficiencies(seconds: dict[int, float]) -> dict[int, float]:
    return {p: s / p for p, s in speedups(seconds).items()}


def shuffle_by_stage(event_log: str) -> list[dict]:
    """Shuffle bytes read (remote and local) and written, tasks and run time of each stage of an event log, with
    the description of the job that ran it."""
    out: dict[int, dict] = {}
    job: dict[int, str] = {}
    with open(event_log) as lines:
        for line in lines:
            e = json.loads(line)
            if e["Event"] == "SparkListenerJobStart":
                for k in e["Stage IDs"]:
                    job.setdefault(k, (e.get("Properties") or {}).get("spark.job.description") or "")
            if e["Event"] != "SparkListenerTaskEnd" or not e.get("Task Metrics"):
                continue
            m, read = e["Task Metrics"], e["Task Metrics"].get("Shuffle Read Metrics", {})
            s = out.setdefault(e["Stage ID"], {"stage": e["Stage ID"], "tasks": 0, "remote_read": 0, "local_read": 0, "written": 0, "run_ms": 0, "longest_ms": 0})
            s["tasks"] += 1
            s["remote_read"] += read.get("Remote Bytes Read", 0)
            s["local_read"] += read.get("Local Bytes Read", 0)
            s["written"] += m.get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
            s["run_ms"] += m.get("Executor Run Time", 0)
            s["longest_ms"] = max(s["longest_ms"], m.get("Executor Run Time", 0))
    return [out[k] | {"job": job.get(k, "")} for k in sorted(out)]


def shuffle_by_round(event_log: str) -> dict[str, dict]:
    """Sums of ``shuffle_by_stage`` by job description: one for each round of ``described_rounds``."""
    out: dict[str, dict] = {}
    for x in shuffle_by_stage(event_log):
        if x["job"]:
            own = out.setdefault(x["job"], {"read": 0, "written": 0, "run_ms": 0})
            own["read"] += x["remote_read"] + x["local_read"]
            own["written"] += x["written"]
            own["run_ms"] += x["run_ms"]
    return out


def described_rounds(pts: DataFrame, s: int, k: int, label: str, metric: str = "sqeuclidean") -> list[int]:
    """Edges after each round of a run whose rounds are jobs with descriptions ``label:round``."""
    from linkage_engine.functions.metrics import metric as find_metric
    from linkage_engine.plans import blocks as B
    from linkage_engine.plans.merge import merge_round
    from linkage_engine.plans.splits import assign_splits

    spark, n, counts = pts.sparkSession, block_count(s), []
    cut = assign_splits(pts, s, "even").persist()
    cut.count()
    edges = B.solve_blocks(B.route_points(cut, B.enumerate_blocks(spark, s), n), find_metric(metric))
    for r, blocks in enumerate(rounds(n, k)):
        if r:
            edges = merge_round(held, k, n)
            n = blocks
        spark.sparkContext.setJobDescription(f"{label}:{r}")
        last, held = held if r else cut, edges.persist()
        counts.append(held.count())
        spark.sparkContext.setJobDescription(None)
        last.unpersist()
    held.unpersist()
    return counts


def round_plan(spark: SparkSession, n: int, k: int) -> DataFrame:
    """(round, blocks) from the local stage to one tree."""
    return spark.createDataFrame(list(enumerate(rounds(n, k))), "round int, blocks int")


def budgets(spark: SparkSession, v: int, splits: list[int]) -> DataFrame:
    """(splits, blocks, edges, pairs) in closed form."""
    return spark.createDataFrame([(s, block_count(s), edge_budget(v, s), v * (v - 1) // 2) for s in splits], "splits int, blocks int, edges long, pairs long")


def first_round_drop(rounds_table: DataFrame) -> float:
    """Share of edges that the first merge drops."""
    e = {r["round"]: r["edges"] for r in rounds_table.where("round < 2").collect()}
    return 1 - e[1] / e[0] if len(e) > 1 and e[0] else 0.0


def merge_loads(edges: DataFrame, k: int, n: int) -> DataFrame:
    """(block, edges, kept, seconds, task_seconds) of each task of a merge round, as ``blocks.block_loads`` has for the local stage."""
    from linkage_engine.functions.kernels import boruvka
    from linkage_engine.plans.merge import remap

    def scan(batches):
        import pyarrow as pa

        began = time.perf_counter()
        table = pa.Table.from_batches(list(batches)) if batches else None
        rows = []
        if table is not None and table.num_rows:
            blocks = table["block"].to_numpy()
            for b in sorted(set(blocks.tolist())):
                at = blocks == b
                part = [table[c].to_numpy()[at] for c in ("u", "v", "w")]
                t = time.perf_counter()
                kept = len(boruvka(*part)[0])
                now = time.perf_counter()
                rows.append((b, len(part[0]), kept, now - t, now - began))
                began = now
        if rows:
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=["block", "edges", "kept", "seconds", "task_seconds"])

    placed = remap(edges, k).repartitionById(-(-n // k), "block").select("block", "u", "v", "w")
    return placed.mapInArrow(scan, "block int, edges long, kept long, seconds double, task_seconds double")


def cophenetic_correlation(a: DataFrame, b: DataFrame) -> float:
    """Correlation of two tables (a, b, height) of cophenetic distances of the same pairs."""
    both = a.select("a", "b", F.col("height").alias("x")).join(b.select("a", "b", F.col("height").alias("y")), ["a", "b"])
    return both.agg(F.corr("x", "y")).first()[0]


def balance(loads: DataFrame) -> DataFrame:
    """(blocks, distances, most, mean, ratio) of the counted work of block tasks."""
    return loads.agg(F.count(F.lit(1)).alias("blocks"), F.sum("distances").alias("distances"), F.max("distances").alias("most"), F.avg("distances").alias("mean"), (F.max("distances") / F.avg("distances")).alias("ratio"))


def exactness(tree: DataFrame, reference: DataFrame) -> int:
    """Edges in one of the trees only; 0 for an exact tree."""
    a, b = tree.select("u", "v"), reference.select("u", "v")
    return a.exceptAll(b).count() + b.exceptAll(a).count()


def accuracy(tree: DataFrame, reference: DataFrame) -> DataFrame:
    """(recall, weight_ratio) of an approximate tree against the exact one."""
    hit = tree.select("u", "v").join(reference.select("u", "v"), ["u", "v"], "left_semi").agg(F.count(F.lit(1)).alias("hit"))
    a = tree.agg(F.sum("w").alias("wa"))
    b = reference.agg(F.sum("w").alias("wb"), F.count(F.lit(1)).alias("n"))
    return hit.crossJoin(a).crossJoin(b).select((F.col("hit") / F.col("n")).alias("recall"), (F.col("wa") / F.col("wb")).alias("weight_ratio"))


def adjusted_rand(a: DataFrame, b: DataFrame) -> float:
    """Adjusted Rand index of two clusterings (id, cluster)."""
    joint = a.withColumnRenamed("cluster", "x").join(b.withColumnRenamed("cluster", "y"), "id").groupBy("x", "y").count()
    pairs = lambda df: df.agg(F.sum(F.col("count") * (F.col("count") - 1) / 2)).first()[0] or 0.0
    per_x, per_y = (joint.groupBy(c).agg(F.sum("count").alias("count")) for c in ("x", "y"))
    n = joint.agg(F.sum("count")).first()[0] or 0
    both, px, py, every = pairs(joint), pairs(per_x), pairs(per_y), n * (n - 1) / 2
    if not every:
        return 1.0
    expected = px * py / every
    top = (px + py) / 2
    return 1.0 if top == expected else (both - expected) / (top - expected)
