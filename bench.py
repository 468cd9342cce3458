"""Headline timings: one JSON line.

BENCH_SF_DIR and BENCH_CPUS choose the data and the cores.  BENCH_FULL=1 adds the sets of 500,000 points (some 15 minutes
on 8 cores).  ``--cores P`` and ``--shuffle`` are inner calls with sessions of their own: times on P cores, and shuffle bytes by round from
an event log.
"""

from __future__ import annotations

import json
import os
import statistics
import subprocess
import sys
import tempfile
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
FULL = os.environ.get("BENCH_FULL") == "1"
SPEEDUP_SETS = [(10_000, 5), (10_000, 10)] + [(30_000, 5), (30_000, 10)] * FULL
SPLITS = (4, 8, 16, 28) if FULL else (4, 8, 16)


def session(cores: int, **conf: str):
    from pyspark.sql import SparkSession

    from linkage_engine.session import ship

    b = (
        SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(max(cores, 2))).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g")
    )
    s = b.config(map=conf).getOrCreate() if conf else b.getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return ship(s)


def timed(df_of) -> tuple[float, int]:
    t = time.perf_counter()
    n = df_of().count()
    return time.perf_counter() - t, n


def inner(*args: str) -> dict:
    try:
        out = subprocess.run([sys.executable, __file__, *args], capture_output=True, text=True, timeout=900 if FULL else 150)
    except subprocess.TimeoutExpired:
        return {}
    return json.loads(out.stdout.strip().splitlines()[-1]) if out.returncode == 0 else {}


def on_cores(cores: int) -> dict:
    """Seconds by set, and of memory and disk rounds, on some cores; medians after a warm-up."""
    from linkage_engine import workloads as W
    from linkage_engine.api import single_linkage

    spark, out = session(cores), {}
    warm = W.clustered(spark, SF_DIR, 5, 2000).persist()
    for _ in range(2):
        single_linkage(warm, splits=6, allow_quadratic=True).mst.count()
    for n, d in SPEEDUP_SETS:
        pts = W.clustered(spark, SF_DIR, d, n).persist()
        pts.count()
        out[f"{n // 1000}k_d{d}"] = statistics.median(timed(lambda p=pts: single_linkage(p, splits=6, allow_quadratic=True).mst)[0] for _ in range(2 if n == SPEEDUP_SETS[0][0] else 1))
        if (n, d) == SPEEDUP_SETS[0]:
            for how in ("memory", "disk"):
                out[f"rounds_{how}"] = statistics.median(timed(lambda h=how, p=pts: single_linkage(p, splits=4, materialize=h, allow_quadratic=True).mst)[0] for _ in range(2))
    return out


def shuffles() -> dict:
    """Edges and shuffle bytes of each round, by number of splits."""
    from linkage_engine import workloads as W
    from linkage_engine.plans import measures as M

    with tempfile.TemporaryDirectory() as logs:
        spark = session(CPUS, **{"spark.eventLog.enabled": "true", "spark.eventLog.dir": f"file://{logs}", "spark.eventLog.compress": "false", "spark.eventLog.rolling.enabled": "false"})
        pts = W.clustered(spark, SF_DIR, 5, 10_000)
        edges = {s: M.described_rounds(pts, s, 2, f"s{s}") for s in SPLITS}
        spark.stop()
        (log,) = (os.path.join(logs, f) for f in os.listdir(logs) if not f.startswith("."))
        moved = M.shuffle_by_round(log)
    return {f"s{s}": [[n, moved[f"s{s}:{r}"]["read"], moved[f"s{s}:{r}"]["written"]] for r, n in enumerate(e)] for s, e in edges.items()}


def main() -> None:
    from linkage_engine import workloads as W
    from linkage_engine.api import single_linkage
    from linkage_engine.plans import blocks as B
    from linkage_engine.plans import diskjobs
    from linkage_engine.plans import measures as M
    from linkage_engine.plans import splits as S
    from linkage_engine.functions.metrics import METRICS

    by_cores = {p: inner("--cores", str(p)) for p in sorted({1, 2, 4, CPUS} & set(range(1, CPUS + 1)))}
    by_cores = {p: v for p, v in by_cores.items() if v}
    per_round = inner("--shuffle")

    spark = session(CPUS)
    queries, rows, facts = {}, {}, {}

    def add(name, make, repeats=1):
        runs = [timed(make) for _ in range(repeats)]
        queries[name], rows[name] = round(statistics.median(t for t, _ in runs), 3), runs[0][1]

    kinds = {"clustered": W.clustered, "uniform": W.uniform}
    sizes = [n for n in (10_000, 100_000) if n <= W._events(spark, SF_DIR, None).count()] or [None]
    tree = lambda pts, **o: single_linkage(pts, **({"allow_quadratic": True, "cores": CPUS} | o)).mst
    for _ in range(2):  # warm-up at the smaller size
        tree(W.clustered(spark, SF_DIR, 5, sizes[0])).count()
    held = {}
    for n in sizes:
        for kind, make in kinds.items():
            for d in (5, 10):
                pts = held[kind, d, n] = make(spark, SF_DIR, d, n).persist()
                pts.count()
                add(f"mst_{kind}_d{d}_{(n or 0) // 1000}k", lambda p=pts: tree(p), 3 if n == sizes[0] else 1)
    base = held["clustered", 5, sizes[0]]
    for k in (2, 4, 8):
        add(f"merge_factor_{k}", lambda k=k: tree(base, splits=8, k_merge=k), 3)
    add("merge_all_at_once", lambda: tree(base, splits=8, k_merge="all"), 3)
    if len(sizes) > 1:
        for k in (4, 8):  # 2 is the run above
            add(f"merge_factor_{k}_100k", lambda k=k: tree(held["clustered", 5, sizes[1]], k_merge=k))
    add("rounds_memory", lambda: tree(base, splits=8, materialize="memory"), 3)
    add("rounds_disk", lambda: tree(base, splits=8, materialize="disk"), 3)
    add("dendrogram", lambda: single_linkage(base, splits=4, allow_quadratic=True).dendrogram())
    for s in SPLITS:
        r = single_linkage(base, splits=s, order="even", measure=True, allow_quadratic=True)
        r.mst.count()
        per = [(x["blocks"], x["edges"], x["bytes"], x["largest"], x["vertices"]) for x in r.rounds.orderBy("round").collect()]
        facts[f"rounds_s{s}"] = per
        facts[f"budget_s{s}"] = [S.block_count(s), S.edge_budget(base.count(), s)]
        facts[f"first_drop_s{s}"] = round(1 - per[1][1] / per[0][1], 4) if len(per) > 1 else None
    facts["shuffle_bytes_by_round"] = per_round
    facts["exact_difference"] = M.exactness(tree(base), tree(base, splits=3, k_merge=4))
    with tempfile.TemporaryDirectory() as folder:
        base.write.parquet(f"{folder}/points")
        chains = {}
        for p in sorted({CPUS, 1} if FULL else {CPUS}):
            t = time.perf_counter()
            _, jobs = diskjobs.run(f"{folder}/points", folder, s=4, master=f"local[{p}]")
            chains[p] = [round(time.perf_counter() - t, 3), jobs]
        facts["disk_jobs_by_cores"] = chains
    cut = S.assign_splits(base, 8)
    loads = B.block_loads(B.route_points(cut, B.enumerate_blocks(spark, 8), S.block_count(8)), METRICS["sqeuclidean"]).persist()
    b = M.balance(loads).first()
    own = loads.selectExpr("sum(seconds) / sum(task_seconds) AS share", "max(seconds) / avg(seconds) AS ratio").first()
    trees = B.solve_blocks(B.route_points(cut, B.enumerate_blocks(spark, 8), S.block_count(8)), METRICS["sqeuclidean"])
    merge = M.merge_loads(trees, 2, S.block_count(8)).selectExpr("sum(seconds) / sum(task_seconds) AS share").first()
    facts["balance"] = {"work_ratio": round(b["ratio"], 4), "time_ratio": round(own["ratio"], 4), "kernel_share_local": round(own["share"], 4), "kernel_share_merge": round(merge["share"], 4)}
    sets = sorted({k for v in by_cores.values() for k in v})
    each = {k: {p: v[k] for p, v in by_cores.items() if k in v} for k in sets}
    facts["seconds_by_cores"] = {k: {p: round(t, 3) for p, t in v.items()} for k, v in each.items()}
    facts["speedup"] = {k: {p: round(x, 3) for p, x in M.speedups(v).items()} for k, v in each.items()}
    facts["efficiency"] = {k: {p: round(x, 3) for p, x in M.efficiencies(v).items()} for k, v in each.items()}
    if len(sizes) > 1:
        facts["kind_ratio_100k"] = {f"d{d}": round(queries[f"mst_clustered_d{d}_100k"] / queries[f"mst_uniform_d{d}_100k"], 3) for d in (5, 10)}
    if FULL:
        for x in held.values():
            x.unpersist()
        for d in (5, 10):
            for kind in kinds:
                pts = W.large_set(spark, SF_DIR, kind, d, 500_000).persist()
                pts.count()
                add(f"mst_{kind}_d{d}_500k", lambda p=pts: tree(p))
                pts.unpersist()
    facts["rows"] = rows
    print(json.dumps({"metric": "total_wall_seconds", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": os.path.basename(SF_DIR.rstrip("/")), "cpus": CPUS, "facts": facts}))


if __name__ == "__main__":
    if sys.argv[1:2] == ["--cores"]:
        print(json.dumps(on_cores(int(sys.argv[2]))))
    elif sys.argv[1:2] == ["--shuffle"]:
        print(json.dumps(shuffles()))
    else:
        main()
