"""One round of the blocked method as a program of its own: it starts Spark, reads its input from disk, writes its
output to disk and ends.  ``run`` starts one such program after the other, as a chain of batch jobs does.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import uuid
from pathlib import Path

from linkage_engine.plans.splits import block_count, rounds

ROOT = Path(__file__).resolve().parents[2]


def step(spec: dict) -> None:
    """The job: block trees of the points, or a merge of the trees of the job before."""
    from pyspark.sql import SparkSession

    from linkage_engine.functions.metrics import metric
    from linkage_engine.plans import blocks as B
    from linkage_engine.plans.merge import merge_round
    from linkage_engine.plans.splits import assign_splits

    spark = SparkSession.builder.master(spec["master"]).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    rows = spark.read.parquet(spec["input"])
    if spec["round"]:
        out = merge_round(rows, spec["k"], spec["blocks"])
    else:
        cut = assign_splits(rows.select("id", "features"), spec["s"])
        out = B.solve_blocks(B.route_points(cut, B.enumerate_blocks(spark, spec["s"]), block_count(spec["s"])), metric(spec["metric"]))
    out.write.parquet(spec["output"])
    spark.stop()


def run(points_path: str, out_root: str, *, s: int, k: int = 2, metric: str = "sqeuclidean", master: str = "local[8]", timeout: int = 900) -> tuple[str, int]:
    """Path of the tree (block, u, v, w) and the number of jobs; every job is a new process."""
    name, n = uuid.uuid4().hex[:12], block_count(s)
    plan, source = rounds(n, k), points_path
    env = os.environ | {"PYTHONPATH": os.pathsep.join([str(ROOT), *filter(None, [os.environ.get("PYTHONPATH")])])}
    for r in range(len(plan)):
        target = f"{out_root.rstrip('/')}/{name}-{r}"
        spec = {"master": master, "input": source, "output": target, "round": r, "s": s, "k": k, "metric": metric, "blocks": plan[max(r - 1, 0)]}
        subprocess.run([sys.executable, "-m", "linkage_engine.plans.diskjobs", json.dumps(spec)], check=True, env=env, cwd=ROOT, timeout=timeout, stdout=subprocess.DEVNULL, stderr=subprocess.DEVNULL)
        source = target
    return source, len(plan)


if __name__ == "__main__":
    step(json.loads(sys.argv[1]))
