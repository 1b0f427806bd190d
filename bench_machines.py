"""Cores and owners against seconds and shuffled bytes, for the method and its baseline; prints one JSON line for each setting.

Each number of cores is a process of its own. Bytes come from Spark's event log: what the stages of the mining job
wrote for shuffles. ``python bench_machines.py [sf_dir] [workload ...]``; cores from $BENCH_CORES, owners from $BENCH_GROUPS.
"""

from __future__ import annotations

import glob
import json
import os
import subprocess
import sys
import tempfile
import time
from statistics import median

from bench import drained, session


def shuffled(log: str) -> dict[str, int]:
    """Bytes written to shuffles by job description."""
    stage_of, total = {}, {}
    for path in sorted(glob.glob(f"{log}/**/*", recursive=True)):
        if os.path.isdir(path) or "appstatus" in path:
            continue
        for line in open(path):
            event = json.loads(line)
            if event["Event"] == "SparkListenerJobStart":
                name = (event.get("Properties") or {}).get("spark.job.description")
                stage_of |= {s: name for s in event["Stage IDs"]}
            elif event["Event"] == "SparkListenerTaskEnd" and event.get("Task Metrics"):
                name = stage_of.get(event["Stage ID"])
                wrote = event["Task Metrics"]["Shuffle Write Metrics"]["Shuffle Bytes Written"]
                total[name] = total.get(name, 0) + wrote
    return total


def one(cores: str, sf: str, workload: str) -> None:
    from heavysets.operators import grow
    from heavysets.plans import sharded
    from heavysets.plans.workloads import WORKLOADS
    from heavysets.storage import kept, written

    log = tempfile.mkdtemp(prefix="heavysets-events-")
    spark = session(cores, ("spark.eventLog.enabled", "true"), ("spark.eventLog.dir", f"file://{log}"), ("spark.eventLog.compress", "false"))
    made, thresholds = WORKLOADS[workload]
    baskets, weights = made(spark, sf)
    baskets, weights = kept(baskets), written(weights)
    rows, runs = [], int(os.environ.get("BENCH_RUNS", "3"))
    settings = [int(x) for x in os.environ.get("BENCH_GROUPS", "1,4,16").split(",")]
    for groups in settings:
        taken: dict[str, list] = {}
        for turn in range(runs + 1):
            for method in ("cutoff", "ceiling") if turn % 2 else ("ceiling", "cutoff"):
                name = f"{method}/{groups}/{turn}"
                began = time.perf_counter()
                if method == "cutoff":
                    prepared, switches = sharded.Prepared(baskets, weights, thresholds), grow.CUTOFF
                else:
                    prepared, switches = sharded.ceiling_prepared(baskets, weights, thresholds), grow.CEILING
                drained(prepared.merged)
                ready = time.perf_counter()
                spark.sparkContext.setJobDescription(name)
                drained(sharded.grown(prepared, groups, switches=switches, every=method == "ceiling"))
                spark.sparkContext.setJobDescription(None)
                if turn:
                    taken.setdefault(method, []).append((ready - began, time.perf_counter() - ready))
        for method, x in taken.items():
            mine = [b for _, b in x]
            rows.append({"workload": workload, "cores": int(cores), "groups": groups, "method": method, "prepare_s": round(median(a for a, _ in x), 2), "mine_s": round(median(mine), 2), "mine_least_s": round(min(mine), 2), "mine_most_s": round(max(mine), 2)})
    spark.stop()
    wrote = shuffled(log)
    for r in rows:
        r["shuffled_kb"] = round(wrote.get(f"{r['method']}/{r['groups']}/{runs}", 0) / 1000, 1)
        print(json.dumps(r), flush=True)


if __name__ == "__main__":
    if len(sys.argv) > 1 and sys.argv[1] == "--one":
        one(*sys.argv[2:])
    else:
        sf, *workloads = sys.argv[1:] or ["/root/testdata/sf0.1"]
        for workload in workloads or ["names_1_2", "profile_random"]:
            for cores in os.environ.get("BENCH_CORES", "1,2,4").split(","):
                subprocess.run([sys.executable, os.path.abspath(__file__), "--one", cores, sf, workload], check=True)
