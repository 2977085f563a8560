"""Times the headline queries and prints one line of JSON.

BENCH_SF_DIR: folder of the tables (default /root/testdata/sf0.1); BENCH_CPUS: threads (default 8).
Kernel figures leave out Spark: a batch of 50 tasks on 500, 5,000 and 10,000 nodes, and the
encodings' sizes, as the published measures are stated.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

import numpy as np

sys.path.insert(0, str(Path(__file__).parent))

HEADLINE = [
    "solve_batch_initial",
    "initial_batches",
    "cells_two_level",
    "maxmin_spare_audit",
    "vm_rebalance_16x524",
    "preempt_phases",
    "encsize_option",
    "encsize_global",
    "audit_hard_all",
    "pol_h05_capacity",
    "pol_h14_pod_affinity",
    "capacity_audit",
    "op_join_sortmerge",
    "op_join_range",
    "op_join_asof",
    "or_join_union",
    "win_range_load",
    "str_session_users",
    "greedy_replay",
    "greedy_all",
    "ladder_solved",
    "incr_counters_equal_full",
]

#: Queries that place all pending tasks: the whole job's milliseconds a task, reading and checking included.
PLACED = ["initial_batches", "cells_two_level", "greedy_all"]


def kernel_figures() -> dict[str, float]:
    """Milliseconds per batch of 50 tasks in pairs that repel, by number of nodes; and packing of apps."""
    from tablesolve import kernel

    out: dict[str, float] = {}
    rng = np.random.default_rng(3)
    for n in (500, 5_000, 10_000):
        times = []
        for _ in range(9):
            demand = np.stack([rng.integers(1, 300, 50), rng.integers(1, 300, 50)], axis=1)
            capacity = np.stack([rng.integers(500, 1500, n), rng.integers(500, 1500, n)], axis=1)
            groups = [np.arange(k, k + 5) for k in range(0, 50, 5)]
            begun = time.perf_counter()
            cell = kernel.Cell(demand, capacity, np.ones((50, n), bool), different=groups)
            found = kernel.feasible(cell)
            times.append((time.perf_counter() - begun) * 1000)
            assert found.assignment is not None
        out[f"kernel_batch_ms_{n}"] = round(float(np.median(times)), 3)
        out[f"kernel_task_ms_{n}"] = round(float(np.median(times)) / 50, 4)
    from tablesolve import ladder

    demand, capacity = rng.integers(20, 90, 7), rng.integers(120, 220, 6)
    for level in ladder.LEVELS:
        begun = time.perf_counter()
        ladder.solve(level, demand, capacity)
        out[f"ladder_ms_{level}"] = round((time.perf_counter() - begun) * 1000, 3)
    return out


def main() -> None:
    from pyspark.sql import SparkSession

    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from tablesolve import workloads

    queries = workloads.queries()
    queries["op_task_projection"](spark, folder).write.format("noop").mode("overwrite").save()  # starts the JVM's compilers
    took: dict[str, float] = {}
    per_task: dict[str, float] = {}
    for name in HEADLINE:
        begun = time.perf_counter()
        df = queries[name](spark, folder)
        if name in PLACED:
            n = df.first()["n_tasks"]
        else:
            df.write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - begun, 3)
        if name in PLACED:
            per_task[name] = round(took[name] * 1000 / max(1, n), 4)
    print(json.dumps({"metric": "total_query_time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "job_ms_per_task": per_task, "kernel": kernel_figures(), "sf": Path(folder).name}))


if __name__ == "__main__":
    main()
