"""Solving inside Spark: cells are groups of nodes, each solved by the kernel in a Python worker.

A cell's tasks and nodes meet in one cogroup. Batches of a cell are placed one after another in the
worker, which carries what is left of the nodes, so the driver never holds a task.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tablesolve import kernel
from tablesolve.operators import batches

BATCH = 50
PLACED = "cell_id long, batch_id long, task_id long, node_id long, status string"
STATS = "cell_id long, batch_id long, n_tasks long, n_placed long, n_vars long, n_cons long, t_creation double, t_solver double, status string"


def _cell(tasks: pd.DataFrame, nodes: pd.DataFrame, free: np.ndarray, different: bool) -> kernel.Cell:
    demand = tasks[["cpu", "mem"]].to_numpy(np.int64)
    domain = np.ones((len(tasks), len(nodes)), bool)
    if "zone_wanted" in tasks and tasks["zone_wanted"].notna().any():
        wanted = tasks["zone_wanted"].to_numpy()
        domain &= (wanted[:, None] == nodes["zone"].to_numpy()[None, :]) | pd.isna(wanted)[:, None]
    groups = []
    if different:
        groups = [np.array(g) for g in tasks.reset_index(drop=True).groupby("group_id").indices.values() if len(g) > 1]
    return kernel.Cell(demand, free, domain, different=groups)


def _solver(different: bool, objective: str, fails: int, canonical: bool, stats: bool):
    def solve(key: tuple, tasks: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        nodes = nodes.sort_values("node_id").reset_index(drop=True)
        free = nodes[["cpu_cap", "mem_cap"]].to_numpy(np.int64).copy()
        ids = nodes["node_id"].to_numpy(np.int64)
        out, log = [], []
        limits = kernel.Limits(fails=fails)
        for batch, own in tasks.sort_values(["batch_id", "task_id"]).groupby("batch_id", sort=True):
            t0 = time.perf_counter()
            cell = _cell(own, nodes, free, different)
            t1 = time.perf_counter()
            if not len(ids):
                found = kernel.Solution(np.full(len(own), -1), 0, kernel.INFEASIBLE)
            elif objective == "maxmin":
                found = kernel.maximise_min_spare(cell, limits, canonical=canonical)
            else:
                found = kernel.place_most(cell, own["priority"].to_numpy(np.int64) * 1000 + 1, limits)
            at = found.assignment if found.assignment is not None else np.full(len(own), -1)
            held = at >= 0
            np.subtract.at(free, at[held], cell.demand[held])
            t2 = time.perf_counter()
            where = np.where(held, ids[np.maximum(at, 0)] if len(ids) else -1, -1)
            out.append(pd.DataFrame({"cell_id": key[0], "batch_id": int(batch), "task_id": own["task_id"].to_numpy(), "node_id": where, "status": found.status}))
            log.append((key[0], int(batch), len(own), int(held.sum()), len(own) + len(ids) + 1, len(own) + len(ids) * 2 + 1 + len(cell.different), t1 - t0, t2 - t1, found.status))
        if stats:
            return pd.DataFrame(log, columns=[c.split()[0] for c in STATS.split(", ")])
        return pd.concat(out) if out else pd.DataFrame(columns=["cell_id", "batch_id", "task_id", "node_id", "status"])

    return solve


def spread(df: DataFrame) -> int:
    """Partitions over which cells are dealt."""
    spark = df.sparkSession
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)


def place(tasks: DataFrame, nodes: DataFrame, different: bool = True, objective: str = "place", fails: int = 5000, batch: int = BATCH, canonical: bool = False, stats: bool = False) -> DataFrame:
    """Tasks (cell_id, task_id, cpu, mem, priority, group_id) on nodes (cell_id, node_id, cpu_cap, mem_cap).

    Each cell's tasks are taken by priority in batches; -1 is the null node. A batch that does not
    fit as a whole places the greatest weight of priorities it can. objective="maxmin" maximises the
    least spare CPU of used nodes instead and places all of a batch or nothing.
    """
    # dealt by number, as adaptive execution would put cells of few bytes but much search into one task
    parts = spread(tasks)
    own = batches(tasks.repartition(parts, "cell_id"), "cell_id", [F.desc("priority"), F.asc("task_id")], batch)
    group = own.groupBy("cell_id").cogroup(nodes.repartition(parts, "cell_id").groupBy("cell_id"))
    return group.applyInPandas(_solver(different, objective, fails, canonical, stats), STATS if stats else PLACED)


def one_cell(df: DataFrame) -> DataFrame:
    return df.withColumn("cell_id", F.lit(0).cast("long"))


def route(tasks: DataFrame, cells: int) -> DataFrame:
    """The first level of a two-level solve: each task group goes to a cell by its key."""
    return tasks.withColumn("cell_id", F.pmod(F.xxhash64("group_id"), F.lit(cells)).cast("long"))


def race(tasks: DataFrame, nodes: DataFrame, cells: int, **kind) -> DataFrame:
    """Solves all tasks in each of several cells and keeps the cell with the best value.

    Ties go to the smallest cell_id. nodes has a cell_id; tasks are few, as one batch is.
    """
    copies = tasks.crossJoin(F.broadcast(tasks.sparkSession.range(cells).withColumnRenamed("id", "cell_id")))
    done = place(copies, nodes, objective="maxmin", **kind)
    load = done.filter("node_id >= 0").join(tasks.select("task_id", "cpu"), "task_id").groupBy("cell_id", "node_id").agg(F.sum("cpu").alias("cpu"))
    value = load.join(nodes.select("cell_id", "node_id", "cpu_cap"), ["cell_id", "node_id"]).groupBy("cell_id").agg(F.min(F.col("cpu_cap") - F.col("cpu")).alias("value"))
    best = value.agg(F.max_by(F.struct("cell_id", "value"), F.struct("value", -F.col("cell_id"))).alias("b")).select("b.*")
    return done.join(F.broadcast(best), "cell_id")


def audit(placed: DataFrame, tasks: DataFrame, nodes: DataFrame, scope: str, different: bool = True) -> DataFrame:
    """scope, n_tasks, n_placed, n_hard_violations: the rules checked on the decoded table."""
    rows = tasks.select("task_id", "cpu", "mem", "group_id").join(placed.select("task_id", F.col("node_id").alias("n_id")), "task_id", "left")
    held = rows.filter("n_id >= 0").join(nodes.select("node_id", "cpu_cap", "mem_cap"), F.col("n_id") == F.col("node_id"), "left")
    bad = held.groupBy("n_id").agg(F.sum("cpu").alias("cpu"), F.sum("mem").alias("mem"), F.min("cpu_cap").alias("c"), F.min("mem_cap").alias("m"))
    over = bad.agg(F.count_if(F.coalesce((F.col("cpu") > F.col("c")) | (F.col("mem") > F.col("m")), F.lit(True))).alias("over"))
    twice = held.groupBy("group_id", "n_id").count().agg(F.count_if(F.col("count") > 1).alias("twice"))
    total = rows.agg(F.count(F.lit(1)).alias("n_tasks"), F.count_if(F.col("n_id") >= 0).alias("n_placed"))
    out = total.crossJoin(over).crossJoin(twice)
    hard = F.col("over") + (F.col("twice") if different else F.lit(0))
    return out.select(F.lit(scope).alias("scope"), "n_tasks", "n_placed", hard.cast("long").alias("n_hard_violations"))


def unsat_core(df: DataFrame, groups: list[str], build) -> DataFrame:
    """A minimal infeasible set of rule groups of one small instance, found in a worker.

    build(pandas rows, groups) gives the kernel's cell under those groups only.
    """

    def run(parts):
        rows = pd.concat(list(parts))
        if not len(rows):
            return
        bad = lambda own: kernel.feasible(build(rows, own), kernel.Limits(fails=100_000)).status == kernel.INFEASIBLE
        yield pd.DataFrame({"rule": pd.Series(kernel.minimal_core(groups, bad), dtype=object)})

    return df.coalesce(1).mapInPandas(run, "rule string")


def rebalance(tasks: DataFrame, hosts: DataFrame, max_moves: int) -> DataFrame:
    """task_id, from_node, to_node of at most max_moves moves per cell that narrow the memory utilisation range."""

    def run(key: tuple, own: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        nodes, own = nodes.sort_values("node_id").reset_index(drop=True), own.sort_values("task_id").reset_index(drop=True)
        at = np.searchsorted(nodes["node_id"].to_numpy(), own["current_node"].to_numpy(np.int64))
        found = kernel.rebalance(at, own["mem"].to_numpy(np.int64), nodes["mem_cap"].to_numpy(np.int64), max_moves)
        moved = np.flatnonzero(found.assignment != at)
        ids = nodes["node_id"].to_numpy(np.int64)
        return pd.DataFrame({"task_id": own["task_id"].to_numpy()[moved], "from_node": ids[at[moved]], "to_node": ids[found.assignment[moved]]})

    group = tasks.groupBy("cell_id").cogroup(hosts.groupBy("cell_id"))
    return group.applyInPandas(run, "task_id long, from_node long, to_node long")
