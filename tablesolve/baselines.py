"""Baselines: schedulers that take one task at a time, bin packing, hill climbing, enumeration.

They are sequential by nature; each runs in a worker for one cell, vectorised over nodes.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tablesolve import kernel

SEQUENCE = "cell_id long, seq long, task_id long, node_id long, considered long"


def _sequential(pick):
    def run(key: tuple, tasks: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        nodes, tasks = nodes.sort_values("node_id"), tasks.sort_values("seq")
        ids = nodes["node_id"].to_numpy(np.int64)
        free = nodes["cpu_cap"].to_numpy(np.int64).copy()
        out = []
        for seq, task, cpu in zip(tasks["seq"], tasks["task_id"], tasks["cpu"].to_numpy(np.int64), strict=True):
            n, seen = pick(int(seq), cpu, free)
            if n >= 0:
                free[n] -= cpu
            out.append((key[0], seq, task, ids[n] if n >= 0 else -1, seen))
        return pd.DataFrame(out, columns=["cell_id", "seq", "task_id", "node_id", "considered"])

    return run


def _apply(tasks: DataFrame, nodes: DataFrame, pick) -> DataFrame:
    return tasks.groupBy("cell_id").cogroup(nodes.groupBy("cell_id")).applyInPandas(_sequential(pick), SEQUENCE)


def greedy(tasks: DataFrame, nodes: DataFrame, sample: float = 1.0) -> DataFrame:
    """Each task in turn to the node of most free CPU, ties to the smallest node; nothing is revisited.

    With sample < 1 only a window of nodes is considered, which moves on with each task.
    """

    def pick(seq: int, cpu: int, free: np.ndarray) -> tuple[int, int]:
        n = len(free)
        width = max(1, int(np.ceil(n * sample)))
        window = np.sort((np.arange(width) + (seq - 1) * width) % n) if width < n else np.arange(n)
        best = window[int(np.argmax(free[window]))]
        return (int(best) if free[best] >= cpu else -1), len(window)

    return _apply(tasks, nodes, pick)


def first_fit(tasks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Each task in turn to the first node that holds it."""

    def pick(seq: int, cpu: int, free: np.ndarray) -> tuple[int, int]:
        fits = np.flatnonzero(free >= cpu)
        return (int(fits[0]) if len(fits) else -1), len(free)

    return _apply(tasks, nodes, pick)


def best_fit(tasks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Each task in turn to the node it leaves least free; give tasks in falling order for the usual variant."""

    def pick(seq: int, cpu: int, free: np.ndarray) -> tuple[int, int]:
        fits = np.flatnonzero(free >= cpu)
        return (int(fits[np.argmin(free[fits])]) if len(fits) else -1), len(free)

    return _apply(tasks, nodes, pick)


def hill_climb(at: np.ndarray, size: np.ndarray, capacity: np.ndarray, max_moves: int) -> np.ndarray:
    """The single move that lowers the deviation of utilisation most, again and again while one helps."""
    at = at.copy()
    load = np.bincount(at, weights=size, minlength=len(capacity))
    for _ in range(max_moves):
        part = load / capacity
        first, second = part.sum(), (part**2).sum()
        out = (load[at] - size) / capacity[at]
        into = (load[None, :] + size[:, None]) / capacity[None, :]
        total = first - part[at][:, None] + out[:, None] - part[None, :] + into
        square = second - (part[at] ** 2)[:, None] + (out**2)[:, None] - (part**2)[None, :] + into**2
        spread = square / len(capacity) - (total / len(capacity)) ** 2
        spread[np.arange(len(at)), at] = np.inf
        spread[load[None, :] + size[:, None] > capacity[None, :]] = np.inf
        i, n = np.unravel_index(int(spread.argmin()), spread.shape)
        if spread[i, n] >= part.var() - 1e-15:
            break
        load[at[i]] -= size[i]
        load[n] += size[i]
        at[i] = n
    return at


def greedy_preempt(priority: np.ndarray, cpu: np.ndarray, capacity: np.ndarray, backoff: int = 1, rounds: int = 64) -> tuple[np.ndarray, int]:
    """One task at a time evicts the lowest priorities it needs and retries later if that fails.

    Returns the nodes and the round of a simulated clock in which all of the top priority are placed.
    """
    at = np.full(len(cpu), -1)
    free = capacity.astype(np.int64).copy()
    wait = np.zeros(len(cpu), np.int64)
    delay = np.full(len(cpu), backoff)
    order = np.lexsort((np.arange(len(cpu)), priority))  # the least urgent arrive first
    top = priority == priority.max()
    for step in range(1, rounds + 1):
        for i in order:
            if at[i] >= 0 or wait[i] > step:
                continue
            fits = np.flatnonzero(free >= cpu[i])
            if len(fits):
                n = int(fits[np.argmax(free[fits])])
            else:
                n, loss = -1, None
                for k in range(len(free)):
                    victims = sorted((priority[j], -cpu[j], j) for j in np.flatnonzero((at == k) & (priority < priority[i])))
                    gain, gone = free[k], []
                    for _, _, j in victims:
                        if gain >= cpu[i]:
                            break
                        gain += cpu[j]
                        gone.append(j)
                    if gain >= cpu[i] and (loss is None or len(gone) < len(loss)):
                        n, loss = k, gone
                for j in loss or ():
                    free[n] += cpu[j]
                    at[j] = -1
                    wait[j], delay[j] = step + delay[j], delay[j] * 2
            if n >= 0:
                at[i] = n
                free[n] -= cpu[i]
            else:
                wait[i], delay[i] = step + delay[i], delay[i] * 2
        if (at[top] >= 0).all():
            return at, step
    return at, rounds


def enumerate_min_spare(tasks: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """All assignments of k tasks (seq 1..k) as rows, by a chain of cross products; for tiny instances."""
    out = None
    for i in range(1, k + 1):
        one = tasks.filter(F.col("seq") == i).select(F.col("cpu").alias(f"cpu{i}")).crossJoin(F.broadcast(nodes.select(F.col("node_id").alias(f"n{i}"))))
        out = one if out is None else out.crossJoin(one)
    return out


def solve_tiny(demand: np.ndarray, capacity: np.ndarray, groups: str = "sql") -> tuple[int, np.ndarray]:
    """The best least spare and its lexicographically first assignment, by enumeration."""
    codes = kernel.enumerate_codes(len(demand), len(capacity))
    load = np.zeros((len(codes), len(capacity)), np.int64)
    for i, d in enumerate(demand):
        load[np.arange(len(codes)), codes[:, i]] += d
    spare = (capacity - load).astype(float)
    ok = (spare >= 0).all(axis=1)
    if groups == "sql":
        spare[load == 0] = np.inf
    value = np.where(ok, spare.min(axis=1), -np.inf)
    return int(value.max()), codes[int(value.argmax())]
