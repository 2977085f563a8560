"""Encodings of the placement model as relations, and reading of physical plans.

A model's variables and constraints are rows (kind, origin), so that its size is an aggregate and
presolve is a filter. Levels, from the most literal to the most compact:

option   each (task, node) pair may be absent: four auxiliary variables per pair, each fully reified
fixed    a 0/1 match per pair and a product per pair, summed per node
scalar   one weighted sum per node over the matches
global   one unit interval per task on the node axis, a filler per node, one cumulative
half     as global, with one-sided bounds where a maximised value only gains from them
"""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LEVELS = ["option", "fixed", "scalar", "global", "half"]


def _rows(df: DataFrame, side: str, kind: str, times: int = 1, origin: Column | None = None) -> DataFrame:
    out = df.select(F.lit(side).alias("side"), F.lit(kind).alias("kind"), (F.lit("-") if origin is None else origin).alias("origin"))
    return out if times == 1 else out.withColumn("copy_", F.explode(F.sequence(F.lit(1), F.lit(times)))).drop("copy_")


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def emit(level: str, tasks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Rows (side, kind, origin): each variable and each constraint of the encoded model.

    tasks has task_id and nodes has node_id. Levels up to scalar emit a row per pair by a cross
    product, which is their cost; global and half emit O(tasks + nodes) rows.
    """
    if level not in LEVELS:
        raise ValueError(f"unknown level {level}: {', '.join(LEVELS)}")
    one = nodes.sparkSession.range(1)
    t, n = tasks.select("task_id"), nodes.select("node_id")
    node, task = F.col("node_id").cast("string"), F.col("task_id").cast("string")
    parts: list[DataFrame] = []
    if level in ("option", "fixed", "scalar"):
        pair = t.crossJoin(F.broadcast(n))
        at = F.concat_ws(":", task, node)
        kinds = {"option": [("match", 2), ("presence", 2), ("demand", 2), ("contribution", 2)], "fixed": [("match", 2), ("product", 1)], "scalar": [("match", 2)]}[level]
        for kind, cons in kinds:
            parts += [_rows(pair, "var", kind, 1, at), _rows(pair, "con", kind, cons, at)]
        for kind in ("spare",) if level == "scalar" else ("sum", "spare"):
            parts += [_rows(n, "var", kind, 1, node), _rows(n, "con", kind, 1, node)]
        parts += [_rows(one, "var", "min"), _rows(n, "con", "min", 2, node)]
    else:
        parts += [_rows(t, "var", "interval", 1, task), _rows(t, "con", "interval", 1, task)]
        parts += [_rows(n, "var", "filler", 1, node), _rows(n, "con", "filler", 1, node)]
        parts += [_rows(one, "con", "cumulative"), _rows(one, "var", "threshold"), _rows(n, "con", "threshold", 1 if level == "half" else 2, node)]
    return _union(parts)


def emit_text(tasks: DataFrame, nodes: DataFrame) -> DataFrame:
    """The compact model as lines of a portable modelling language, for debugging with other solvers."""
    t = tasks.select(F.concat(F.lit("var int: at_"), "task_id", F.lit("; constraint member(valid, at_"), "task_id", F.lit(");")).alias("line"))
    used = F.concat(F.lit("constraint sum(i in tasks)(bool2int(at[i] = "), "node_id", F.lit(") * cpu[i]) <= "), "cpu_cap", F.lit(";"))
    goal = tasks.sparkSession.range(1).select(F.lit("solve maximize min(n in nodes)(spare[n]);").alias("line"))
    return t.union(nodes.select(used.alias("line"))).union(goal)


def model_size(model: DataFrame) -> DataFrame:
    """kind, n_vars, n_cons."""
    count = lambda side: F.count_if(F.col("side") == side)
    return model.groupBy("kind").agg(count("var").alias("n_vars"), count("con").alias("n_cons"))


def reified(predicates: DataFrame, mode: str) -> DataFrame:
    """One boolean per predicate row: two halves if fully reified, one if its polarity allows."""
    return _union([_rows(predicates, "var", "bool"), _rows(predicates, "con", "bool", 1 if mode == "half" else 2)])


def alldiff_sizes(members: DataFrame, group: str) -> DataFrame:
    """Per group of two or more: one global constraint, or a disequality for each pair."""
    g = members.groupBy(group).agg(F.count(F.lit(1)).alias("g_")).filter("g_ > 1")
    return g.select(group, F.lit(1).cast("long").alias("n_global"), (F.expr("g_ * (g_ - 1) div 2")).alias("n_pairs"))


def presolve(domains: DataFrame, capacity: DataFrame) -> DataFrame:
    """Domain rows (task_id, node_id, cpu, mem) that a node can hold by itself."""
    return domains.join(capacity, "node_id").filter("cpu <= cpu_cap and mem <= mem_cap")


# --- expressions -----------------------------------------------------------------------------------


def canonical(expr: str) -> str:
    """A form in which equal sums and conjunctions of simple terms are equal text."""
    expr = re.sub(r"\s+", " ", expr.strip().lower())
    for op in (" or ", " and ", " + "):
        parts = expr.split(op)
        if len(parts) > 1 and "(" not in expr:
            return op.join(sorted(canonical(p) for p in parts))
    return re.sub(r"\s*([=<>+*])\s*", r" \1 ", expr)


def common(expressions: list[str]) -> dict[str, int]:
    """Distinct canonical expressions with how often they occur: one auxiliary variable each."""
    out: dict[str, int] = {}
    for e in expressions:
        out[canonical(e)] = out.get(canonical(e), 0) + 1
    return out


def polarity(expr: tuple, sign: int = 1) -> dict[str, int]:
    """Sign of each predicate of a nested ("not"|"and"|"or"|"implies"|"iff", ...) expression.

    1: only a gain if true, so half reification suffices; -1: only a gain if false; 0: both.
    """
    head, *args = expr
    out: dict[str, int] = {}

    def merge(found: dict[str, int]) -> None:
        for k, v in found.items():
            out[k] = v if out.get(k, v) == v else 0

    if head == "pred":
        return {args[0]: sign}
    for k, a in enumerate(args):
        own = 0 if head == "iff" else -sign if head == "not" or (head == "implies" and k == 0) else sign
        merge(polarity(a, own))
    return out


# --- physical plans ------------------------------------------------------------------------------------


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def access(df: DataFrame) -> tuple[str, str]:
    """The join strategy of a plan and a warning if it is a nested loop or a cross product."""
    plan = physical(df)
    for name in ("CartesianProduct", "BroadcastNestedLoopJoin", "BroadcastHashJoin", "ShuffledHashJoin", "SortMergeJoin"):
        if name in plan:
            slow = name in ("CartesianProduct", "BroadcastNestedLoopJoin")
            return name, "no usable equality: cost is the product of both sides" if slow else ""
    return "none", ""
