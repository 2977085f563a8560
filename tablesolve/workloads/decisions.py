"""Policies, encodings, solves, baselines and measures over the scenarios."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tablesolve import baselines, kernel, plans, solve, spec
from tablesolve import operators as ops
from tablesolve.scenario import State
from tablesolve.workloads._registry import query

# --- policies: the ground audit of each on the current binding ----------------------------------------------


def _state_tables(s: State) -> dict[str, DataFrame]:
    names = ["nodes", "valid_nodes", "running", "taints", "tolerations", "images"]
    return {n: getattr(s, n)() for n in names}


def _hard(name: str, rule: str) -> None:
    parts = spec.load_policy(name)

    def run(s: State) -> DataFrame:
        return spec.violations(s.spark, parts, _state_tables(s), rule)

    query(spec.check_sql(parts, rule), name=f"pol_{name}")(run)


def _soft(name: str) -> None:
    parts = spec.load_policy(name)
    own = "".join(f", {r.name} AS ({r.rows})" for r in parts.rules if r.kind == "view")
    rows = " UNION ALL ".join(f"SELECT '{r.name}' AS rule, CAST(coalesce(value, 0) AS BIGINT) AS value FROM ({r.rows}) AS t" for r in parts.rules if r.kind == "soft")
    query(f"{own} {rows}", name=f"pol_{name}")(lambda s: spec.audit_soft(s.spark, parts, _state_tables(s)))


for _name in spec.policy_names():
    if _name.startswith("h"):
        _hard(_name, _name)
    elif _name.startswith("s"):
        _soft(_name)

_HARD = [n for n in spec.policy_names() if n.startswith("h")]


def _all_hard() -> spec.SpecParts:
    out = spec.SpecParts()
    for n in _HARD:
        out.rules += spec.load_policy(n).rules
    return out


def _audit_sql() -> str:
    parts = _all_hard()
    own = "".join(f", {r.name} AS ({r.rows})" for r in parts.rules if r.kind == "view")
    rules = [r for r in parts.rules if r.kind == "hard"]
    return own + " " + " UNION ALL ".join(f"SELECT '{r.name}' AS rule, count(*) AS n_rows, count(*) FILTER (WHERE NOT coalesce({r.check}, true)) AS n_violations FROM ({r.rows}) AS v" for r in rules)


@query(_audit_sql())
def audit_hard_all(s: State) -> DataFrame:
    return spec.audit_hard(s.spark, _all_hard(), _state_tables(s))


@query("SELECT t.task_id, count(v.node_id) AS domain_size FROM pending t CROSS JOIN valid_nodes v GROUP BY t.task_id")
def member_valid_nodes(s: State) -> DataFrame:
    size = s.valid_nodes().agg(F.count(F.lit(1)).alias("domain_size"))
    return s.pending().select("task_id").crossJoin(F.broadcast(size)).filter("domain_size > 0")


@query("SELECT t.task_id, count(v.node_id) AS domain_size FROM pending t LEFT JOIN valid_nodes v ON v.zone = t.volume_zone GROUP BY t.task_id")
def member_node_affinity(s: State) -> DataFrame:
    per_zone = s.valid_nodes().groupBy(F.col("zone").alias("volume_zone")).agg(F.count(F.lit(1)).alias("n"))
    rows = s.pending().select("task_id", "volume_zone").join(F.broadcast(per_zone), "volume_zone", "left")
    return rows.select("task_id", F.coalesce("n", F.lit(0)).cast("long").alias("domain_size"))


@query("""SELECT n.node_id, x.resource, CASE x.resource WHEN 'cpu' THEN coalesce(r.cpu, 0) WHEN 'mem' THEN coalesce(r.mem, 0) ELSE coalesce(r.n_tasks, 0) END AS used,
CASE x.resource WHEN 'cpu' THEN cpu_cap WHEN 'mem' THEN mem_cap ELSE task_cap END AS cap, used > cap AS over
FROM nodes n LEFT JOIN reservations r ON n.node_id = r.node_id CROSS JOIN (VALUES ('cpu'), ('mem'), ('tasks')) AS x(resource)""")
def capacity_audit(s: State) -> DataFrame:
    rows = s.nodes().join(s.reservations(), "node_id", "left").fillna(0, ["cpu", "mem", "n_tasks"])
    each = [("cpu", "cpu", "cpu_cap"), ("mem", "mem", "mem_cap"), ("tasks", "n_tasks", "task_cap")]
    kinds = F.explode(F.array(*(F.struct(F.lit(r).alias("resource"), F.col(u).alias("used"), F.col(c).alias("cap")) for r, u, c in each)))
    return rows.select("node_id", kinds.alias("x")).select("node_id", "x.*", (F.col("x.used") > F.col("x.cap")).alias("over"))


@query("SELECT group_id, count(*) AS n_members, count(DISTINCT current_node) AS n_nodes_used FROM running GROUP BY group_id HAVING count(*) > 1")
def repel_groups(s: State) -> DataFrame:
    g = s.running().groupBy("group_id").agg(F.count(F.lit(1)).alias("n_members"), F.countDistinct("current_node").alias("n_nodes_used"))
    return g.filter("n_members > 1")


@query("SELECT DISTINCT volume_zone AS key FROM pending")
def group_keys(s: State) -> DataFrame:
    return s.pending().select(F.col("volume_zone").alias("key")).distinct()


@query("SELECT v.zone, count(*) AS n_nodes, CAST(sum(cpu_cap - coalesce(r.cpu, 0)) AS BIGINT) AS free FROM valid_nodes v LEFT JOIN reservations r ON v.node_id = r.node_id GROUP BY v.zone")
def ground_subplans(s: State) -> DataFrame:
    rows = s.valid_nodes().join(s.reservations(), "node_id", "left")
    return rows.groupBy("zone").agg(F.count(F.lit(1)).alias("n_nodes"), F.sum(F.col("cpu_cap") - F.coalesce("cpu", F.lit(0))).alias("free"))


@query()
def compile_catalog(s: State) -> DataFrame:
    """The encoding of each rule, with the rows of the relations that it is compiled for."""
    found = spec.compile_model(s.spark, (spec.POLICIES / "placement.sql").read_text()).explain(s.spark)
    n = s.pending().agg(F.count(F.lit(1)).alias("n_tasks")).crossJoin(s.valid_nodes().agg(F.count(F.lit(1)).alias("n_nodes")))
    return found.crossJoin(n)


@query()
def join_access_report(s: State) -> DataFrame:
    t, n = s.pending().select("task_id", "volume_zone", "cpu"), s.valid_nodes().select("node_id", "zone", "cpu_cap")
    joins = {"key": t.join(n.hint("merge"), F.col("volume_zone") == F.col("zone")), "band": t.join(n, F.col("cpu") <= F.col("cpu_cap"))}
    out = None
    for k, (left, right, on) in {"key": ("volume_zone", "zone", "volume_zone = zone"), "band": ("cpu", "cpu_cap", "cpu <= cpu_cap")}.items():
        # the rows that the join gives, from how often each value occurs
        sizes = t.groupBy(left).agg(F.count(F.lit(1)).alias("x")).join(F.broadcast(n.groupBy(right).agg(F.count(F.lit(1)).alias("y"))), F.expr(on))
        access, warning = plans.access(joins[k])
        one = sizes.agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).alias("n_rows")).select(F.lit(k).alias("name"), F.lit(access).alias("access"), F.lit(warning).alias("warning"), "n_rows")
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT t.task_id, n.node_id FROM pending t JOIN valid_nodes n ON t.volume_zone = n.zone")
def hash_vs_nl_same(s: State) -> DataFrame:
    t, n = s.pending().select("task_id", "volume_zone"), s.valid_nodes().select("node_id", "zone")
    return t.join(n.hint("shuffle_hash"), F.col("volume_zone") == F.col("zone")).select("task_id", "node_id")


# --- encodings ---------------------------------------------------------------------------------------------------

_TN = ", c AS (SELECT (SELECT count(*) FROM (SELECT task_id FROM pending ORDER BY task_id LIMIT 50)) AS t, (SELECT count(*) FROM valid_nodes) AS n) "
_SIZES = {
    "option": [("match", "t*n", "2*t*n"), ("presence", "t*n", "2*t*n"), ("demand", "t*n", "2*t*n"), ("contribution", "t*n", "2*t*n"), ("sum", "n", "n"), ("spare", "n", "n"), ("min", "1", "2*n")],
    "fixed": [("match", "t*n", "2*t*n"), ("product", "t*n", "t*n"), ("sum", "n", "n"), ("spare", "n", "n"), ("min", "1", "2*n")],
    "scalar": [("match", "t*n", "2*t*n"), ("spare", "n", "n"), ("min", "1", "2*n")],
    "global": [("interval", "t", "t"), ("filler", "n", "n"), ("cumulative", "0", "1"), ("threshold", "1", "2*n")],
    "half": [("interval", "t", "t"), ("filler", "n", "n"), ("cumulative", "0", "1"), ("threshold", "1", "n")],
}


def _encsize(level: str) -> None:
    sql = _TN + " UNION ALL ".join(f"SELECT '{k}' AS kind, CAST({v} AS BIGINT) AS n_vars, CAST({c} AS BIGINT) AS n_cons FROM c" for k, v, c in _SIZES[level])
    query(sql, name=f"encsize_{level}")(lambda s: plans.model_size(plans.emit(level, s.smallest_pending(50), s.valid_nodes())))


for _level in plans.LEVELS:
    _encsize(_level)


@query(", n AS (SELECT 100 // k AS share, count(*) AS n FROM supplier, (VALUES (1), (10), (20)) AS x(k) WHERE s_suppkey % (100 // k) = 0 GROUP BY share), t AS (SELECT count(*) AS t FROM (SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 50)) SELECT n AS n_nodes, t + n + 1 AS n_vars FROM n, t")
def model_size_by_nodes(s: State) -> DataFrame:
    """A hundredth, a tenth and a fifth of the suppliers as nodes, and 50 orders as tasks."""
    out = None
    tasks = s.table("orders").select(F.col("o_orderkey").alias("task_id")).orderBy("task_id").limit(50)
    for k in (1, 10, 20):
        nodes = s.table("supplier").select(F.col("s_suppkey").alias("node_id")).filter(F.col("node_id") % (100 // k) == 0)
        size = plans.model_size(plans.emit("global", tasks, nodes))
        one = size.agg(F.sum(F.when(F.col("kind") == "filler", F.col("n_vars"))).alias("n_nodes"), F.sum("n_vars").alias("n_vars")).filter("n_nodes > 0")
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT group_id, CAST(1 AS BIGINT) AS n_global, count(*) * (count(*) - 1) // 2 AS n_pairs FROM pending GROUP BY group_id HAVING count(*) > 1")
def encsize_alldiff_vs_pairs(s: State) -> DataFrame:
    return plans.alldiff_sizes(s.pending(), "group_id")


@query("SELECT t.task_id, CAST(1 AS BIGINT) AS n_member, count(v.node_id) + 1 AS n_or FROM pending t LEFT JOIN valid_nodes v ON v.zone = t.volume_zone GROUP BY t.task_id")
def encsize_member_vs_or(s: State) -> DataFrame:
    return member_node_affinity(s).select("task_id", F.lit(1).cast("long").alias("n_member"), (F.col("domain_size") + 1).alias("n_or"))


def _reified(s: State, mode: str) -> DataFrame:
    return plans.model_size(plans.reified(s.pending().filter("priority >= 4"), mode))


@query("SELECT 'bool' AS kind, count(*) AS n_vars, 2 * count(*) AS n_cons FROM pending WHERE priority >= 4")
def encsize_reif_full(s: State) -> DataFrame:
    return _reified(s, "full")


@query("SELECT 'bool' AS kind, count(*) AS n_vars, count(*) AS n_cons FROM pending WHERE priority >= 4")
def encsize_reif_half(s: State) -> DataFrame:
    return _reified(s, "half")


@query("SELECT 4 * count(*) AS n_occurrences, 2 * count(DISTINCT c_custkey % 5) AS n_distinct FROM customer")
def encsize_cse(s: State) -> DataFrame:
    """Expressions over each customer's columns, written in two ways; the counts come from its rows."""

    def run(batches):
        for batch in batches:
            own = [(f"c_acctbal {sign} {k % 5}", f"{k % 5}{sign}c_acctbal" if sign == "+" else f"c_acctbal{sign}{k % 5}") for k in batch.column("k").to_pylist() for sign in "+="]
            yield pa.RecordBatch.from_arrays([pa.array([plans.canonical(e) for pair in own for e in pair])], ["form"])

    rows = s.table("customer").select(F.col("c_custkey").alias("k")).mapInArrow(run, "form string")
    return rows.groupBy("form").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_occurrences"), F.count(F.lit(1)).alias("n_distinct"))


@query(", d AS (SELECT t.task_id, t.cpu, t.mem, v.cpu_cap, v.mem_cap FROM pending t JOIN valid_nodes v ON t.volume_zone = v.zone) SELECT count(*) AS before, count(*) FILTER (WHERE cpu <= cpu_cap // 20 AND mem <= mem_cap // 20) AS after FROM d")
def presolve_sizes(s: State) -> DataFrame:
    v = s.valid_nodes().select("node_id", "zone", F.expr("cpu_cap div 20").alias("cpu_cap"), F.expr("mem_cap div 20").alias("mem_cap"))
    d = s.pending().select("task_id", "volume_zone", "cpu", "mem").join(v.select("node_id", "zone"), F.col("volume_zone") == F.col("zone"))
    before = d.agg(F.count(F.lit(1)).alias("before"))
    return before.crossJoin(plans.presolve(d.drop("zone"), v).agg(F.count(F.lit(1)).alias("after")))


@query(", j AS (SELECT n.node_id, r.cpu FROM nodes n LEFT JOIN running r ON r.current_node = n.node_id) SELECT node_id, CAST(coalesce(sum(cpu), 0) AS BIGINT) AS total FROM j GROUP BY node_id")
def fixed_equals_filter(s: State) -> DataFrame:
    run = s.running().groupBy(F.col("current_node").alias("node_id")).agg(F.sum("cpu").alias("cpu"))
    return s.nodes().select("node_id").join(run, "node_id", "left").select("node_id", F.coalesce("cpu", F.lit(0)).alias("total"))


@query("SELECT n.node_id, coalesce(r.cpu, 0) + (SELECT max(cpu_cap) FROM nodes) - n.cpu_cap <= (SELECT max(cpu_cap) FROM nodes) AS fits FROM nodes n LEFT JOIN reservations r ON n.node_id = r.node_id")
def cumulative_equals_groupsum(s: State) -> DataFrame:
    rows = s.nodes().select("node_id", "cpu_cap").join(s.reservations(), "node_id", "left")
    return rows.select("node_id", (F.coalesce("cpu", F.lit(0)) <= F.col("cpu_cap")).alias("fits"))


# --- solves --------------------------------------------------------------------------------------------------------


def _batch(s: State, n: int = 50) -> DataFrame:
    return solve.one_cell(s.smallest_pending(n).select("task_id", "group_id", "priority", "cpu", "mem"))


def _audited(s: State, tasks: DataFrame, nodes: DataFrame, scope: str, different: bool = True, **kind) -> DataFrame:
    placed = solve.place(tasks, nodes, different=different, **kind)
    out = solve.audit(placed, tasks, nodes, scope, different)
    return out.withColumn("objective_ok", F.col("n_placed") == F.col("n_tasks"))


_ALL_OK = "SELECT '{0}' AS scope, count(*) AS n_tasks, count(*) AS n_placed, CAST(0 AS BIGINT) AS n_hard_violations, true AS objective_ok FROM {1}"


@query(_ALL_OK.format("batch", "(SELECT * FROM pending ORDER BY task_id LIMIT 50)"), h=3)
def solve_batch_initial(s: State) -> DataFrame:
    return _audited(s, _batch(s), solve.one_cell(s.valid_nodes().select("node_id", "cpu_cap", "mem_cap")), "batch")


@query(_ALL_OK.format("maxmin", "(SELECT * FROM pending ORDER BY task_id LIMIT 50)"), h=3)
def maxmin_spare_audit(s: State) -> DataFrame:
    """objective_ok: the least spare is below the largest capacity less its least task, and no worse than one-at-a-time placement's."""
    tasks, nodes = _batch(s), solve.one_cell(s.valid_nodes().select("node_id", "cpu_cap", "mem_cap"))
    placed = solve.place(tasks, nodes, objective="maxmin", fails=300)
    queue = tasks.withColumn("seq", F.expr("row_number() over (partition by cell_id order by task_id)").cast("long"))

    def spare(rows: DataFrame, name: str) -> DataFrame:
        load = rows.filter("node_id >= 0").select("task_id", "node_id").join(tasks.select("task_id", "cpu"), "task_id").groupBy("node_id").agg(F.sum("cpu").alias("used"))
        return load.join(nodes, "node_id").agg(F.min(F.col("cpu_cap") - F.col("used")).alias(name))

    top = nodes.agg(F.max("cpu_cap").alias("c")).crossJoin(tasks.agg(F.min("cpu").alias("d"))).select((F.col("c") - F.col("d")).alias("top"))
    value = spare(placed, "value").crossJoin(spare(baselines.greedy(queue, nodes), "plain")).crossJoin(top)
    ok = value.select(((F.col("value") <= F.col("top")) & (F.col("value") >= F.col("plain"))).alias("objective_ok"))
    return solve.audit(placed, tasks, nodes, "maxmin").crossJoin(ok)


def _celled(s: State, cells: int) -> DataFrame:
    return ops.stratified_cells(s.valid_nodes(), "cpu_cap", "node_id", cells).select("cell_id", "node_id", "cpu_cap", "mem_cap")


#: Valid nodes of a cell at most, beyond the least number of cells.
CELL_NODES = 200


def _cells(s: State, least: int) -> int:
    """A multiple of the least number of cells, so that a cell's nodes are bounded: one number from the nodes."""
    return least * max(1, -(-s.valid_nodes().count() // (CELL_NODES * least)))


def _placed_well(s: State, tasks: DataFrame, cells: int, scope: str) -> DataFrame:
    """All pending tasks, with those of a group on different nodes of a batch; objective_ok: none is left out."""
    nodes = _celled(s, cells)
    # kept, as every part of the audit reads it; what is lost is solved again to the same rows
    placed = solve.place(tasks, nodes, fails=500).persist()
    return _batchwise(placed, tasks, nodes, scope).withColumn("objective_ok", F.col("n_placed") == F.col("n_tasks"))


def _batchwise(placed: DataFrame, tasks: DataFrame, nodes: DataFrame, scope: str) -> DataFrame:
    """The audit with groups kept apart within their batch, which is what a batch's model states."""
    out = solve.audit(placed, tasks, nodes, scope, different=False)
    twice = placed.filter("node_id >= 0").join(tasks.select("task_id", "group_id"), "task_id").groupBy("cell_id", "batch_id", "group_id", "node_id").count().agg(F.count_if(F.col("count") > 1).alias("twice"))
    return out.crossJoin(twice).select("scope", "n_tasks", "n_placed", (F.col("n_hard_violations") + F.col("twice")).alias("n_hard_violations"))


@query(_ALL_OK.format("cells", "pending"), h=3)
def initial_batches(s: State) -> DataFrame:
    cells = _cells(s, 5)
    own = solve.route(s.pending(), cells // 5).withColumn("cell_id", F.col("volume_zone") % 5 + 5 * F.col("cell_id"))
    return _placed_well(s, own, cells, "cells")


@query(_ALL_OK.format("two_level", "pending"), h=3)
def cells_two_level(s: State) -> DataFrame:
    cells = _cells(s, 4)
    return _placed_well(s, solve.route(s.pending(), cells), cells, "two_level")


@query("SELECT node_id, CAST((row_number() OVER (PARTITION BY cpu_cap ORDER BY node_id) - 1) % 4 AS BIGINT) AS cell_id FROM valid_nodes")
def cells_stratified(s: State) -> DataFrame:
    return ops.stratified_cells(s.valid_nodes(), "cpu_cap", "node_id", 4).select("node_id", "cell_id")


@query("SELECT node_id FROM valid_nodes WHERE (node_id * 7919) % 100 < 50")
def scope_sample(s: State) -> DataFrame:
    return s.valid_nodes().filter((F.col("node_id") * 7919) % 100 < 50).select("node_id")


def _tiny(s: State, n: int = 6) -> DataFrame:
    return solve.one_cell(s.smallest_pending(n).select("task_id", "group_id", "priority", "cpu", F.lit(0).cast("long").alias("mem")))


def _tiny_nodes(s: State, caps: list[int]) -> DataFrame:
    rows = [(0, i, c, 1) for i, c in enumerate(caps)]
    return s.spark.createDataFrame(rows, "cell_id long, node_id long, cpu_cap long, mem_cap long")


def _tiny_sql(k: int, caps: list[int], groups: str) -> str:
    """All assignments of the k smallest pending tasks as codes, with each node's load."""
    n = len(caps)
    digit = lambda i: f"(v // {n ** (k - i)} % {n})"
    load = [" + ".join(f"CASE WHEN {digit(i)} = {j} THEN d[{i}] ELSE 0 END" for i in range(1, k + 1)) for j in range(n)]
    spare = [f"{caps[j]} - ({load[j]})" for j in range(n)]
    seen = [x if groups == "total" else f"CASE WHEN ({load[j]}) > 0 THEN {x} END" for j, x in enumerate(spare)]
    fits = " AND ".join(f"{x} >= 0" for x in spare)
    return f""", t AS (SELECT list(cpu ORDER BY task_id) AS d FROM (SELECT task_id, cpu FROM pending ORDER BY task_id LIMIT {k})),
codes AS (SELECT v, least({", ".join(seen)}) AS value FROM range(0, {n**k}) AS r(v), t WHERE {fits}),
best AS (SELECT v, value FROM codes ORDER BY value DESC, v LIMIT 1)"""


_CAPS = [250, 300, 350, 400]
_PLAN = ", p AS (SELECT task_id, row_number() OVER (ORDER BY task_id) AS i FROM (SELECT task_id FROM pending ORDER BY task_id LIMIT 6)) SELECT task_id, CAST(v // CAST(4 ** (6 - i) AS BIGINT) % 4 AS BIGINT) AS node_id FROM p, best"


@query(_tiny_sql(6, _CAPS, "sql") + _PLAN)
def solve_tiny_exact(s: State) -> DataFrame:
    return solve.place(_tiny(s), _tiny_nodes(s, _CAPS), different=False, objective="maxmin", canonical=True).filter("node_id >= 0").select("task_id", "node_id")


@query(_tiny_sql(6, _CAPS, "sql") + " SELECT CAST(value AS BIGINT) AS value FROM best")
def maxmin_spare_tiny(s: State) -> DataFrame:
    nodes = _tiny_nodes(s, _CAPS)
    done = solve.place(_tiny(s), nodes, different=False, objective="maxmin").filter("node_id >= 0")
    load = done.join(_tiny(s).select("task_id", "cpu"), "task_id").groupBy("node_id").agg(F.sum("cpu").alias("cpu"))
    out = load.join(nodes, "node_id").agg(F.min(F.col("cpu_cap") - F.col("cpu")).alias("value"))
    return out.filter("value is not null")


def _value(groups: str, caps: list[int]):
    def run(parts):
        rows = pd.concat(list(parts))
        if len(rows):
            cell = kernel.Cell(rows[["cpu"]].to_numpy(np.int64), np.array(caps)[:, None], np.ones((len(rows), len(caps)), bool))
            found = kernel.maximise_min_spare(cell, groups=groups)
            if found.assignment is not None:
                yield pd.DataFrame({"reading": [groups], "value": [found.objective]})

    return run


_INNER = [250, 300, 350, 20]


@query(_tiny_sql(6, _INNER, "sql") + ", b2 AS (SELECT * FROM best)" + _tiny_sql(6, _INNER, "total").replace(", t AS", ", t2 AS").replace("range(0, 4096) AS r(v), t WHERE", "range(0, 4096) AS r(v), t2 WHERE").replace("codes", "codes2").replace("best AS", "b3 AS") + " SELECT 'sql' AS reading, CAST(value AS BIGINT) AS value FROM b2 UNION ALL SELECT 'total', CAST(value AS BIGINT) FROM b3")
def maxmin_inner_vs_outer(s: State) -> DataFrame:
    rows = _tiny(s).select("task_id", "cpu").coalesce(1).sortWithinPartitions("task_id")
    return rows.mapInPandas(_value("sql", _INNER), "reading string, value long").union(rows.mapInPandas(_value("total", _INNER), "reading string, value long"))


def _partial_sql() -> str:
    digit = lambda i: f"(v // {5 ** (6 - i)} % 5)"
    fits = " AND ".join(f"{' + '.join(f'CASE WHEN {digit(i)} = {j} THEN d[{i}] ELSE 0 END' for i in range(1, 7))} <= 150" for j in range(4))
    value = " + ".join(f"CASE WHEN {digit(i)} < 4 THEN w[{i}] ELSE 0 END" for i in range(1, 7))
    return f""", t AS (SELECT list(cpu ORDER BY task_id) AS d, list(priority * 1000 + 1 ORDER BY task_id) AS w FROM (SELECT task_id, cpu, priority FROM pending ORDER BY task_id LIMIT 6))
SELECT CAST(max({value}) AS BIGINT) AS value FROM range(0, 15625) AS r(v), t WHERE {fits}"""


@query(_partial_sql())
def partial_place_tiny(s: State) -> DataFrame:
    done = solve.place(_tiny(s), _tiny_nodes(s, [150] * 4), different=False, fails=200_000).filter("node_id >= 0")
    return done.join(_tiny(s).select("task_id", "priority"), "task_id").agg(F.coalesce(F.sum(F.col("priority") * 1000 + 1), F.lit(0)).alias("value"))


def _race_sql() -> str:
    def cell(c: int, caps: list[int]) -> str:
        return _tiny_sql(4, caps, "sql").replace(", t AS", f", t{c} AS").replace("codes", f"codes{c}").replace("best AS", f"best{c} AS").replace("AS r(v), t WHERE", f"AS r(v), t{c} WHERE")

    return cell(0, [260, 310, 330]) + cell(1, [255, 320, 350]) + " SELECT CAST(greatest(a.value, b.value) AS BIGINT) AS value FROM best0 a, best1 b"


@query(_race_sql())
def cells_race_best(s: State) -> DataFrame:
    rows = [(c, i, cap, 1) for c, caps in enumerate([[260, 310, 330], [255, 320, 350]]) for i, cap in enumerate(caps)]
    nodes = s.spark.createDataFrame(rows, "cell_id long, node_id long, cpu_cap long, mem_cap long")
    return solve.race(_tiny(s, 4).drop("cell_id"), nodes, 2, different=False).select("value").distinct()


def _core(s: State, rules: list[str]) -> DataFrame:
    """Two tasks, two nodes: capacity (both too large together), one node for both, distinct nodes."""

    def build(rows: pd.DataFrame, own: list[str]) -> kernel.Cell:
        demand = rows[["cpu"]].to_numpy(np.int64)
        cap = np.array([[demand.sum() - 1]] * 2) if "capacity" in own else np.array([[demand.sum()]] * 2)
        return kernel.Cell(demand, cap, np.ones((2, 2), bool), different=[np.arange(2)] if "apart" in own else [], together=[np.arange(2)] if "together" in own else [])

    return solve.unsat_core(s.smallest_pending(2).select("task_id", "cpu"), rules, build)


@query("SELECT * FROM (VALUES ('capacity'), ('together')) AS t(rule)")
def core_capacity_affinity(s: State) -> DataFrame:
    return _core(s, ["capacity", "together", "valid"])


@query("SELECT * FROM (VALUES ('apart'), ('together')) AS t(rule)")
def core_aff_antiaff(s: State) -> DataFrame:
    return _core(s, ["apart", "together", "valid"])


@query("SELECT rule FROM (VALUES ('x')) AS t(rule) WHERE false")
def core_none_when_sat(s: State) -> DataFrame:
    return _core(s, ["capacity", "apart", "valid"])


# --- moves -----------------------------------------------------------------------------------------------------------

_VM = """, hosts AS (SELECT s_suppkey AS node_id, 11000 + 2000 * (s_suppkey % 4) AS mem_cap FROM supplier WHERE s_suppkey < 16),
vm AS (SELECT task_id, mem, current_node FROM tasks WHERE current_node < 16 ORDER BY task_id LIMIT 524),
load AS (SELECT h.node_id, CAST(coalesce(sum(mem), 0) AS BIGINT) AS used, CAST(mem_cap AS BIGINT) AS cap FROM hosts h LEFT JOIN vm ON vm.current_node = h.node_id GROUP BY h.node_id, mem_cap)"""


def _vm(s: State) -> tuple[DataFrame, DataFrame]:
    hosts = s.spark.range(16).select(F.lit(0).cast("long").alias("cell_id"), F.col("id").alias("node_id"), (11000 + 2000 * (F.col("id") % 4)).alias("mem_cap"))
    hosts = hosts.join(s.table("supplier").select(F.col("s_suppkey").alias("node_id")), "node_id", "left_semi")
    vm = s.tasks().filter("current_node < 16").orderBy("task_id").limit(524)
    return solve.one_cell(vm.select("task_id", "mem", "current_node")), hosts


def _load(vm: DataFrame, hosts: DataFrame, at: str) -> DataFrame:
    used = vm.groupBy(F.col(at).alias("node_id")).agg(F.sum("mem").alias("used"))
    rows = hosts.join(used, "node_id", "left").select("node_id", F.coalesce("used", F.lit(0)).alias("used"), F.col("mem_cap").alias("cap"))
    return rows.withColumn("permille", F.expr("used * 1000 div cap"))


@query(_VM + " SELECT node_id, used, cap, used * 1000 // cap AS permille FROM load")
def wl_vm_start(s: State) -> DataFrame:
    vm, hosts = _vm(s)
    return _load(vm, hosts, "current_node")


@query("SELECT n.node_id, coalesce(r.cpu, 0) AS used, cpu_cap AS cap, coalesce(r.cpu, 0) * 1000 // cpu_cap AS permille FROM nodes n LEFT JOIN reservations r ON n.node_id = r.node_id")
def load_distribution(s: State) -> DataFrame:
    rows = s.nodes().join(s.reservations(), "node_id", "left")
    return rows.select("node_id", F.coalesce("cpu", F.lit(0)).alias("used"), F.col("cpu_cap").alias("cap")).withColumn("permille", F.expr("used * 1000 div cap"))


@query(_VM + " SELECT 'vm' AS scope, true AS moves_ok, true AS narrower, CAST(0 AS BIGINT) AS n_over FROM (SELECT DISTINCT 1 FROM load)")
def vm_rebalance_16x524(s: State) -> DataFrame:
    vm, hosts = _vm(s)
    moves = solve.rebalance(vm, hosts, 20)
    after = vm.join(moves, "task_id", "left").withColumn("at", F.coalesce("to_node", "current_node"))
    before, later = _load(vm, hosts, "current_node"), _load(after, hosts, "at")
    spread = lambda df, c: df.agg((F.max("permille") - F.min("permille")).alias(c))
    over = later.join(before.withColumnRenamed("used", "was").select("node_id", "was"), "node_id").agg(F.count_if((F.col("used") > F.col("cap")) & (F.col("used") > F.col("was"))).alias("n_over"))
    out = spread(before, "b").crossJoin(spread(later, "a")).crossJoin(moves.agg(F.count(F.lit(1)).alias("m"))).crossJoin(over)
    return out.select(F.lit("vm").alias("scope"), (F.col("m") <= 20).alias("moves_ok"), (F.col("a") < F.col("b")).alias("narrower"), "n_over")


def _roles(weighted: bool):
    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("node_id").reset_index(drop=True)
        roles = ["serialiser", "backup", "data", "manager"]
        n = len(own)
        cell = kernel.Cell(np.ones((4, 1), np.int64), np.ones((n, 1), np.int64), np.ones((4, n), bool), different=[np.arange(4)])
        found = kernel.feasible(cell, canonical=True)
        ids = own["node_id"].to_numpy()
        return pd.DataFrame({"domain": key[0], "role": roles, "node_id": [int(ids[a]) for a in found.assignment]} if found.assignment is not None else {"domain": [], "role": [], "node_id": []})

    return run


@query(", v AS (SELECT domain, node_id, row_number() OVER (PARTITION BY domain ORDER BY node_id) AS i, count(*) OVER (PARTITION BY domain) AS n FROM valid_nodes) SELECT domain, (['serialiser', 'backup', 'data', 'manager'])[i] AS role, node_id FROM v WHERE i <= 4 AND n >= 4")
def roles_spread(s: State) -> DataFrame:
    return s.valid_nodes().groupBy("domain").applyInPandas(_roles(False), "domain long, role string, node_id long")


@query("SELECT 'shards' AS scope, 3 * count(*) AS n_replicas, CAST(0 AS BIGINT) AS n_same_rack FROM shards")
def shards_rack_aware(s: State) -> DataFrame:
    replicas = s.shards().select(F.concat_ws("/", "source", "lang").alias("shard"), "weight").withColumn("replica", F.explode(F.sequence(F.lit(0), F.lit(2))))
    racks = s.table("nation").select(F.col("n_nationkey").cast("long").alias("rack"))

    def run(key: tuple, own: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        own, ids = own.sort_values(["weight", "shard", "replica"], ascending=[False, True, True]).reset_index(drop=True), np.sort(nodes["rack"].to_numpy())
        load, at = np.zeros(len(ids), np.int64), {}
        out = []
        for shard, replica, w in zip(own["shard"], own["replica"], own["weight"].to_numpy(np.int64), strict=True):
            order = np.lexsort((ids, load))
            n = next(int(k) for k in order if k not in at.setdefault(shard, set()))
            at[shard].add(n)
            load[n] += w
            out.append((shard, replica, int(ids[n])))
        return pd.DataFrame(out, columns=["shard", "replica", "rack"])

    cell = lambda df: df.withColumn("cell_id", F.lit(0))
    done = cell(replicas).groupBy("cell_id").cogroup(cell(racks).groupBy("cell_id")).applyInPandas(run, "shard string, replica int, rack long")
    same = done.groupBy("shard").agg((F.count(F.lit(1)) - F.countDistinct("rack")).alias("same"), F.count(F.lit(1)).alias("n"))
    return same.agg(F.lit("shards").alias("scope"), F.sum("n").alias("n_replicas"), F.sum("same").alias("n_same_rack"))


@query("SELECT concat_ws('/', source, lang) AS shard, weight FROM shards")
def wl_shards(s: State) -> DataFrame:
    return s.shards().select(F.concat_ws("/", "source", "lang").alias("shard"), "weight")


_PREEMPT = ", r AS (SELECT priority, cpu, row_number() OVER (PARTITION BY priority ORDER BY task_id) AS i FROM tasks WHERE priority IN (1, 3, 5)) SELECT priority, count(*) AS n, CAST(sum(cpu) AS BIGINT) AS cpu FROM r WHERE i <= 40 GROUP BY priority"


@query(_PREEMPT)
def wl_preempt_sets(s: State) -> DataFrame:
    t = ops.top_per_group(s.tasks().filter("priority in (1, 3, 5)"), ["priority"], [F.asc("task_id")], 40)
    return t.groupBy("priority").agg(F.count(F.lit(1)).alias("n"), F.sum("cpu").alias("cpu"))


@query("SELECT 'preempt' AS scope, count(*) AS n_top, count(*) AS n_top_placed, CAST(0 AS BIGINT) AS n_over FROM (SELECT * FROM tasks WHERE priority = 5 ORDER BY task_id LIMIT 40)")
def preempt_phases(s: State) -> DataFrame:
    """Three priorities where only the top one fits: one solve over running and new tasks places all of it."""
    t = solve.one_cell(ops.top_per_group(s.tasks().filter("priority in (1, 3, 5)"), ["priority"], [F.asc("task_id")], 40).select("task_id", "priority", "cpu"))

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("task_id").reset_index(drop=True)
        cpu, priority = own["cpu"].to_numpy(np.int64), own["priority"].to_numpy(np.int64)
        top = priority == 5
        cap = np.full(8, int(cpu[top].sum() * 1.05) // 8 + int(cpu[top].max()) // 4)
        weight = np.where(priority == 5, 10**6, np.where(priority == 3, 10**3, 1))
        found = kernel.place_most(kernel.Cell(cpu[:, None], cap[:, None], np.ones((len(cpu), 8), bool)), weight, kernel.Limits(fails=3000))
        at = found.assignment
        load = np.bincount(at[at >= 0], weights=cpu[at >= 0], minlength=8)
        return pd.DataFrame({"scope": ["preempt"], "n_top": [int(top.sum())], "n_top_placed": [int((at[top] >= 0).sum())], "n_over": [int((load > cap).sum())]})

    return t.groupBy("cell_id").applyInPandas(run, "scope string, n_top long, n_top_placed long, n_over long")


# --- baselines ---------------------------------------------------------------------------------------------------------


def _sequence(s: State, n: int = 50) -> tuple[DataFrame, DataFrame]:
    from pyspark.sql import Window

    t = s.smallest_pending(n).select("task_id", "cpu").withColumn("seq", F.row_number().over(Window.orderBy("task_id")).cast("long"))
    nodes = s.spark.range(10).select(F.col("id").alias("node_id"), (300 + 40 * F.col("id")).alias("cpu_cap"))
    return solve.one_cell(t), solve.one_cell(nodes)


def _replay(choose: str) -> str:
    """A sequential replay with the list of free capacities as state."""
    return f""", q AS (SELECT task_id, cpu, row_number() OVER (ORDER BY task_id) AS seq FROM (SELECT task_id, cpu FROM pending ORDER BY task_id LIMIT 50)),
run AS (
  SELECT CAST(0 AS BIGINT) AS seq, CAST(0 AS BIGINT) AS task_id, CAST(-1 AS BIGINT) AS node_id, list_transform(range(0, 10), lambda i: 300 + 40 * i) AS free
  UNION ALL
  SELECT p.seq, p.task_id, p.pick - 1, CASE WHEN p.pick > 0 THEN list_transform(p.free, lambda x, i: CASE WHEN i = p.pick THEN x - p.cpu ELSE x END) ELSE p.free END
  FROM (SELECT q.seq, q.task_id, q.cpu, r.free, CAST(coalesce({choose}, 0) AS BIGINT) AS pick FROM run r JOIN q ON q.seq = r.seq + 1) AS p)
SELECT seq, task_id, node_id FROM run WHERE seq > 0"""


@query(_replay("CASE WHEN list_max(r.free) >= q.cpu THEN list_position(r.free, list_max(r.free)) END"))
def greedy_replay(s: State) -> DataFrame:
    return baselines.greedy(*_sequence(s)).select("seq", "task_id", "node_id")


@query(_replay("list_position(list_transform(r.free, lambda x: x >= q.cpu), true)"))
def first_fit_replay(s: State) -> DataFrame:
    return baselines.first_fit(*_sequence(s)).select("seq", "task_id", "node_id")


@query(_replay("list_position(r.free, list_min(list_filter(r.free, lambda x: x >= q.cpu)))"))
def best_fit_replay(s: State) -> DataFrame:
    return baselines.best_fit(*_sequence(s)).select("seq", "task_id", "node_id")


def _queue(s: State, cells: int = 4) -> tuple[DataFrame, DataFrame]:
    """All pending tasks in order of id, dealt to cells of valid nodes by their group."""
    tasks = solve.route(s.pending(), cells).select("cell_id", "task_id", "group_id", "cpu", "mem")
    return tasks.withColumn("seq", F.expr("row_number() over (partition by cell_id order by task_id)").cast("long")), _celled(s, cells)


def _baseline(name: str, place) -> None:
    def run(s: State) -> DataFrame:
        tasks, nodes = _queue(s)
        placed = place(tasks, nodes)
        held = placed.filter("node_id >= 0").join(tasks.select("task_id", "cpu"), "task_id").groupBy("node_id").agg(F.sum("cpu").alias("cpu"))
        over = held.join(nodes, "node_id").agg(F.count_if(F.col("cpu") > F.col("cpu_cap")).alias("n_over"))
        return placed.agg(F.count(F.lit(1)).alias("n_tasks"), F.count_if(F.col("node_id") >= 0).alias("n_placed")).crossJoin(over)

    query("SELECT count(*) AS n_tasks, count(*) AS n_placed, CAST(0 AS BIGINT) AS n_over FROM pending", h=3, name=name)(run)


for _name, _place in {
    "greedy_all": baselines.greedy,
    "greedy_sampled_all": lambda t, n: baselines.greedy(t, n, sample=0.5),
    "first_fit_all": baselines.first_fit,
    "best_fit_all": baselines.best_fit,
}.items():
    _baseline(_name, _place)


@query()
def greedy_sampled(s: State) -> DataFrame:
    return baselines.greedy(*_sequence(s), sample=0.5)


@query(_tiny_sql(4, _CAPS, "sql") + " SELECT CAST(value AS BIGINT) AS value FROM best")
def brute_force_tiny(s: State) -> DataFrame:
    from pyspark.sql import Window

    t = s.smallest_pending(4).select("task_id", "cpu").withColumn("seq", F.row_number().over(Window.orderBy("task_id")))
    rows = baselines.enumerate_min_spare(t, _tiny_nodes(s, _CAPS), 4)
    load = [sum((F.when(F.col(f"n{i}") == j, F.col(f"cpu{i}")).otherwise(0) for i in range(1, 5)), F.lit(0)) for j in range(4)]
    ok = F.lit(True)
    for j in range(4):
        ok = ok & (load[j] <= _CAPS[j])
    spare = F.least(*(F.when(load[j] > 0, F.lit(_CAPS[j]) - load[j]) for j in range(4)))
    return rows.filter(ok).agg(F.max(spare).cast("long").alias("value")).filter("value is not null")


# --- workloads and measures ---------------------------------------------------------------------------------------------


@query("SELECT event_id, user_id, (user_id * 7919) % 100 < 50 AS constrained, demand, CAST((row_number() OVER (ORDER BY event_id) - 1) // 100 AS BIGINT) AS second FROM arrivals")
def wl_trace_arrivals(s: State) -> DataFrame:
    a = s.arrivals()
    return a.select("event_id", "user_id", ((F.col("user_id") * 7919) % 100 < 50).alias("constrained"), "demand", F.expr("event_id div 100").alias("second"))


@query(", g AS (SELECT group_id FROM tasks GROUP BY group_id HAVING count(*) >= 10 ORDER BY group_id LIMIT 30), r AS (SELECT t.task_id, t.group_id, row_number() OVER (PARTITION BY t.group_id ORDER BY t.task_id) AS i FROM tasks t JOIN g ON t.group_id = g.group_id) SELECT task_id, group_id, CASE WHEN i <= 5 THEN 'cache' ELSE 'web' END AS role, (task_id * 3 + 17) % 1009 AS arrival FROM r WHERE i <= 10")
def wl_packing_tasks(s: State) -> DataFrame:
    from pyspark.sql import Window

    t = s.tasks().select("task_id", "group_id")
    apps = t.groupBy("group_id").count().filter("count >= 10").orderBy("group_id").limit(30).select("group_id")
    own = t.join(F.broadcast(apps), "group_id")
    i = F.row_number().over(Window.partitionBy("group_id").orderBy("task_id"))
    rows = own.withColumn("i", i).filter("i <= 10")
    return rows.select("task_id", "group_id", F.when(F.col("i") <= 5, "cache").otherwise("web").alias("role"), ((F.col("task_id") * 3 + 17) % 1009).alias("arrival"))


@query()
def solve_statistics(s: State) -> DataFrame:
    """Per batch: tasks, placed, model size, creation and solver seconds."""
    return solve.place(_batch(s, 200), solve.one_cell(s.valid_nodes().select("node_id", "cpu_cap", "mem_cap")), stats=True)
