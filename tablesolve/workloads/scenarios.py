"""Reconfiguration, packing and backend scenarios, and operators that need user code."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from tablesolve import baselines, kernel, plans, solve, spec
from tablesolve import operators as ops
from tablesolve.scenario import State
from tablesolve.workloads._registry import query
from tablesolve.workloads.decisions import _load, _state_tables, _vm

# --- soft rules together ---------------------------------------------------------------------------------


def _soft_parts() -> spec.SpecParts:
    out = spec.SpecParts()
    for n in spec.policy_names():
        if n.startswith("s"):
            out.rules += spec.load_policy(n).rules
    return out


def _soft_sql() -> str:
    rules = _soft_parts().rules
    own = "".join(f", {r.name} AS ({r.rows})" for r in rules if r.kind == "view")
    return own + " " + " UNION ALL ".join(f"SELECT '{r.name}' AS rule, CAST(coalesce(value, 0) AS BIGINT) AS value FROM ({r.rows}) AS t" for r in rules if r.kind == "soft")


@query(_soft_sql())
def audit_soft_all(s: State) -> DataFrame:
    return spec.audit_soft(s.spark, _soft_parts(), _state_tables(s))


# --- preemption and de-scheduling ---------------------------------------------------------------------------


@query("""SELECT * FROM (
  SELECT unnest((SELECT list(o_orderkey ORDER BY o_orderkey) FROM (SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 2))) AS task_id, unnest([a, b]) AS node_id FROM (
    SELECT v // 3 - 1 AS a, v % 3 - 1 AS b FROM range(0, 9) AS r(v)
    WHERE a IN (-1, 0) AND NOT (a >= 0 AND b >= 0) ORDER BY (a >= 0)::INT * 10 + (b >= 0)::INT DESC, v LIMIT 1))""")
def preempt_fig3(s: State) -> DataFrame:
    """Two tasks that repel each other by zone, two nodes of one zone: the lesser one goes."""

    def run(parts):
        rows = pd.concat(list(parts)).sort_values("id")
        cell = kernel.Cell(np.ones((2, 1), np.int64), np.ones((2, 1), np.int64), np.array([[True, False], [True, True]]), different=[np.arange(2)], classes=np.zeros(2, int))
        found = kernel.place_most(cell, np.array([10, 1]), bound=np.array([-1, 1]), max_null=1)
        yield pd.DataFrame({"task_id": rows["id"].to_numpy(), "node_id": found.assignment})

    first = s.table("orders").select(F.col("o_orderkey").alias("id")).orderBy("id").limit(2)
    return first.coalesce(1).mapInPandas(run, "task_id long, node_id long")


_HOT = """, load AS (SELECT n.node_id, cpu_cap, r.cpu FROM nodes n JOIN reservations r ON n.node_id = r.node_id WHERE r.cpu > cpu_cap),
e AS (SELECT l.node_id, t.task_id, t.cpu, l.cpu - l.cpu_cap AS excess,
      coalesce(sum(t.cpu) OVER (PARTITION BY l.node_id ORDER BY t.priority, t.task_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
      FROM running t JOIN load l ON t.current_node = l.node_id)
SELECT node_id, count(*) AS n_ended, CAST(sum(cpu) - min(excess) AS BIGINT) AS slack FROM e WHERE before < excess GROUP BY node_id"""


@query(_HOT)
def deschedule_hot(s: State) -> DataFrame:
    """Of each node over its capacity, the least urgent tasks end until the rest fits."""
    load = s.nodes().join(s.reservations().withColumnRenamed("cpu", "used"), "node_id").select("node_id", (F.col("used") - F.col("cpu_cap")).alias("excess")).filter("excess > 0")
    own = s.running().select(F.col("current_node").alias("node_id"), "task_id", "cpu", "priority").join(F.broadcast(load), "node_id")
    w = Window.partitionBy("node_id").orderBy("priority", "task_id").rowsBetween(Window.unboundedPreceding, -1)
    ended = own.withColumn("before", F.coalesce(F.sum("cpu").over(w), F.lit(0))).filter("before < excess")
    return ended.groupBy("node_id").agg(F.count(F.lit(1)).alias("n_ended"), (F.sum("cpu") - F.min("excess")).alias("slack"))


@query()
def preempt_baseline_rounds(s: State) -> DataFrame:
    """Rounds until the top set sits, one by one with backoff, and tasks of it that one solve places."""
    t = ops.top_per_group(s.tasks().filter("priority in (1, 3, 5)"), ["priority"], [F.asc("task_id")], 40).select("task_id", "priority", "cpu")

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("task_id").reset_index(drop=True)
        cpu, priority = own["cpu"].to_numpy(np.int64), own["priority"].to_numpy(np.int64)
        top = priority == 5
        cap = np.full(8, int(cpu[top].sum() * 1.05) // 8 + int(cpu[top].max()) // 4)
        _, rounds = baselines.greedy_preempt(priority, cpu, cap)
        weight = np.where(priority == 5, 10**6, np.where(priority == 3, 10**3, 1))
        found = kernel.place_most(kernel.Cell(cpu[:, None], cap[:, None], np.ones((len(cpu), 8), bool)), weight, kernel.Limits(fails=3000))
        return pd.DataFrame({"baseline_rounds": [rounds], "solver_rounds": [1], "n_top": [int(top.sum())], "n_top_placed": [int((found.assignment[top] >= 0).sum())]})

    return solve.one_cell(t).groupBy("cell_id").applyInPandas(run, "baseline_rounds long, solver_rounds long, n_top long, n_top_placed long")


# --- moves ---------------------------------------------------------------------------------------------------------

_TINY_VM = """, t AS (SELECT list(mem ORDER BY task_id) AS m, list(current_node ORDER BY task_id) AS c FROM (SELECT task_id, mem, current_node FROM tasks WHERE current_node < 3 ORDER BY task_id LIMIT 6)),
x AS (SELECT v, [v // 243 % 3, v // 81 % 3, v // 27 % 3, v // 9 % 3, v // 3 % 3, v % 3] AS pos, m, c FROM range(0, 729) AS r(v), t),
y AS (SELECT v, len(list_filter(range(1, 7), lambda i: pos[i] <> c[i])) AS moves,
      list_transform([0, 1, 2], lambda n: CAST(list_sum(list_transform(range(1, 7), lambda i: CASE WHEN pos[i] = n THEN m[i] ELSE 0 END)) AS BIGINT) * 1000000 // (1000 + 200 * n)) AS part FROM x)
SELECT CAST(min(list_max(part) - list_min(part)) AS BIGINT) AS spread FROM y WHERE moves <= 2"""


@query(_TINY_VM)
def vm_rebalance_tiny(s: State) -> DataFrame:
    rows = s.tasks().filter("current_node < 3").orderBy("task_id").limit(6).select("task_id", "mem", "current_node")

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("task_id")
        at, size = own["current_node"].to_numpy(np.int64), own["mem"].to_numpy(np.int64)
        found = kernel.rebalance_exact(at, size, np.array([1000, 1200, 1400]), 2)
        return pd.DataFrame({"spread": [found.objective]})

    return solve.one_cell(rows).groupBy("cell_id").applyInPandas(run, "spread long")


@query()
def vm_hillclimb(s: State) -> DataFrame:
    """Utilisation range in parts per million: at the start, after hill climbing, after the solver; moves."""
    vm, hosts = _vm(s)

    def run(key: tuple, own: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        own, nodes = own.sort_values("task_id"), nodes.sort_values("node_id")
        at = np.searchsorted(nodes["node_id"].to_numpy(), own["current_node"].to_numpy(np.int64))
        size, cap = own["mem"].to_numpy(np.int64), nodes["mem_cap"].to_numpy(np.int64)
        out = []
        for name, x in (("start", at), ("hill_climb", baselines.hill_climb(at, size, cap, 20)), ("solver", kernel.rebalance(at, size, cap, 20).assignment)):
            load = np.bincount(x, weights=size, minlength=len(cap)).astype(np.int64)
            out.append((name, kernel.utilisation_range(load, cap), int((x != at).sum())))
        return pd.DataFrame(out, columns=["method", "ppm_range", "moves"])

    return vm.groupBy("cell_id").cogroup(hosts.groupBy("cell_id")).applyInPandas(run, "method string, ppm_range long, moves long")


@query()
def load_before_after(s: State) -> DataFrame:
    vm, hosts = _vm(s)
    after = vm.join(solve.rebalance(vm, hosts, 20), "task_id", "left").withColumn("at", F.coalesce("to_node", "current_node"))
    before = _load(vm, hosts, "current_node").select("node_id", F.col("permille").alias("permille_before"))
    return before.join(_load(after, hosts, "at").select("node_id", F.col("permille").alias("permille_after")), "node_id")


# --- roles and packing ------------------------------------------------------------------------------------------------


@query(", v AS (SELECT domain, node_id, row_number() OVER (PARTITION BY domain ORDER BY node_id) AS i FROM valid_nodes), d AS (SELECT domain, node_id, row_number() OVER (PARTITION BY domain ORDER BY node_id) AS i, count(*) OVER (PARTITION BY domain) AS n FROM v WHERE i > 1) SELECT domain, (['serialiser', 'backup', 'data', 'manager'])[i] AS role, node_id FROM d WHERE i <= 4 AND n >= 4")
def roles_failover(s: State) -> DataFrame:
    """The first node of each domain dies; its roles are placed again on what is left."""
    from tablesolve.workloads.decisions import _roles

    first = s.valid_nodes().groupBy("domain").agg(F.min("node_id").alias("node_id")).select("node_id")
    alive = s.valid_nodes().join(F.broadcast(first), "node_id", "left_anti")
    return alive.groupBy("domain").applyInPandas(_roles(False), "domain long, role string, node_id long")


def pack_run(demand: np.ndarray, apps: np.ndarray, caches: np.ndarray, order: np.ndarray, nodes: int, slack: float) -> tuple[int, int]:
    """Tasks that one-at-a-time placement and that batches of the kernel place, of one arrival order.

    Each app has caches on distinct nodes and as many web tasks, each beside a cache of its app, on
    distinct nodes too. A batch is the five apps that arrive next; the kernel gets their 50 tasks, the
    rules as groups, and what is left of the nodes. It is told which web task goes with which cache.
    """
    cap = int(slack * demand.sum() / nodes)
    free, held, placed = np.full(nodes, cap), {}, 0
    for i in order:
        kind = (apps[i], bool(caches[i]))
        ok = free >= demand[i]
        ok[list(held.get(kind, ()))] = False
        if not caches[i]:
            beside = np.zeros(nodes, bool)
            beside[list(held.get((apps[i], True), ()))] = True
            ok &= beside
        if ok.any():
            n = int(np.where(ok, free, -1).argmax())
            free[n] -= demand[i]
            held.setdefault(kind, set()).add(n)
            placed += 1
    free, joint = np.full((nodes, 1), cap), 0
    arrived = list(dict.fromkeys(apps[order]))
    for k in range(0, len(arrived), 5):
        own = np.flatnonzero(np.isin(apps, arrived[k : k + 5]))
        where = {int(i): n for n, i in enumerate(own)}
        different, together = [], []
        for a in arrived[k : k + 5]:
            cache = sorted(np.flatnonzero((apps == a) & caches), key=lambda i: (-demand[i], i))
            web = sorted(np.flatnonzero((apps == a) & ~caches), key=lambda i: (demand[i], i))
            different += [np.array([where[int(i)] for i in kind]) for kind in (cache, web)]
            together += [np.array([where[int(c)], where[int(w)]]) for c, w in zip(cache, web, strict=True)]
        cell = kernel.Cell(demand[own][:, None], free, np.ones((len(own), nodes), bool), different=different, together=together)
        found = kernel.feasible(cell, kernel.Limits(fails=2000), order="spare")
        if found.assignment is None:
            found = kernel.feasible(cell, kernel.Limits(fails=2000), order="tight")
        if found.assignment is None:
            found = kernel.place_most(cell, np.ones(len(own), np.int64), kernel.Limits(fails=2000))
        at = found.assignment if found.assignment is not None else np.full(len(own), -1)
        free = free.copy()
        np.subtract.at(free, at[at >= 0], demand[own][at >= 0][:, None])
        joint += int((at >= 0).sum())
    return placed, joint


def _packing(s: State, slack: float) -> DataFrame:
    t = s.tasks().select("task_id", "group_id")
    apps = t.groupBy("group_id").count().filter("count >= 10").orderBy("group_id").limit(30).select("group_id")
    rows = t.join(F.broadcast(apps), "group_id").withColumn("i", F.row_number().over(Window.partitionBy("group_id").orderBy("task_id"))).filter("i <= 10")
    total = s.table("events").agg(F.count(F.lit(1)).alias("n_events"))
    demand = s.arrivals().select(F.col("event_id").alias("e"), "demand")
    rows = rows.crossJoin(F.broadcast(total)).withColumn("e", F.col("task_id") % F.col("n_events")).join(demand, "e")
    runs = s.spark.range(35).withColumnRenamed("id", "run")

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("task_id").reset_index(drop=True)
        r, ids = int(key[0]), own["task_id"].to_numpy(np.int64)
        caches = (own["i"] <= 5).to_numpy()
        order = np.lexsort((ids, (ids * (2 * r + 3) + 17 * r) % 1009, ~caches))
        placed, joint = pack_run(own["demand"].to_numpy(np.int64), own["group_id"].to_numpy(), caches, order, 24, slack)
        return pd.DataFrame({"run": [r], "n_tasks": [len(own)], "n_greedy": [placed], "n_joint": [joint]})

    return rows.crossJoin(F.broadcast(runs)).groupBy("run").applyInPandas(run, "run long, n_tasks long, n_greedy long, n_joint long")


@query()
def packing_efficiency(s: State) -> DataFrame:
    """Per slack: runs of 35 in which all tasks are placed, and the worst run's share in thousandths."""
    out = None
    for slack in (1.1, 1.35, 1.55, 1.6):
        rows = _packing(s, slack)
        full = lambda c: F.count_if(F.col(c) == F.col("n_tasks"))
        worst = lambda c: F.min(F.expr(f"{c} * 1000 div n_tasks"))
        one = rows.agg(F.lit(slack).alias("slack"), full("n_greedy").alias("full_greedy"), full("n_joint").alias("full_joint"), worst("n_greedy").alias("worst_greedy"), worst("n_joint").alias("worst_joint"))
        out = one if out is None else out.unionByName(one)
    return out


# --- solver limits and the text backend -----------------------------------------------------------------------------------


@query("SELECT true AS within_gap, count(*) AS n_tasks FROM (SELECT * FROM pending ORDER BY task_id LIMIT 6)")
def gap_respected(s: State) -> DataFrame:
    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        demand = own.sort_values("task_id")["cpu"].to_numpy(np.int64)[:, None]
        cell = kernel.Cell(demand, np.array([[250], [300], [350], [400]]), np.ones((len(demand), 4), bool))
        best, near = kernel.maximise_min_spare(cell), kernel.maximise_min_spare(cell, kernel.Limits(gap=10))
        return pd.DataFrame({"within_gap": [best.objective - near.objective <= 10], "n_tasks": [len(demand)]})

    return solve.one_cell(s.smallest_pending(6).select("task_id", "cpu")).groupBy("cell_id").applyInPandas(run, "within_gap boolean, n_tasks long")


@query()
def text_backend_lines(s: State) -> DataFrame:
    return plans.emit_text(s.smallest_pending(50), s.valid_nodes())


@query()
def spec_dependency_rows(s: State) -> DataFrame:
    """Which relation each rule reads, and how many rows that relation has."""
    model = spec.compile_model(s.spark, (spec.POLICIES / "placement.sql").read_text())
    rows = [(r.name, u, model.tainted[r.name]) for r in model.parts.rules for u in sorted(r.uses)]
    found = s.spark.createDataFrame(rows, "rule string, reads string, tainted boolean")
    sizes = None
    for name, df in {"tasks": s.pending(), "nodes": s.nodes(), "valid_nodes": s.valid_nodes()}.items():
        one = df.agg(F.lit(name).alias("reads"), F.count(F.lit(1)).alias("n_rows"))
        sizes = one if sizes is None else sizes.unionByName(one)
    return found.join(F.broadcast(sizes), "reads", "left")


# --- user code --------------------------------------------------------------------------------------------------------------


@query("SELECT group_id, count(*) = count(DISTINCT current_node) AS distinct_nodes FROM running GROUP BY group_id")
def udaf_all_different(s: State) -> DataFrame:
    @pandas_udf("boolean")
    def different(v: pd.Series) -> bool:
        return bool(v.is_unique)

    return s.running().groupBy("group_id").agg(different("current_node").alias("distinct_nodes"))


@query(", z AS (SELECT volume_zone, min(task_id) AS lo FROM pending GROUP BY volume_zone) SELECT z.volume_zone, r.v AS node_id FROM z, LATERAL (SELECT unnest(range(lo % 5, lo % 5 + 3)) AS v) r")
def udtf_expand_domain(s: State) -> DataFrame:
    @udtf(returnType="node_id bigint")
    class Expand:
        def eval(self, lo: int, n: int):
            for k in range(n):
                yield (lo + k,)

    s.spark.udtf.register("expand_domain", Expand)
    zones = s.pending().groupBy("volume_zone").agg((F.min("task_id") % 5).alias("lo"))
    return s.spark.sql("select z.volume_zone, e.node_id from {z} as z, lateral expand_domain(z.lo, 3) as e", z=zones)


@query(""", q AS (SELECT cpu, row_number() OVER (ORDER BY task_id) AS seq FROM (SELECT task_id, cpu FROM pending ORDER BY task_id LIMIT 20)),
run AS (SELECT CAST(0 AS BIGINT) AS seq, CAST(0 AS BIGINT) AS node_id, CAST(500 AS BIGINT) AS free
  UNION ALL SELECT q.seq, CASE WHEN q.cpu <= r.free THEN r.node_id ELSE r.node_id + 1 END, CASE WHEN q.cpu <= r.free THEN r.free - q.cpu ELSE 500 - q.cpu END FROM run r JOIN q ON q.seq = r.seq + 1)
SELECT seq, node_id FROM run WHERE seq > 0""")
def rec_next_fit(s: State) -> DataFrame:
    """Each task to the current node, or to a new one of 500: a recursive query over the sequence."""
    q = s.smallest_pending(20).select("cpu", F.row_number().over(Window.orderBy("task_id")).cast("long").alias("seq"))
    return s.spark.sql(
        """with recursive run(seq, node_id, free) as (
             select 0L, 0L, 500L
             union all
             select q.seq, if(q.cpu <= r.free, r.node_id, r.node_id + 1), if(q.cpu <= r.free, r.free - q.cpu, 500 - q.cpu)
             from run r join {q} q on q.seq = r.seq + 1)
           select seq, node_id from run where seq > 0""",
        q=q,
    )
