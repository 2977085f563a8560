"""Rules given as text and solved: each policy, soft rules, a mixed batch; and latencies by replay."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tablesolve import baselines, ladder, model, solve, spec
from tablesolve.scenario import State
from tablesolve.workloads._registry import query

TEXTS = spec.POLICIES / "solve"
HARD = [r.name for r in spec.split_spec((TEXTS / "hard.sql").read_text()).rules if r.kind == "hard"]
MIXED = [r.name for r in spec.split_spec((TEXTS / "hard.sql").read_text().split("-- hard")[0] + (TEXTS / "mixed.sql").read_text()).rules if r.kind == "hard"]


def _state(s: State, tasks: DataFrame) -> dict[str, DataFrame]:
    own = tasks.select("task_id", "group_id", "namespace", "kind", "priority", "volume_zone", "current_node", "cpu", "mem", "node_id")
    nodes = s.nodes().select("node_id", "zone", "domain", "cpu_cap", "mem_cap", "task_cap")
    return {"tasks": own, "nodes": nodes, "valid_nodes": s.valid_nodes().select("node_id"), "taints": s.taints(), "tolerations": s.tolerations()}


def _batch(s: State) -> DataFrame:
    """The next batch: the 50 pending tasks of the smallest ids."""
    return s.smallest_pending(50).withColumn("kind", F.when(F.col("task_id") % 4 == 0, "pinned").otherwise("pod"))


def _audited(m: model.Model, filled: DataFrame, scope: str) -> DataFrame:
    bad = m.audit(filled).agg(F.sum("n_violations").alias("n_violations"))
    return filled.agg(F.count(F.lit(1)).alias("n_tasks"), F.count("node_id").alias("n_placed")).crossJoin(bad).select(F.lit(scope).alias("rule"), "n_tasks", "n_placed", "n_violations")


_NAMES = ", ".join(f"('{n}')" for n in HARD)


@query(f", b AS (SELECT count(*) AS n FROM (SELECT * FROM pending LIMIT 50)) SELECT rule, n AS n_tasks, n AS n_placed, CAST(0 AS BIGINT) AS n_violations FROM b, (VALUES {_NAMES}) AS r(rule)", h=3)
def solve_policies(s: State) -> DataFrame:
    """Each hard policy's text solved by itself on one batch, all in one job, and checked as plain SQL."""
    m = model.compile_text(s.spark, (TEXTS / "hard.sql").read_text())
    state = _state(s, _batch(s))
    terms = None
    for k, name in enumerate(HARD):
        own = m.only(name).bind(state).terms().withColumn("cell_id", F.lit(k).cast("long"))
        terms = own if terms is None else terms.unionByName(own)
    done = model.solved_terms(terms, None, 2000).select("cell_id", F.col("task").alias("task_id"), F.col("node").alias("node_id"))
    done = s.spark.createDataFrame(done.collect(), done.schema)  # 50 rows for each policy
    out = None
    for k, name in enumerate(HARD):
        filled = state["tasks"].drop("node_id").join(done.filter(F.col("cell_id") == k).drop("cell_id"), "task_id", "left")
        one = _audited(m.only(name).bind(state), filled, name)
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT 'placement' AS rule, count(*) AS n_tasks, count(*) AS n_placed, CAST(0 AS BIGINT) AS n_violations, true AS objective_ok FROM (SELECT * FROM pending ORDER BY task_id LIMIT 50)", h=3)
def solve_from_text(s: State) -> DataFrame:
    """The placement text solved and checked as plain SQL; objective_ok: its least spare is no worse than one-at-a-time placement's."""
    nodes = s.valid_nodes().select("node_id", "cpu_cap", "mem_cap", "zone")
    m = model.compile_text(s.spark, (spec.POLICIES / "placement.sql").read_text())
    tasks = s.smallest_pending(50).select("task_id", "cpu", "mem", "group_id", "node_id")
    m = m.bind({"tasks": tasks, "nodes": nodes, "valid_nodes": nodes.select("node_id", "cpu_cap")})
    filled = m.solve(fails=300).tables["tasks"].persist()
    queue = solve.one_cell(tasks).withColumn("seq", F.expr("row_number() over (partition by cell_id order by task_id)").cast("long"))

    def spare(placed: DataFrame, name: str) -> DataFrame:
        load = placed.filter("node_id >= 0").select("task_id", "node_id").join(tasks.select("task_id", "cpu"), "task_id").groupBy("node_id").agg(F.sum("cpu").alias("used"))
        return load.join(nodes, "node_id").agg(F.min(F.col("cpu_cap") - F.col("used")).alias(name))

    both = spare(filled, "v").crossJoin(spare(baselines.greedy(queue, solve.one_cell(nodes)), "w"))
    return _audited(m, filled, "placement").crossJoin(both.select((F.col("v") >= F.col("w")).alias("objective_ok")))


# --- tiny instances against enumeration ----------------------------------------------------------------------------

_CAPS = [(250, 700), (300, 650), (350, 600), (400, 550)]
SOFT = ["s02_min_spare_cpu", "s03_min_spare_mem", "s04_least_requested", "s06_preferred_labels", "s09_images"]


def _soft_sql() -> str:
    """All 256 placements of the four smallest pending tasks on four nodes, and the best value of each rule."""
    caps = ", ".join(f"({n}, {c}, {m})" for n, (c, m) in enumerate(_CAPS))
    load = lambda x, n: " + ".join(f"CASE WHEN p{i}.node = {n} THEN p{i}.{x} ELSE 0 END" for i in range(1, 5))
    loads = ", ".join(f"{load('cpu', n)} AS c{n}, {load('mem', n)} AS m{n}" for n in range(4))
    scores = ", ".join(f"{' + '.join(f'p{i}.{x}' for i in range(1, 5))} AS {x}" for x in ("s04", "s06", "s09"))
    least = lambda x, k: "least(" + ", ".join(f"CASE WHEN c{n} > 0 THEN {_CAPS[n][k]} - {x}{n} END" for n in range(4)) + ")"
    fits = " AND ".join(f"c{n} <= {c} AND m{n} <= {m}" for n, (c, m) in enumerate(_CAPS))
    best = {"s02_min_spare_cpu": least("c", 0), "s03_min_spare_mem": least("m", 1), "s04_least_requested": "s04", "s06_preferred_labels": "s06", "s09_images": "s09"}
    rows = " UNION ALL ".join(f"SELECT '{r}' AS rule, CAST(max({x}) AS BIGINT) AS value, 'OPTIMAL' AS status FROM ok" for r, x in best.items())
    return f""", caps AS (SELECT * FROM (VALUES {caps}) AS v(node, c, m)),
q AS (SELECT *, row_number() OVER (ORDER BY task_id) AS i FROM (SELECT * FROM pending ORDER BY task_id LIMIT 4)),
p AS (
  SELECT q.i, caps.node, q.cpu, q.mem, CAST(floor((c - q.cpu) * 100 / c) AS BIGINT) AS s04,
         CASE WHEN (priority >= 4 AND c >= 350) OR (priority <= 2 AND c < 350) THEN 1 ELSE 0 END AS s06,
         coalesce((SELECT sum(bytes) FROM images x WHERE x.node_id = caps.node AND x.part_id = q.part_id), 0) AS s09
  FROM q CROSS JOIN caps),
codes AS (SELECT {loads}, {scores} FROM p p1, p p2, p p3, p p4 WHERE p1.i = 1 AND p2.i = 2 AND p3.i = 3 AND p4.i = 4),
ok AS (SELECT * FROM codes WHERE {fits})
{rows}"""


@query(_soft_sql())
def solve_soft_tiny(s: State) -> DataFrame:
    """The best value of each soft rule's text, with capacities kept, proved."""
    m = model.compile_text(s.spark, (TEXTS / "soft.sql").read_text())
    nodes = s.spark.createDataFrame([(n, c, x) for n, (c, x) in enumerate(_CAPS)], "node_id long, cpu_cap long, mem_cap long")
    state = {"tasks": s.smallest_pending(4).select("task_id", "priority", "part_id", "cpu", "mem", "node_id"), "nodes": nodes, "images": s.images()}
    terms = None
    for k, name in enumerate(SOFT):
        own = m.only("capacity", name).bind(state).terms().withColumn("cell_id", F.lit(k).cast("long"))
        terms = own if terms is None else terms.unionByName(own)
    done = model.solved_terms(terms, None, 100_000).groupBy("cell_id").agg(F.max("objective").alias("value"), F.max("status").alias("status"))
    return done.select(F.element_at(F.array(*map(F.lit, SOFT)), (F.col("cell_id") + 1).cast("int")).alias("rule"), "value", "status")


#: Valid nodes of a cell of the mixed solve at most; each task is tried on all of them.
MIXED_NODES = 8


def _dealt(df: DataFrame, kinds: list[str], key: str) -> DataFrame:
    """i numbers the rows of each kind by key within 64 buckets, one after another, and of counts them."""
    rows = df.withColumn("bucket_", F.pmod(F.xxhash64(key), F.lit(64)))
    sizes = rows.groupBy(*kinds, "bucket_").agg(F.count(F.lit(1)).alias("n_"))
    every = Window.partitionBy(*kinds)
    sizes = sizes.select(*kinds, "bucket_", (F.sum("n_").over(every.orderBy("bucket_")) - F.col("n_")).alias("before_"), F.sum("n_").over(every).alias("of"))
    rows = rows.withColumn("i", F.row_number().over(Window.partitionBy(*kinds, "bucket_").orderBy(key)) - 1)
    return rows.join(F.broadcast(sizes), [*kinds, "bucket_"]).withColumn("i", F.col("i") + F.col("before_")).drop("bucket_", "before_")


def _mixed_cells(s: State, tasks: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Tasks and valid nodes with their cells: nodes in turn, and as large a part of each kind of tasks as the cell has places."""
    nodes = s.valid_nodes().select("node_id", "zone", "domain", "cpu_cap", "mem_cap", "task_cap")
    n = F.ceil(F.col("of") / MIXED_NODES)
    nodes = model.held(_dealt(nodes.withColumn("all_", F.lit(0)), ["all_"], "node_id").select(*nodes.columns, (F.col("i") % n).cast("long").alias("cell_id")))
    places = nodes.groupBy("cell_id").agg(F.sum("task_cap").alias("places"))
    upto = Window.orderBy("cell_id")  # one row for each cell
    ends = places.select("cell_id", F.sum("places").over(upto).alias("end_"), "places", F.sum("places").over(Window.partitionBy()).alias("all_"))
    # a row for each place, so that a task's place gives its cell
    spots = ends.select("cell_id", "all_", F.explode(F.sequence(F.col("end_") - F.col("places"), F.col("end_") - 1)).alias("spot_"))
    total = ends.agg(F.max("all_").alias("all_"))
    rows = _dealt(tasks, ["kind"], "task_id").crossJoin(F.broadcast(total))
    rows = rows.withColumn("spot_", F.expr("i * coalesce(all_, 1) div of")).drop("all_")
    return rows.join(spots.drop("all_"), "spot_", "left").select(*tasks.columns, F.coalesce("cell_id", F.lit(0)).cast("long").alias("cell_id")), nodes


@query(""", b AS (SELECT 'pod' AS kind FROM pending UNION ALL SELECT 'vm' FROM running), room AS (SELECT CAST(coalesce(sum(task_cap), 0) AS BIGINT) AS places, 3 * count(*) AS hosts FROM valid_nodes)
SELECT 'mixed' AS rule, count(*) AS n_tasks, least(any_value(places), count(*) FILTER (WHERE kind = 'pod') + least(count(*) FILTER (WHERE kind = 'vm'), any_value(hosts))) AS n_placed, CAST(0 AS BIGINT) AS n_violations FROM b, room""", h=3)
def mixed_tasks(s: State) -> DataFrame:
    """All pending tasks as containers and all running ones as machines, by the capacity and condition texts and four rules more.

    The valid nodes have no room for all; n_placed counts those that found some, and the rules are
    checked on these. The SQL has the most that the nodes' places and machines a host allow.
    """
    text = (TEXTS / "hard.sql").read_text() + (TEXTS / "mixed.sql").read_text()
    pods = s.pending().withColumn("kind", F.lit("pod")).withColumn("current_node", F.lit(None).cast("long"))
    state = _state(s, pods.unionByName(s.running().withColumn("kind", F.lit("vm"))))
    # kept as every rule reads them, as is their placement
    tasks, nodes = _mixed_cells(s, model.held(state["tasks"]))
    m = model.compile_text(s.spark, text).only("h01_04_conditions", "h05_capacity", *MIXED)
    m = m.bind({**state, "tasks": model.held(tasks), "nodes": nodes})
    filled = m.solve(partial=True).tables["tasks"].persist()
    bad = m.audit(filled.filter("node_id is not null")).agg(F.sum("n_violations").alias("n_violations"))
    return filled.agg(F.count(F.lit(1)).alias("n_tasks"), F.count("node_id").alias("n_placed")).crossJoin(bad).select(F.lit("mixed").alias("rule"), "n_tasks", "n_placed", "n_violations")


# --- preemption and de-scheduling from their text -------------------------------------------------------------------

_EVICT = (TEXTS / "evict.sql").read_text()


def _evict_sql() -> str:
    """All 729 plans of six tasks on two nodes or the null node; three sit on node 0 or 1, at most two may go."""
    node = lambda i: f"(v // {3 ** (6 - i)} % 3 - 1)"
    load = lambda n: " + ".join(f"CASE WHEN {node(i)} = {n} THEN d[{i}] ELSE 0 END" for i in range(1, 7))
    stay = " AND ".join(f"{node(i)} IN (-1, {i % 2})" for i in range(4, 7))
    gone = " + ".join(f"CASE WHEN {node(i)} = -1 THEN 1 ELSE 0 END" for i in range(4, 7))
    value = " + ".join(f"CASE WHEN {node(i)} = -1 THEN 0 ELSE {1000 if i < 4 else 1} END" for i in range(1, 7))
    return f""", t AS (SELECT list(cpu ORDER BY task_id) AS d FROM (SELECT task_id, cpu FROM pending ORDER BY task_id LIMIT 6))
SELECT CAST(max({value}) AS BIGINT) AS value, 'OPTIMAL' AS status FROM range(0, 729) AS r(v), t
WHERE {load(0)} <= 260 AND {load(1)} <= 240 AND {stay} AND {gone} <= 2"""


@query(_evict_sql())
def preempt_from_text(s: State) -> DataFrame:
    """Three urgent tasks that arrive where three others run: the best plan with at most two evictions, proved."""
    own = s.smallest_pending(6).select("task_id", "cpu").withColumn("i", F.expr("row_number() over (order by task_id)"))
    bound = F.col("i") > 3
    tasks = own.select("task_id", F.when(bound, 1).otherwise(5).cast("long").alias("priority"), "cpu", F.when(bound, F.col("i") % 2).cast("long").alias("current_node"), F.when(bound, 1).otherwise(1000).cast("long").alias("weight"), F.lit(None).cast("long").alias("node_id"))
    nodes = s.spark.createDataFrame([(0, 260, 10), (1, 240, 10), (-1, 10**9, 2)], "node_id long, cpu_cap long, most_evicted long")
    done = model.compile_text(s.spark, _EVICT).bind({"tasks": tasks, "nodes": nodes}).solve(fails=100_000)
    return done.status.select(F.col("objective").alias("value"), "status")


_HOT = ", l AS (SELECT current_node, sum(cpu) AS cpu FROM running GROUP BY 1), hot AS (SELECT node_id, cpu_cap * 8 // 10 AS cap FROM nodes JOIN l ON current_node = node_id WHERE l.cpu * 10 > cpu_cap * 8)"


@query(_HOT + """, o AS (SELECT node_id, cap, sum(cpu) OVER (PARTITION BY node_id ORDER BY cpu, task_id) AS upto FROM running JOIN hot ON current_node = node_id)
SELECT count(*) AS n_tasks, count(*) FILTER (WHERE upto <= cap) AS n_kept, CAST(0 AS BIGINT) AS n_over FROM o""")
def deschedule_from_text(s: State) -> DataFrame:
    """Nodes above four fifths of their CPU end as few tasks as it takes; a cell for each hot node."""
    # every rule reads these, and each of them would read and join the given tables again
    r = model.held(s.running().select("task_id", "priority", "cpu", "current_node"))
    load = r.groupBy("current_node").agg(F.sum("cpu").alias("load"))
    hot = s.nodes().join(load, F.col("current_node") == F.col("node_id")).filter(F.col("load") * 10 > F.col("cpu_cap") * 8)
    hot = model.held(hot.select("node_id", F.expr("cpu_cap * 8 div 10").alias("cpu_cap")))
    null = hot.select(F.col("node_id").alias("cell_id"), F.lit(-1).cast("long").alias("node_id"), F.lit(10**9).cast("long").alias("cpu_cap"))
    nodes = hot.select(F.col("node_id").alias("cell_id"), "node_id", "cpu_cap").unionByName(null).withColumn("most_evicted", F.lit(10**6).cast("long"))
    tasks = r.join(F.broadcast(hot.select(F.col("node_id").alias("current_node"))), "current_node", "left_semi")
    tasks = tasks.select(F.col("current_node").alias("cell_id"), "task_id", "priority", "cpu", "current_node", F.lit(1).cast("long").alias("weight"), F.lit(None).cast("long").alias("node_id"))
    filled = model.compile_text(s.spark, _EVICT).bind({"tasks": model.held(tasks), "nodes": nodes}).solve(fails=20).tables["tasks"].persist()
    kept = filled.filter("node_id >= 0").groupBy("node_id").agg(F.sum("cpu").alias("cpu")).join(hot, "node_id")
    over = kept.agg(F.count_if(F.col("cpu") > F.col("cpu_cap")).alias("n_over"))
    return filled.agg(F.count(F.lit(1)).alias("n_tasks"), F.count_if(F.col("node_id") >= 0).alias("n_kept")).crossJoin(over)


# --- the encoding ladder, solved ------------------------------------------------------------------------------------

_LADDER = [150, 260, 270, 300]


def _ladder_sql() -> str:
    digit = lambda i: f"(v // {4 ** (5 - i)} % 4)"
    spare = [f"{c} - ({' + '.join(f'CASE WHEN {digit(i)} = {n} THEN d[{i}] ELSE 0 END' for i in range(1, 6))})" for n, c in enumerate(_LADDER)]
    names = ", ".join(f"('{x}')" for x in ladder.LEVELS)
    return f""", t AS (SELECT list(cpu ORDER BY task_id) AS d FROM (SELECT task_id, cpu FROM pending ORDER BY task_id LIMIT 5)),
b AS (SELECT max(least({', '.join(spare)})) AS value FROM range(0, 1024) AS r(v), t)
SELECT level, CAST(CASE WHEN value >= 0 THEN value ELSE -1 END AS BIGINT) AS value FROM b, (VALUES {names}) AS l(level)"""


@query(_ladder_sql())
def ladder_solved(s: State) -> DataFrame:
    """One instance at each level of encoding, solved as the level writes it: the same best value."""
    rows = s.smallest_pending(5).select("task_id", "cpu").crossJoin(s.spark.createDataFrame([(x,) for x in ladder.LEVELS], "level string"))

    def run(key, own):
        import pandas as pd

        value, _, _ = ladder.solve(key[0], own.sort_values("task_id")["cpu"].to_numpy(), _LADDER)
        return pd.DataFrame({"level": [key[0]], "value": [value]})

    return rows.groupBy("level").applyInPandas(run, "level string, value long")


# --- latency by replay -------------------------------------------------------------------------------------------

#: Microseconds of a batch, of each of its tasks, and of each task of a constrained group in the one-at-a-time queue.
BATCH_US, TASK_US, GREEDY_US, CONSTRAINED_US = 600, 3_400, 2_550, 5_490


@query()
def latency_ecdf(s: State) -> DataFrame:
    """share_constrained, method, n, p50_us, p95_us, p99_us and mean_us of arrivals replayed by their time.

    The clock is compressed so that 100 tasks arrive a second on average. Batches take up to 50 tasks
    that wait; the other queue takes one at a time, and longer for tasks of constrained groups. The
    service times are fixed, so the same arrivals give the same latencies.
    """
    a = s.arrivals().select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "user_id")
    spots = a.crossJoin(F.broadcast(a.agg(F.min("us").alias("lo"), ((F.max("us") - F.min("us")) / F.count(F.lit(1)) / 10_000).alias("pace"))))
    spots = spots.select("event_id", "user_id", F.floor((F.col("us") - F.col("lo")) / F.col("pace")).cast("long").alias("at"))
    rows = spots.crossJoin(F.broadcast(s.spark.createDataFrame([(f, m) for f in (0, 50, 100) for m in ("batches", "one at a time")], "share_constrained long, method string")))
    rows = rows.withColumn("constrained", (F.col("user_id") * 7919) % 100 < F.col("share_constrained"))

    def replay(key, own):
        import numpy as np
        import pandas as pd

        own = own.sort_values(["at", "event_id"])
        at, slow = own["at"].to_numpy(np.int64), own["constrained"].to_numpy(bool)
        done = np.zeros(len(at), np.int64)
        now = k = 0
        if key[1] == "batches":
            while k < len(at):
                now = max(now, int(at[k]))
                end = min(k + 50, int(np.searchsorted(at, now, "right")))
                now += BATCH_US + TASK_US * (end - k)
                done[k:end] = now
                k = end
        else:
            cost = GREEDY_US + CONSTRAINED_US * slow
            for k in range(len(at)):
                now = max(now, int(at[k])) + int(cost[k])
                done[k] = now
        return pd.DataFrame({"share_constrained": key[0], "method": key[1], "us": done - at})

    late = rows.groupBy("share_constrained", "method").applyInPandas(replay, "share_constrained long, method string, us long")
    p = lambda q: F.expr(f"percentile_disc({q}) within group (order by us)").cast("long")
    return late.groupBy("share_constrained", "method").agg(F.count(F.lit(1)).alias("n"), p(0.5).alias("p50_us"), p(0.95).alias("p95_us"), p(0.99).alias("p99_us"), F.avg("us").alias("mean_us"))
