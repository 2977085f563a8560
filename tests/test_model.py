"""Rules compiled from text: shapes, refusals, and solutions against enumeration."""

from __future__ import annotations

import itertools

import pytest
from pyspark.sql import functions as F

from tablesolve import model, spec

HEAD = """-- variable columns (node_id)
create table tasks (task_id bigint, cpu bigint, grp bigint, node_id bigint);
create table nodes (node_id bigint, cap bigint, zone bigint);
"""
TASKS = [(1, 4, 1), (2, 3, 1), (3, 2, 2), (4, 2, 2)]
NODES = [(0, 6, 0), (1, 5, 0), (2, 4, 1)]


def solved(spark, rules):
    m = model.compile_text(spark, HEAD + rules)
    tasks = spark.createDataFrame([(*t, None) for t in TASKS], "task_id long, cpu long, grp long, node_id long")
    nodes = spark.createDataFrame(NODES, "node_id long, cap long, zone long")
    m = m.bind({"tasks": tasks, "nodes": nodes})
    return m, m.solve(fails=10**6)


def plans(ok):
    """All plans that a rule allows."""
    return [p for p in itertools.product(range(3), repeat=4) if ok(p)]


CAPACITY = "-- hard\ncreate view capacity as select n.node_id, n.cap, sum(t.cpu) as cpu from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cap check (cpu <= cap);\n"
fits = lambda p: all(sum(t[1] for t, n in zip(TASKS, p, strict=True) if n == k) <= cap for k, cap, _ in NODES)
zone = lambda n: NODES[n][2]
CASES = {
    "bounded": (CAPACITY, fits),
    "aliased": ("-- hard\ncreate view r as select place, count(*) as c from (select task_id, node_id as place, cpu from tasks where cpu > 2) as s group by place check (c < 2);", lambda p: p[0] != p[1]),
    "different": ("-- hard\ncreate view r as select grp, all_different(node_id) as ok from tasks group by grp check (ok);", lambda p: p[0] != p[1] and p[2] != p[3]),
    "together": ("-- hard\ncreate view r as select t.grp, all_equal(n.zone) as ok from tasks t join nodes n on t.node_id = n.node_id group by t.grp check (ok);", lambda p: zone(p[0]) == zone(p[1]) and zone(p[2]) == zone(p[3])),
    "member": ("create view big as select node_id from nodes where cap >= 5;\n-- hard\ncreate view r as select task_id, node_id, cpu from tasks check (cpu < 3 or node_id in (select node_id from big));", lambda p: p[0] < 2 and p[1] < 2),
    "correlated": ("-- hard\ncreate view r as select t.task_id, t.node_id from tasks t where not exists (select 1 from nodes n where n.node_id = t.node_id and n.zone = t.grp - 1) check (1 = 0);", lambda p: zone(p[0]) == zone(p[1]) == 0 and zone(p[2]) == zone(p[3]) == 1),
    "none": ("-- hard\ncreate view r as select task_id, node_id from tasks check (node_id > 7);", lambda p: False),
}


@pytest.mark.parametrize("name", sorted(CASES))
def test_solutions_are_among_the_enumerated(spark, name):
    text, ok = CASES[name]
    m, out = solved(spark, text)
    rows = sorted((r.task_id, r.node_id) for r in out.tables["tasks"].collect())
    status = out.status.first().status
    if not plans(ok):
        assert status == "INFEASIBLE" and all(n is None for _, n in rows)
    else:
        assert tuple(n for _, n in rows) in plans(ok)
        assert all(r.n_violations == 0 for r in m.audit(out.tables["tasks"]).collect())


def test_best_values_are_the_enumerated(spark):
    load = "create view load as select n.node_id, n.cap, sum(t.cpu) as cpu from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cap;\n"
    _, out = solved(spark, load + CAPACITY + "-- soft\ncreate view s as select min(cap - cpu) as v from load;")
    used = lambda p, k: sum(t[1] for t, n in zip(TASKS, p, strict=True) if n == k)
    assert out.status.first().objective == max(min(NODES[k][1] - used(p, k) for k in set(p)) for p in plans(fits))
    _, out = solved(spark, CAPACITY + "-- soft\ncreate view s as select sum(t.cpu * n.cap) as v from tasks t join nodes n on t.node_id = n.node_id;")
    assert out.status.first().objective == max(sum(t[1] * NODES[n][1] for t, n in zip(TASKS, p, strict=True)) for p in plans(fits))


def test_taint_follows_aliases_and_not_names(spark):
    text = HEAD + "create view a as select task_id, node_id as place, grp from tasks;\ncreate view g as select grp as node_id from tasks;\n"
    text += "-- hard\ncreate view aliased as select place, count(*) as c from a group by place check (c <= 3);\n-- hard\ncreate view ground as select node_id from g check (node_id > 0);"
    assert {r.name: r.shape for r in model.compile_text(spark, text).rules} == {"aliased": "bounded", "ground": "ground"}


@pytest.mark.parametrize(
    ("rule", "says"),
    [
        ("-- hard\ncreate view r as select grp, max(node_id) as top from tasks group by grp check (top <= 2);", "no encoding"),
        ("-- hard\ncreate view r as select t.task_id, n.cap from tasks t left join nodes n on t.node_id = n.node_id check (cap > 1);", "outer join"),
        ("-- hard\ncreate view r as select place, count(*) as c from (select node_id as place from tasks) as s group by place check (c < 2);", "rule r must keep the key"),
        ("-- soft\ncreate view r as select node_id as v from tasks;", "one aggregate"),
        ("-- hard\ncreate view r as select distinct node_id from tasks check (node_id > 0);", "Distinct"),
    ],
)
def test_shapes_without_encoding_are_refused(spark, rule, says):
    with pytest.raises(spec.SpecError, match=says):
        model.compile_text(spark, HEAD + rule)


def test_missing_columns_are_named(spark):
    m = model.compile_text(spark, HEAD + CAPACITY)
    with pytest.raises(spec.SpecError, match="nodes has no column zone"):
        m.bind({"tasks": spark.createDataFrame([], "task_id long, cpu long, grp long"), "nodes": spark.createDataFrame([], "node_id long, cap long")})


def test_cells_that_share_the_null_node(spark):
    """Each cell's terms name the null node once, a scored bound proves the best plan, and values in 40 cells stay in theirs."""
    from tablesolve import spec

    text = (spec.POLICIES / "solve" / "evict.sql").read_text()
    tasks = spark.createDataFrame([(c, 10 * c + k, 1, 3 + k, c, 1, None) for c in range(40) for k in range(5)], "cell_id long, task_id long, priority long, cpu long, current_node long, weight long, node_id long")
    nodes = spark.createDataFrame([(c, n, 12 if n >= 0 else 10**9, 10**6) for c in range(40) for n in (c, -1)], "cell_id long, node_id long, cpu_cap long, most_evicted long")
    m = model.compile_text(spark, text).bind({"tasks": tasks, "nodes": nodes})
    done = m.solve(fails=20)
    assert done.terms.filter("kind = 'bounded'").groupBy("cell_id").count().select("count").distinct().collect() == [(20,)]
    assert {(r.objective, r.status) for r in done.status.collect()} == {(3, "OPTIMAL")}
    kept = done.tables["tasks"].filter("node_id >= 0")
    assert kept.count() == 120 and kept.filter("node_id <> cell_id").count() == 0
    assert {r.n_violations for r in m.audit(done.tables["tasks"]).collect()} == {0}


def test_descheduling_keeps_what_its_rules_read(spark, monkeypatch):
    """The rules' terms come from kept rows and read none of the given tables again."""
    from conftest import SMALL

    from tablesolve import workloads

    seen, terms = [], model.Model.terms

    def noted(self):
        seen.append(terms(self))
        return seen[-1]

    monkeypatch.setattr(model.Model, "terms", noted)
    workloads.queries()["deschedule_from_text"](spark, SMALL)
    leaves = seen[0]._jdf.queryExecution().withCachedData().collectLeaves()
    assert {leaves.apply(k).getClass().getSimpleName() for k in range(leaves.size())} == {"InMemoryRelation"}


def test_values_without_a_choice_are_taken_at_once(monkeypatch):
    """Ten tasks have a choice and forty none; the forty take no step of the search each."""
    import numpy as np

    from tablesolve import kernel

    cell = model.Cell(np.arange(50), np.array([-1, 0]))
    task, node = np.repeat(np.arange(50), 2), np.tile([-1, 0], 50)
    own = {"task": task, "node": node, "grp": node, "val": np.where(task < 10, 1 + task % 3, 99), "cap": np.where(node < 0, 10**9, 12)}
    cell.add("pair", 0, own)
    cell.add("bounded", 1, own)
    cell.add("score", 2, {**own, "val": (node == 0).astype(np.int64)})
    cell.end()
    steps, take = [], model.Cell._take
    monkeypatch.setattr(model.Cell, "_take", lambda *a: steps.append(1) or take(*a))
    at, status = model.optimise(cell, kernel.Limits(fails=20))
    best = max(n for n in range(11) if sum(sorted(1 + k % 3 for k in range(10))[:n]) <= 12)
    assert (cell.value(at), status) == (best, kernel.OPTIMAL)
    assert len(steps) <= 10


def test_mixed_tasks_takes_every_task(spark):
    """All pending and running tasks are tried, and as many placed as the nodes have places."""
    from conftest import SMALL

    from tablesolve import workloads
    from tablesolve.scenario import State

    s = State(spark, SMALL, 3)
    places = s.valid_nodes().agg({"task_cap": "sum"}).first()[0]
    (r,) = workloads.queries()["mixed_tasks"](spark, SMALL).collect()
    n_pods, n_vms = s.pending().count(), s.running().count()
    assert (r.n_tasks, r.n_violations) == (n_pods + n_vms, 0)
    assert r.n_placed == min(places, n_pods + min(n_vms, 3 * s.valid_nodes().count())) > 50


def test_mixed_cells_split_nodes_and_tasks_alike(spark):
    from conftest import SF

    from tablesolve.scenario import State
    from tablesolve.workloads import texts

    s = State(spark, SF, 3)
    tasks = s.pending().select("task_id").selectExpr("task_id", "'pod' as kind").unionAll(s.running().selectExpr("task_id", "'vm' as kind"))
    dealt, nodes = texts._mixed_cells(s, tasks)
    assert dealt.count() == tasks.count() == dealt.select("task_id").distinct().count()
    places = {r.cell_id: (r.n, r.p) for r in nodes.groupBy("cell_id").agg(F.count(F.lit(1)).alias("n"), F.sum("task_cap").alias("p")).collect()}
    assert len(places) == 9 and max(n for n, _ in places.values()) <= texts.MIXED_NODES
    assert sum(n for n, _ in places.values()) == s.valid_nodes().count()
    total = sum(p for _, p in places.values())
    for kind in ("pod", "vm"):
        own = {r.cell_id: r["count"] for r in dealt.filter(F.col("kind") == kind).groupBy("cell_id").count().collect()}
        for c, (_, p) in places.items():
            assert abs(own[c] - sum(own.values()) * p / total) <= 1


@pytest.mark.parametrize("name", ["bounded", "different", "together", "both"])
def test_what_does_not_fit_is_left_out(spark, name):
    """More tasks than find room: the rules hold for those that are placed, and none of the others could be added."""
    rules = {**{k: CASES[k][0] for k in ("bounded", "different", "together")}, "both": CAPACITY + CASES["different"][0]}[name]
    m = model.compile_text(spark, HEAD + rules)
    rows = [(10 * g + k, 1 + k, g) for g in range(2) for k in range(5)]
    tasks = spark.createDataFrame([(*t, None) for t in rows], "task_id long, cpu long, grp long, node_id long")
    m = m.bind({"tasks": tasks, "nodes": spark.createDataFrame(NODES, "node_id long, cap long, zone long")})
    done = m.solve(fails=50, partial=True)
    filled = done.tables["tasks"]
    assert {r.n_violations for r in m.audit(filled.filter("node_id is not null")).collect()} == {0}
    at = {r.task_id: r.node_id for r in filled.collect()}
    assert len(at) == 10

    def good(plan):
        placed = [(t, c, g, plan[t]) for t, c, g in rows if plan[t] is not None]
        room = "bounded" not in name and name != "both" or all(sum(c for _, c, _, n in placed if n == k) <= cap for k, cap, _ in NODES)
        apart = name not in ("different", "both") or len({(g, n) for _, _, g, n in placed}) == len(placed)
        one = name != "together" or all(len({zone(n) for _, _, g, n in placed if g == x}) <= 1 for x in (0, 1))
        return room and apart and one

    assert good(at)
    assert not any(good({**at, t: n}) for t in at if at[t] is None for n in range(3))
    status = {r.status for r in done.status.collect()}
    n = sum(x is not None for x in at.values())
    # sizes 1, 1, 2, 2, 3 and 3 are all that 15 hold; three nodes hold three of a group
    assert name == "both" or (n, status) == ({"bounded": 6, "different": 6, "together": 10}[name], {"OPTIMAL" if name != "different" else "FEASIBLE"})


def test_left_out_tasks_need_shares_above_zero():
    import numpy as np

    cell = model.Cell(np.arange(2), np.arange(1))
    rows = {"task": np.arange(2), "node": np.zeros(2, np.int64), "grp": np.zeros(2, np.int64), "val": np.array([3, -1]), "cap": np.full(2, 2)}
    cell.add("pair", 0, rows)
    cell.add("bounded", 1, rows)
    cell.end()
    with pytest.raises(spec.SpecError):
        cell.fill()
