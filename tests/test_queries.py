"""Every query against its SQL, and the plans that the costs rely on."""

from __future__ import annotations

import pytest
from conftest import SF, same_rows

from tablesolve import operators, plans, workloads
from tablesolve.scenario import State

QUERIES, SQL = workloads.queries(), workloads.oracle_sql()


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(spark, duck, name):
    same_rows(QUERIES[name](spark, SF), duck, SQL[name])


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


def test_scan_is_pruned_and_filtered(spark):
    plan = plans.physical(State(spark, SF).pending().select("task_id"))
    assert "o_totalprice" not in plan
    assert "PushedFilters: [IsNotNull(o_orderstatus), EqualTo(o_orderstatus,O)" in plan


def test_compact_encodings_have_no_cross_product(spark):
    s = State(spark, SF)
    compact = plans.physical(plans.emit("global", s.smallest_pending(5), s.valid_nodes()))
    literal = plans.physical(plans.emit("option", s.smallest_pending(5), s.valid_nodes()))
    assert "NestedLoop" not in compact and "Cartesian" not in compact
    assert "NestedLoop" in literal or "Cartesian" in literal


def test_or_join_has_no_nested_loop(spark):
    assert "NestedLoop" not in plans.physical(QUERIES["or_join_union"](spark, SF))


@pytest.mark.parametrize("name", ["compile_catalog", "encsize_cse", "join_access_report", "model_size_by_nodes", "preempt_fig3", "spec_dependency_rows"])
def test_reads_a_given_table(spark, name):
    assert any(f.endswith(".parquet") for f in QUERIES[name](spark, SF).inputFiles())


def test_join_report_counts_rows(spark):
    s = State(spark, SF)
    t, n = s.pending(), s.valid_nodes()
    want = {"key": t.join(n, t.volume_zone == n.zone).count(), "band": t.join(n, t.cpu <= n.cpu_cap).count()}
    assert {r.name: r.n_rows for r in QUERIES["join_access_report"](spark, SF).collect()} == want


def test_or_join_of_repeated_ids(spark):
    left = spark.createDataFrame([(1, 5, 7), (1, 5, 8), (2, 5, 9), (2, None, 9), (3, 6, None), (4, 5, 10)], "a long, x long, y long")
    right = spark.createDataFrame([(10, 5), (10, 6), (7, 5), (9, 6), (8, None)], "b long, z long")
    got = sorted((r.a, r.b) for r in operators.split_or_join(left, right, [("x", "z"), ("y", "b")], ["a", "b"]).collect())
    assert got == sorted({(p.a, q.b) for p in left.collect() for q in right.collect() if (p.x is not None and p.x == q.z) or (p.y is not None and p.y == q.b)})


def test_unique_ids_of_an_or_join_are_not_deduplicated(spark):
    left, right = spark.range(50).selectExpr("id as a", "id % 7 as x", "id as y"), spark.range(40).selectExpr("id as b", "id % 7 as z")
    out = operators.split_or_join(left, right, [("x", "z"), ("y", "b")], ["a", "b"])
    assert out.count() == sum(p % 7 == q % 7 or p == q for p in range(50) for q in range(40))


def test_keys_of_an_or_join_are_met_as_arrays(spark, monkeypatch):
    """Many ids of a key are several arrays that together hold each id once, and rows without a key or an id are kept apart."""
    monkeypatch.setattr(operators, "PACK", 8)
    left = spark.range(30).selectExpr("id as a", "if(id % 10 = 0, null, id % 3) as x", "id * 2 as y")
    right = spark.range(100).selectExpr("if(id = 50, null, id) as b", "if(id % 11 = 0, null, id % 3) as z")
    packs = operators.packed(right, "z", "b").collect()
    assert sorted(v for p in packs for v in p.values_) == sorted(i for i in range(100) if i % 11 and i != 50)
    assert all(v % 3 == p.key_ for p in packs for v in p.values_) and len(packs) >= 12
    out = operators.split_or_join(left, right, [("x", "z"), ("y", "b")], ["a", "b"])
    assert out.columns == ["a", "x", "y", "b", "z"] and "Generate explode" in plans.physical(out)
    l, r = left.collect(), right.collect()
    want = [(p.a, p.x, p.y, q.b, q.z) for p in l for q in r if (p.x is not None and p.x == q.z) or p.y == q.b]
    assert sorted(map(tuple, out.collect()), key=repr) == sorted(want, key=repr)
    assert any(w[3] is None for w in want)


@pytest.mark.parametrize("name", ["initial_batches", "cells_two_level"])
def test_more_nodes_make_more_cells(spark, duck, name, monkeypatch):
    from tablesolve.workloads import decisions

    monkeypatch.setattr(decisions, "CELL_NODES", 8)
    assert decisions._cells(State(spark, SF, 3), 4) == 12  # of 72 valid nodes
    same_rows(QUERIES[name](spark, SF), duck, SQL[name])
