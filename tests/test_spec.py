"""Splitting, classification, encodings and expressions."""

from __future__ import annotations

import pytest

from tablesolve import plans, spec


def test_check_is_cut_with_care():
    rows, check = spec.cut_check("select a from t where b = 'check (x)' and f(1) > 0 check (a in (select c from d))")
    assert rows.endswith("f(1) > 0")
    assert check == "a in (select c from d)"


def test_statements_keep_annotations_and_quotes():
    got = spec.statements("-- hard\ncreate view v as select ';' as x check (x = ';');\ncreate view w as select 1;")
    assert got == [("hard", "create view v as select ';' as x check (x = ';')"), ("", "create view w as select 1")]


@pytest.mark.parametrize(
    ("text", "says"),
    [
        ("-- hard\ncreate view v as select 1 as a;", "no CHECK"),
        ("create view v as select 1 as a check (a = 1);", "not marked hard"),
        ("-- variable columns (z)\ncreate table t (a int);", "no column z"),
        ("drop table t;", "neither a table nor a view"),
    ],
)
def test_bad_specifications_are_named(text, says):
    with pytest.raises(spec.SpecError, match=says):
        spec.split_spec(text)


def test_compile_finds_taint_and_encodings(spark):
    model = spec.compile_model(spark, (spec.POLICIES / "placement.sql").read_text())
    assert model.tainted == {"big_nodes": False, "used": True, "member": True, "capacity": True, "spread_groups": True, "ground_ok": False, "balance": True}
    assert model.encoding["member"] == "member"
    assert model.encoding["capacity"] == "cumulative"
    assert model.encoding["spread_groups"] == "alldiff"
    assert model.encoding["balance"] == "threshold"
    assert model.encoding["ground_ok"] == "ground"


def test_clauses_over_unknowns_are_refused(spark):
    text = "-- variable columns (node_id)\ncreate table tasks (task_id bigint, node_id bigint);\n-- hard\ncreate view v as select distinct node_id from tasks check (node_id > 0);"
    with pytest.raises(spec.SpecError, match="rule v: distinct"):
        spec.compile_model(spark, text)


def test_policies_are_short():
    for name in spec.policy_names():
        assert spec.load_policy(name).lines < 20 or name == "placement", name


def test_common_expressions_and_polarity():
    assert plans.common(["cpu + mem", "mem + cpu", "a = 1", "a=1"]) == {"cpu + mem": 2, "a = 1": 2}
    assert plans.polarity(("implies", ("pred", "a"), ("pred", "b"))) == {"a": -1, "b": 1}
    assert plans.polarity(("iff", ("pred", "a"), ("pred", "b"))) == {"a": 0, "b": 0}
    assert plans.polarity(("and", ("pred", "a"), ("not", ("pred", "a")))) == {"a": 0}


def test_unknown_level(spark):
    with pytest.raises(ValueError, match="unknown level"):
        plans.emit("turbo", spark.range(1), spark.range(1))
