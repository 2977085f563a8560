"""Rules as SQL text, solved: compile, bind, solve.

A rule is read from Catalyst's analysed plan. Decision columns carry a mark in their metadata, which
Spark hands on through aliases, views and subqueries, so what depends on an unknown is found by a walk
over attributes and not by names. What does not is left to Spark.

The rest is encoded by candidates: the decision table with one row for each task and possible value.
Spark runs a rule's own joins, filters, subqueries and grouping keys on them, and each row is one term
of the model: a value that a task must not take, a share of a bounded sum, a class for rules on groups,
or a score. The terms of a cell meet in one worker, which searches, and the decision table comes back
with its column filled in. Nothing is kept from one solve to the next.
"""

from __future__ import annotations

import re
import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from tablesolve import kernel, solve, spec

#: Modelling aggregates as Spark SQL; more can be registered.
AGGREGATES = {"all_different": "count(distinct {0}) = count({0})", "all_equal": "count(distinct {0}) <= 1"}
SOLVED = "cell_id long, task long, node long, status string, objective long, n_terms long, seconds double"
TERMS = "cell_id long, kind string, rule string, task long, node long, grp string, val long, cap long, part long"
_MARK, _KEY = "unknown", "unknown_of"


def register_aggregate(name: str, sql: str) -> None:
    """A modelling aggregate by the SQL that it stands for; {0} is its argument."""
    AGGREGATES[name] = sql


def _expanded(sql: str) -> str:
    for name, body in AGGREGATES.items():
        while m := re.search(rf"\b{name}\s*\(", sql, re.I):
            depth, end = 1, m.end()
            while depth:
                depth += {"(": 1, ")": -1}.get(sql[end], 0)
                end += 1
            sql = f"{sql[: m.start()]}({body.format(sql[m.end() : end - 1])}){sql[end:]}"
    return sql


# --- walking Catalyst's plans --------------------------------------------------------------------------------


def _seq(s) -> list:
    return [s.apply(k) for k in range(s.size())]


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def _nodes(tree) -> list:
    """A plan's or an expression's nodes from the top; plans inside of expressions too."""
    out = [tree]
    if _kind(tree) in ("ListQuery", "ScalarSubquery", "Exists"):
        out += _nodes(tree.plan())
    for child in _seq(tree.children()):
        out += _nodes(child)
    return out


def _tainted(tree) -> bool:
    """Whether an unknown is read anywhere below."""
    for node in _nodes(tree):
        if _kind(node) == "AttributeReference" and node.metadata().contains(_MARK):
            return True
        if "plans.logical" in node.getClass().getName() and any(_tainted(e) for e in _seq(node.expressions())):
            return True
    return False


def _plan(df: DataFrame):
    return df._jdf.queryExecution().analyzed()


def _aggregates(plan) -> list:
    """Aggregates over unknowns, outermost first."""
    return [p for p in _nodes(plan) if _kind(p) == "Aggregate" and _tainted(p)]


def _marked(plan, mark: str):
    """The output attribute with a mark, or None."""
    return next((a for a in _seq(plan.output()) if a.metadata().contains(mark)), None)


def _touched(plan) -> bool:
    """Whether a plan reads an unknown or hands one on."""
    return _tainted(plan) or _marked(plan, _MARK) is not None


def _frame(spark: SparkSession, plan) -> DataFrame:
    """A plan that Catalyst has analysed, as a DataFrame."""
    return DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, plan), spark)


def held(df: DataFrame) -> DataFrame:
    """The same rows, kept once they are read; a plan over them ends here, however they came about."""
    kept = _frame(df.sparkSession, _plan(df.persist()))
    return _frame(df.sparkSession, kept._jdf.queryExecution().withCachedData())


def _column(spark: SparkSession, expr) -> Column:
    return Column(spark._jvm.org.apache.spark.sql.classic.ExpressionUtils.column(expr))


def _plain(expr) -> str:
    """An expression's SQL over unqualified names."""
    return re.sub(r"\b[A-Za-z_]\w*\.(?=[A-Za-z_])", "", expr.sql().replace("`", ""))


def _unwrapped(expr):
    """Without casts that Catalyst has put around it."""
    while _kind(expr) in ("Cast", "Alias"):
        expr = expr.child()
    return expr


def _conjuncts(expr) -> list:
    return _conjuncts(expr.left()) + _conjuncts(expr.right()) if _kind(expr) == "And" else [expr]


# --- rules ----------------------------------------------------------------------------------------------------


@dataclass
class Encoded:
    """How a rule reaches the solver: ground, domain, bounded, classes, threshold or linear."""

    name: str
    kind: str
    shape: str
    detail: str = ""


@dataclass
class Result:
    tables: dict[str, DataFrame]
    status: DataFrame
    terms: DataFrame


@dataclass
class Model:
    """A compiled specification; ``bind`` gives it the state, ``solve`` a result for that state."""

    spark: SparkSession
    parts: spec.SpecParts
    table: str
    key: str
    decision: str
    over: str
    value: str
    rules: list[Encoded] = field(default_factory=list)
    tables: dict[str, DataFrame] = field(default_factory=dict)

    def only(self, *names: str) -> Model:
        """The same views with some of the rules."""
        parts = spec.SpecParts(self.parts.tables, self.parts.decisions, [r for r in self.parts.rules if r.kind == "view" or r.name in names], self.parts.lines)
        return Model(self.spark, parts, self.table, self.key, self.decision, self.over, self.value, [e for e in self.rules if e.name in names], self.tables)

    def explain(self) -> DataFrame:
        """rule, kind, shape and detail."""
        return self.spark.createDataFrame([(r.name, r.kind, r.shape, r.detail) for r in self.rules], "rule string, kind string, shape string, detail string")

    def bind(self, tables: dict[str, DataFrame]) -> Model:
        """The same rules over the given relations, which need the declared columns."""
        for name, columns in self.parts.tables.items():
            if missing := [c for c in columns if c not in tables[name].columns and c != self.decision]:
                raise spec.SpecError(f"relation {name} has no column {missing[0]}")
        return Model(self.spark, self.parts, self.table, self.key, self.decision, self.over, self.value, self.rules, dict(tables))

    def _candidates(self) -> DataFrame:
        """The decision table with a row for each value of its cell; a marked column holds the value."""
        tasks, nodes = self.tables[self.table], self.tables[self.over].select(F.col(self.value).alias("value_"), *(["cell_id"] if "cell_id" in self.tables[self.over].columns else []))
        rows = tasks.drop(self.decision)
        rows = rows.join(nodes, "cell_id") if "cell_id" in nodes.columns and "cell_id" in rows.columns else rows.crossJoin(nodes)
        # marked in one projection, so that nothing below reads what is marked
        kept = [F.col(c) for c in rows.columns if c not in (self.key, "value_")]
        return rows.select(F.col(self.key).alias(self.key, metadata={_KEY: True}), *kept, F.col("value_").cast("long").alias(self.decision, metadata={_MARK: True}))

    def _relations(self) -> dict[str, DataFrame]:
        """The tables as rules read them: a value that several cells share, as the null node, is one row."""
        nodes = self.tables[self.over]
        if "cell_id" not in nodes.columns or "cell_id" in self.parts.tables[self.over]:
            return self.tables
        return {**self.tables, self.over: nodes.select(*self.parts.tables[self.over]).distinct()}

    def _views(self, known: dict[str, DataFrame]) -> dict[str, DataFrame]:
        """The relations with the specification's views; a view without unknowns reads the decision table as it is."""
        plain, known = dict(known), dict(known)
        known[self.table] = self._candidates()
        for r in self.parts.rules:
            if r.kind == "view":
                view = spec._run(self.spark, _expanded(r.rows), known)
                if not _touched(_plan(view)):
                    view = plain[r.name] = spec._run(self.spark, _expanded(r.rows), plain)
                known[r.name] = view
        return known

    def terms(self) -> DataFrame:
        """All terms of the model, as rows of ``TERMS``."""
        known = self._views(self._relations())
        cells = "cell_id" in self.tables[self.table].columns
        cell = F.col("cell_id").cast("long") if cells else F.lit(0).cast("long")
        of = self.tables[self.table].select(F.col(self.key).alias("task"), cell.alias("cell_id"))
        out = known[self.table].select(cell.alias("cell_id"), F.lit("pair").alias("kind"), F.lit("").alias("rule"), F.col(self.key).cast("long").alias("task"), F.col(self.decision).alias("node"), *(F.lit(None).cast(t).alias(c) for c, t in (("grp", "string"), ("val", "long"), ("cap", "long"), ("part", "long"))))
        part = 0
        for r, e in zip([r for r in self.parts.rules if r.kind != "view"], self.rules, strict=True):
            for kind, rows in _encode(self.spark, r, e, known):
                # a rule may bound several sums of the same group; part tells their terms apart
                part += 1
                rows = rows.withColumn("kind", F.lit(kind)).withColumn("rule", F.lit(r.name)).withColumn("part", F.lit(part)).join(of, "task")
                out = out.unionByName(rows.select("cell_id", "kind", "rule", *(F.col(c).cast("string" if c == "grp" else "long").alias(c) if c in rows.columns else F.lit(None).cast("string" if c == "grp" else "long").alias(c) for c in ("task", "node", "grp", "val", "cap", "part"))))
        return out

    def ground_violations(self) -> DataFrame:
        """rule and n_violations of the rules without unknowns: data that no decision can mend."""
        known, out = self._views(self._relations()), None
        for r, e in zip([r for r in self.parts.rules if r.kind != "view"], self.rules, strict=True):
            if r.kind == "hard" and e.shape == "ground":
                one = spec._run(self.spark, f"select '{r.name}' as rule, count(*) as n_violations from ({r.rows}) as v where not coalesce({r.check}, true)", known)
                out = one if out is None else out.unionByName(one)
        return out if out is not None else self.spark.createDataFrame([], "rule string, n_violations long")

    def solve(self, timeout: float | None = None, fails: int = 2_000, partial: bool = False) -> Result:
        """The decision table with its column filled in (null where a cell has no solution), and a status for each cell.

        partial: a cell that cannot take all of its tasks takes as many as can be found, and the others stay null.
        """
        terms = self.terms()
        solved = solved_terms(terms, timeout, fails, partial)
        chosen = solved.select(F.col("task").alias(self.key), F.col("node").alias(self.decision))
        filled = self.tables[self.table].drop(self.decision).join(chosen, self.key, "left")
        status = solved.groupBy("cell_id").agg(F.max("status").alias("status"), F.max("objective").alias("objective"), F.count(F.lit(1)).alias("n_tasks"), F.count("node").alias("n_placed"), F.max("n_terms").alias("n_terms"), F.max("seconds").alias("seconds"))
        return Result({self.table: filled.select(*self.tables[self.table].columns)}, status, terms)

    def audit(self, filled: DataFrame) -> DataFrame:
        """rule, n_rows and n_violations of every hard rule over a filled decision table, as plain SQL."""
        parts = spec.SpecParts(rules=[spec.Rule(r.name, r.kind, _expanded(r.rows), r.check and _expanded(r.check)) for r in self.parts.rules])
        return spec.audit_hard(self.spark, parts, {**self._relations(), self.table: filled})


def compile_text(spark: SparkSession, text: str, over: str = "nodes") -> Model:
    """Reads the rules from a specification and no data; the decision takes values of the first column of ``over``.

    The first column of the decision table is its key. A rule whose shape has no encoding is refused
    by name.
    """
    parts = spec.split_spec(text)
    if len(parts.decisions) != 1 or len(next(iter(parts.decisions.values()))) != 1:
        raise spec.SpecError("one table with one decision column is needed")
    (table, (decision,)), = parts.decisions.items()
    bodies = {m[1]: m[2] for _, sql in spec.statements(text) if (m := re.match(r"create\s+table\s+(\w+)\s*\((.*)\)$", sql, re.I | re.S))}
    empty = {name: spark.createDataFrame([], StructType.fromDDL(body)) for name, body in bodies.items()}
    model = Model(spark, parts, table, parts.tables[table][0], decision, over, parts.tables[over][0], [], empty)
    known = model._views(empty)
    model.rules = [_shape(spark, r, known) for r in parts.rules if r.kind != "view"]
    return model


def _checked(spark: SparkSession, r: spec.Rule, known: dict[str, DataFrame]):
    """The analysed plan of a rule's rows with its predicate as the column ok_, and that predicate."""
    plan = _plan(spec._run(spark, f"select ({_expanded(r.check)}) as ok_ from ({_expanded(r.rows)}) as v", known))
    top = plan
    while _kind(top) != "Project":
        top = top.child()
    return plan, _seq(top.projectList())[0].child()


def _outputs(aggregate) -> dict[int, tuple[str, object]]:
    """The aggregate's outputs by expression id: name and expression."""
    return {e.exprId().id(): (e.name(), e) for e in _seq(aggregate.aggregateExpressions())}


def _called(expr) -> object | None:
    """The aggregate function in an output, if it is nothing else."""
    own = _unwrapped(expr)
    return own if _kind(own) == "AggregateExpression" else None


def _shape(spark: SparkSession, r: spec.Rule, known: dict[str, DataFrame]) -> Encoded:
    if r.kind == "soft":
        plan = _plan(spec._run(spark, _expanded(r.rows), known))
        if not _touched(plan):
            return Encoded(r.name, "soft", "ground")
        outer = _aggregates(plan)
        if not outer:
            raise spec.SpecError(f"rule {r.name}: a soft rule over unknowns must be one aggregate")
        if len(outer) == 2 and _kind(_called(_seq(outer[0].aggregateExpressions())[0]).aggregateFunction()) == "Min":
            return Encoded(r.name, "soft", "threshold", "least of bounded sums")
        if len(outer) == 1 and not outer[0].groupingExpressions().size():
            return Encoded(r.name, "soft", "linear", "score of each value")
        raise spec.SpecError(f"rule {r.name}: no encoding for this soft rule")
    plan, check = _checked(spark, r, known)
    if not _touched(plan):
        return Encoded(r.name, "hard", "ground")
    for node in _nodes(plan):
        if _kind(node) in ("Distinct", "Sort", "GlobalLimit", "Window") and _tainted(node):
            raise spec.SpecError(f"rule {r.name}: {_kind(node)} over an unknown; move it to a view without decision columns")
        if _kind(node) == "Join" and _kind(node.joinType()).rstrip("$") not in ("Inner", "Cross", "LeftSemi", "LeftAnti") and _tainted(node):
            raise spec.SpecError(f"rule {r.name}: outer join over an unknown; move it to a view without decision columns")
    outer = _aggregates(plan)
    if not outer:
        return Encoded(r.name, "hard", "domain", "values that the predicate allows")
    if len(outer) > 1:
        raise spec.SpecError(f"rule {r.name}: an aggregate of aggregates over unknowns")
    _pair(spark, r.name, outer[0].child())
    kinds = sorted({_bound(r.name, c, outer[0])[0] for c in _conjuncts(check)})
    return Encoded(r.name, "hard", "+".join(kinds), f"{len(_conjuncts(check))} predicates")


def _bound(rule: str, part, aggregate) -> tuple:
    """What a predicate says of a group: (bounded, function, cap SQL, strict), (different, argument) or (together, argument)."""
    outputs = _outputs(aggregate)

    def function(expr):
        own = _unwrapped(expr)
        if _kind(own) == "AttributeReference" and own.exprId().id() in outputs:
            return _called(outputs[own.exprId().id()][1])
        return own if _kind(own) == "AggregateExpression" else None

    own = _unwrapped(part)
    if _kind(own) == "AttributeReference" and own.exprId().id() in outputs:
        own = _unwrapped(outputs[own.exprId().id()][1])  # a predicate that the view has computed
    if _kind(own) in ("LessThanOrEqual", "LessThan", "GreaterThanOrEqual", "GreaterThan", "EqualTo"):
        left, right = function(own.left()), function(own.right())
        if _kind(own) == "EqualTo":
            if left and right and left.isDistinct() != right.isDistinct():
                one = left if left.isDistinct() else right
                return "different", _seq(one.aggregateFunction().children())[0]
        else:
            turned = _kind(own).startswith("Greater")
            agg, cap = (right, own.left()) if turned else (left, own.right())
            if agg is not None and not _tainted_group(cap, outputs):
                if agg.isDistinct():
                    if _plain(cap) == "1" or re.fullmatch(r"CAST\(1 AS BIGINT\)|1L?", _plain(cap)):
                        return "together", _seq(agg.aggregateFunction().children())[0]
                elif _kind(agg.aggregateFunction()) in ("Sum", "Count"):
                    return "bounded", agg.aggregateFunction(), _plain(cap), "Equal" not in _kind(own)
    raise spec.SpecError(f"rule {rule}: no encoding for {_plain(part)[:80]} over an unknown")


def _tainted_group(expr, outputs: dict) -> bool:
    return any(_kind(n) == "AttributeReference" and n.exprId().id() in outputs and _called(outputs[n.exprId().id()][1]) is not None for n in _nodes(expr))


def _encode(spark: SparkSession, r: spec.Rule, e: Encoded, known: dict[str, DataFrame]):
    """The rule's terms: pairs of a kind and rows with task, node and what else the kind has."""
    if e.shape == "ground":
        return
    if e.shape == "domain":
        rows = spec._run(spark, f"select * from ({_expanded(r.rows)}) as v where not coalesce({_expanded(r.check)}, true)", known)
        yield "forbid", rows.select(*_pair(spark, r.name, _plan(rows))).distinct()
        return
    if r.kind == "soft":
        plan = _plan(spec._run(spark, _expanded(r.rows), known))
        outer = _aggregates(plan)
        call = _called(_seq(outer[0].aggregateExpressions())[0]).aggregateFunction()
        if e.shape == "linear":
            if _kind(call) not in ("Sum", "Count"):
                raise spec.SpecError(f"rule {r.name}: {_kind(call)} of unknowns has no encoding")
            rows = _frame(spark, outer[0].child())
            value = F.lit(1) if _kind(call) == "Count" else _column(spark, _seq(call.children())[0])
            yield "score", rows.select(*_pair(spark, r.name, outer[0].child()), value.alias("val"))
            return
        spare = _unwrapped(_seq(call.children())[0])
        outputs = _outputs(outer[1])
        if _kind(spare) == "AttributeReference":
            spare = next(_unwrapped(x) for p in _nodes(plan) if _kind(p) == "Project" for x in _seq(p.projectList()) if x.exprId().id() == spare.exprId().id() and _kind(x) == "Alias")
        if _kind(spare) != "Subtract":
            raise spec.SpecError(f"rule {r.name}: the least of something else than a bound less a sum")
        used = _unwrapped(spare.right())
        agg = _called(outputs[used.exprId().id()][1]) if _kind(used) == "AttributeReference" else _called(used)
        yield "spare", _grouped(spark, outer[1], agg.aggregateFunction(), _plain(spare.left()))
        return
    plan, check = _checked(spark, r, known)
    outer = _aggregates(plan)[0]
    for part in _conjuncts(check):
        kind, *rest = _bound(r.name, part, outer)
        if kind == "bounded":
            rows = _grouped(spark, outer, rest[0], rest[1])
            yield "bounded", rows.withColumn("cap", F.col("cap") - 1) if rest[2] else rows
        else:
            rows = _frame(spark, outer.child())
            keys = [_column(spark, x).cast("string") for x in _seq(outer.groupingExpressions())]
            yield kind, rows.select(*_pair(spark, r.name, outer.child()), F.concat_ws("|", F.lit(r.name), *keys).alias("grp"), _column(spark, rest[0]).cast("long").alias("val"))


def _pair(spark: SparkSession, rule: str, plan) -> list[Column]:
    """The task and the value of a row of a plan over candidates."""
    key, value = _marked(plan, _KEY), _marked(plan, _MARK)
    if key is None or value is None:
        raise spec.SpecError(f"rule {rule} must keep the key and the decision column of its rows")
    return [_column(spark, key).cast("long").alias("task"), _column(spark, value).cast("long").alias("node")]


def _grouped(spark: SparkSession, aggregate, function, cap: str) -> DataFrame:
    """What each task adds to which group under each value, with the group's bound."""
    rows = _frame(spark, aggregate.child())
    value = F.lit(1) if _kind(function) == "Count" else _column(spark, _seq(function.children())[0])
    keys = [(f"k{n}_", x) for n, x in enumerate(_seq(aggregate.groupingExpressions()))]
    named = {e.name(): e for e in _seq(aggregate.aggregateExpressions()) if _called(e) is None}
    out = rows.select(
        *_pair(spark, "", aggregate.child()), value.cast("long").alias("val_"),
        *(_column(spark, x).cast("string").alias(n) for n, x in keys),
        *(_column(spark, _unwrapped(x) if _kind(x) == "Alias" else x).alias(n) for n, x in named.items()),
    )
    return out.select("task", "node", F.concat_ws("|", *(n for n, _ in keys)).alias("grp"), F.col("val_").alias("val"), F.expr(cap).cast("long").alias("cap"))


# --- search --------------------------------------------------------------------------------------------------------

#: More than any sum, yet sums of many of them fit.
_FAR = np.iinfo(np.int64).max // 4


class Cell:
    """The terms of one cell as arrays over (task, value), filled as its rows come: pairs first, then a kind and part at a time."""

    def __init__(self, tasks: np.ndarray, nodes: np.ndarray):
        self.tasks, self.nodes = tasks, nodes
        self.dom = np.zeros((len(tasks), len(nodes)), bool)
        self.sums: list[list[np.ndarray]] = []  # group, share and bound of each rule
        self.most: list[np.ndarray] = []  # the largest share of each task
        self.spare: list[int] = []
        self.classes: list[tuple[str, np.ndarray, np.ndarray]] = []  # kind, members, and the members' values
        self.of: dict[int, list[tuple[int, int]]] = {}  # the classes of a task, and its place there
        self.score = np.zeros(self.dom.shape, np.int64)
        self.scored = False
        self.n_terms = 0
        self.now: tuple[int, int] | None = None
        self.held: list = []

    def at(self, rows: dict) -> tuple[np.ndarray, np.ndarray]:
        return np.searchsorted(self.tasks, rows["task"]), np.searchsorted(self.nodes, rows["node"])

    def add(self, kind: str, part: int, rows: dict) -> None:
        """Some terms of a kind and part; those of one part come together."""
        self.n_terms += len(rows["task"])
        if self.now != (kind, part):
            self.end()
            self.now = (kind, part)
            if kind in ("bounded", "spare"):
                self.held = [np.zeros(self.dom.shape, bool), *(np.zeros(self.dom.shape, np.int64) for _ in range(3))]
        if kind == "pair":
            self.dom[self.at(rows)] = True
        elif kind == "forbid":
            self.dom[self.at(rows)] = False
        elif kind == "score":
            np.add.at(self.score, self.at(rows), rows["val"])
            self.scored = True
        elif kind in ("bounded", "spare"):
            known, group, share, cap, *_ = self.held
            i, n = self.at(rows)
            fits = ~known[i, n] | (group[i, n] == rows["grp"])
            group[i[fits], n[fits]] = rows["grp"][fits]
            fits &= group[i, n] == rows["grp"]
            known[i[fits], n[fits]], cap[i[fits], n[fits]] = True, rows["cap"][fits]
            np.add.at(share, (i[fits], n[fits]), rows["val"][fits])
            if not fits.all():  # a value that counts in several groups
                self.held.append({c: x[~fits] for c, x in rows.items()})
        else:
            self.held.append((*self.at(rows), rows["grp"], rows["val"]))

    def end(self) -> None:
        """Takes in what the last part has held."""
        kind, held, self.held, self.now = self.now[0] if self.now else "", self.held, [], None
        if kind in ("bounded", "spare"):
            known, group, share, cap, *more = held
            spot = np.flatnonzero(known)
            names, code = np.unique(group.ravel()[spot], return_inverse=True)
            bound = np.zeros(len(names), np.int64)
            bound[code] = cap.ravel()[spot]
            named = np.full(self.dom.shape, -1, np.int32)
            named.ravel()[spot] = code
            if kind == "spare":
                self.spare.append(len(self.sums))
            self.sums.append([named, share, bound])
            self.most.append(np.abs(share).max(axis=1))
            for rows in more:
                self.n_terms -= len(rows["task"])
                self.add(kind, -1, rows)
            self.end() if more else None
        elif kind in ("different", "together"):
            i, n, group, val = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(group, kind="stable")
            for own in np.split(order, np.flatnonzero(np.diff(group[order])) + 1):
                members, row = np.unique(i[own], return_inverse=True)
                if len(members) < 2:
                    continue
                value = np.full((len(members), len(self.nodes)), np.iinfo(np.int64).min)
                value[row, n[own]] = val[own]
                for k, m in enumerate(members):
                    self.of.setdefault(int(m), []).append((len(self.classes), k))
                self.classes.append((kind, members, value))

    def _most_score(self, dom: np.ndarray, left: np.ndarray, free: list[np.ndarray]) -> int:
        """No less than what the open tasks can still score: what lies above a task's least score takes room in the groups that give it."""
        score = np.where(dom[left], self.score[left], -_FAR)
        best = score.max(axis=1)
        out = int(best.sum())
        base = np.where(dom[left], self.score[left], _FAR).min(axis=1)
        gain = best - base
        better = dom[left] & (self.score[left] > base[:, None])
        for (g, v, _), f in zip(self.sums, free, strict=True):
            if not len(f) or not better.any() or (better & (g[left] < 0)).any():
                continue
            used = np.unique(g[left][better])
            room = int(np.maximum(f[used], 0).sum())
            need = np.maximum(np.where(better, v[left], _FAR).min(axis=1), 0)
            own = np.flatnonzero(gain > 0)
            own = own[np.argsort(need[own] / gain[own], kind="stable")]
            upto = np.cumsum(need[own])
            k = int(np.searchsorted(upto, room, side="right"))
            value = int(base.sum()) + int(gain[own[:k]].sum())
            if k < len(own):
                value += int((room - (int(upto[k - 1]) if k else 0)) * int(gain[own[k]]) // int(need[own[k]]))
            out = min(out, value)
        return out

    def search(self, floor: int | None, least: int | None, limits: kernel.Limits, tight: bool = False) -> tuple[np.ndarray | None, bool]:
        """An assignment with each spare sum at floor or more and a score above least; and whether the search ended.

        Values of the best score come first, then those that leave most room, or least if tight.
        """
        bound = [b - floor if k in self.spare and floor is not None else b for k, (_, _, b) in enumerate(self.sums)]
        dom = self.dom.copy()
        for (g, v, _), b in zip(self.sums, bound, strict=True):
            if len(b):
                dom &= (g < 0) | (v <= b[np.maximum(g, 0)])
        # what holds for the whole search: sums in which every value needs room, values whose group has room for all tasks, and the order of the tasks
        full = [len(b) > 0 and not (dom & (g < 0)).any() for (g, _, _), b in zip(self.sums, bound, strict=True)]
        ample = [np.zeros(dom.shape, bool) if not len(b) or v.min() < 0 else (g >= 0) & (b >= v.max(axis=1).sum())[g] for (g, v, _), b in zip(self.sums, bound, strict=True)]
        tied_up = [not bool((a | ~dom | (g < 0)).all()) for (g, _, _), a in zip(self.sums, ample, strict=True)]  # sums that can rule out a value
        in_turn = np.zeros(len(self.tasks), bool)  # tasks whose value says something of other tasks' values
        in_turn[list(self.of)] = True
        in_turn |= any(v.size and v.min() < 0 for _, v, _ in self.sums)
        weight = np.max(self.most, axis=0) if self.sums else np.zeros(len(self.tasks))
        # small tasks first where scores count, so that many find room
        weight = weight / np.maximum(1, self.score.max(axis=1)) if self.scored else -weight
        begun, fails = time.monotonic(), 0
        stack: list[tuple] = []
        state = (dom, [b.copy() for b in bound], np.full(len(self.tasks), -1))
        while True:
            dom, free, at = state
            left = np.flatnonzero(at < 0)
            own = dom[left]
            count = np.count_nonzero(own, axis=1)
            alive = bool(count.all())
            forced = left[(count == 1) & ~in_turn[left]] if alive else left[:0]
            if len(forced):  # all at once, as no other value of theirs is left to come back to
                n = own[count == 1].argmax(axis=1)[~in_turn[left[count == 1]]]
                at[forced] = n
                left = np.flatnonzero(at < 0)
                for (g, v, _), f, tied in zip(self.sums, free, tied_up, strict=True):
                    group = g[forced, n]
                    np.subtract.at(f, group[group >= 0], v[forced, n][group >= 0])
                    if tied:
                        alive &= bool((f[group[group >= 0]] >= 0).all())
                        dom[left] &= (g[left] < 0) | (v[left] <= f[g[left]])
                if alive and len(left):
                    continue
                own, count = dom[left], np.count_nonzero(dom[left], axis=1)
            if alive and least is not None:
                done = int(self.score[np.flatnonzero(at >= 0), at[at >= 0]].sum()) if self.scored else 0
                alive = done + (self._most_score(dom, left, free) if len(left) else 0) > least
            for (g, v, _), f, whole, a, tied in zip(self.sums, free, full, ample, tied_up, strict=True) if alive and len(left) else ():
                if not len(f) or not tied or (own & a[left]).any():
                    continue
                groups = g[left]
                if whole or not (own & (groups < 0)).any():  # all of them need room somewhere
                    used = np.zeros(len(f), bool)
                    used[groups[own]] = True
                    alive &= bool(np.where(own, v[left], _FAR).min(axis=1).sum() <= np.maximum(f[used], 0).sum())
            if alive and not len(left):
                return at, True
            if alive:
                tied = np.flatnonzero(count == count.min())
                i = int(left[tied[weight[left[tied]].argmin()]])
                n = np.flatnonzero(dom[i])
                value = self.score[i, n]
                if len(n) > 1 and len(set(value.tolist())) == len(n):
                    n = n[value.argsort()[::-1]]
                elif len(n) > 1:
                    slack = np.min([np.where(g[i, n] >= 0, f[np.maximum(g[i, n], 0)] - v[i, n], _FAR) for (g, v, _), f in zip(self.sums, free, strict=True) if len(f)] or [np.zeros(len(n))], axis=0)
                    n = n[np.lexsort((n, slack if tight else -slack, -value))]
                stack.append((state, i, n.tolist()))
            else:
                fails += 1
            while stack and not stack[-1][2]:
                stack.pop()
                fails += 1
            if not stack:
                return None, True
            if fails > limits.fails or (limits.deadline is not None and time.monotonic() - begun > limits.deadline):
                return None, False
            (dom, free, at), i, values = stack[-1]
            state = self._take(dom.copy(), [f.copy() for f in free], at.copy(), i, int(values.pop(0)), tied_up)

    def _take(self, dom: np.ndarray, free: list[np.ndarray], at: np.ndarray, i: int, n: int, tied_up: list[bool]) -> tuple:
        at[i] = n
        dom[i] = False
        dom[i, n] = True
        left = np.flatnonzero(at < 0)
        for (g, v, _), f, tied in zip(self.sums, free, tied_up, strict=True):
            own = g[i, n]
            if own >= 0:
                f[own] -= v[i, n]
            if own >= 0 and tied:
                dom[left] &= (g[left] != own) | (v[left] <= f[own])
        for c, k in self.of.get(i, ()):
            kind, members, value = self.classes[c]
            open_ = at[members] < 0
            peers, theirs = members[open_], value[open_]
            dom[peers] &= (theirs != value[k, n]) if kind == "different" else (theirs == value[k, n])
        return dom, free, at

    def fill(self) -> tuple[np.ndarray, bool]:
        """An assignment of many tasks, -1 for the others, and whether no other one has more of them.

        Tasks that need the least share of what is scarcest come first, each on the value that leaves most
        of it. Shares of sums must not be negative, so that a task that finds no room never finds it later.
        """
        if any(v.size and v.min() < 0 for _, v, _ in self.sums):
            raise spec.SpecError("a plan that leaves tasks out needs sums without negative shares")
        at = np.full(len(self.tasks), -1)
        if not self.dom.any():
            return at, True
        free = [b.copy() for _, _, b in self.sums]
        taken: list[set | int | None] = [set() if kind == "different" else None for kind, _, _ in self.classes]
        share = np.zeros(self.dom.shape)
        for g, v, b in self.sums:
            if len(b):
                np.maximum(share, np.where(g >= 0, v / np.maximum(1, b)[np.maximum(g, 0)], 0), out=share)
        for i in np.argsort(np.where(self.dom, share, np.inf).min(axis=1), kind="stable").tolist():
            fits, slack = self.dom[i].copy(), np.ones(len(self.nodes))
            for (g, v, b), f in zip(self.sums, free, strict=True):
                if len(b):
                    own = np.maximum(g[i], 0)
                    room = f[own] - v[i]
                    fits &= (g[i] < 0) | (room >= 0)
                    np.minimum(slack, np.where(g[i] >= 0, room / np.maximum(1, b)[own], 1), out=slack)
            for c, k in self.of.get(i, ()):
                kind, _, value = self.classes[c]
                if kind == "different":
                    fits &= ~np.isin(value[k], list(taken[c]))
                elif taken[c] is not None:
                    fits &= value[k] == taken[c]
            if not fits.any():
                continue
            n = at[i] = int(np.where(fits, slack, -np.inf).argmax())
            for (g, v, _), f in zip(self.sums, free, strict=True):
                if g[i, n] >= 0:
                    f[g[i, n]] -= v[i, n]
            for c, k in self.of.get(i, ()):
                kind, _, value = self.classes[c]
                if kind == "different":
                    taken[c].add(int(value[k, n]))
                else:
                    taken[c] = int(value[k, n])
        return at, int((at >= 0).sum()) >= self._most_tasks()

    def _most_tasks(self) -> int:
        """No less than the tasks that any plan places: for each sum, those that need no room in it and the smallest shares of the rest."""
        open_ = self.dom.any(axis=1)
        out = int(open_.sum())
        for g, v, b in self.sums:
            if not len(b):
                continue
            free = (self.dom & (g < 0)).any(axis=1)
            bound = open_ & ~free
            need = np.sort(np.where(self.dom[bound], v[bound], _FAR).min(axis=1))
            used = np.unique(g[bound][self.dom[bound]])
            room = int(np.maximum(b[used], 0).sum())
            out = min(out, int(free.sum()) + int(np.searchsorted(np.cumsum(need), room, side="right")))
        return out

    def value(self, at: np.ndarray) -> int:
        """The soft rules' sum: the least spare of used groups and the scores."""
        rows = np.flatnonzero(at >= 0)
        at = at[rows]
        out = int(self.score[rows, at].sum())
        for k in self.spare:
            g, v, b = self.sums[k]
            own = g[rows, at]
            used = np.zeros(len(b), np.int64)
            np.add.at(used, own[own >= 0], v[rows, at][own >= 0])
            if (own >= 0).any():
                out += int((b - used)[np.unique(own[own >= 0])].min())
        return out


def optimise(cell: Cell, limits: kernel.Limits, partial: bool = False) -> tuple[np.ndarray | None, str]:
    """Bisection on one least spare, or improvement of the scores until none is left; both kinds together are not proved.

    partial: where no plan for all tasks is found, one for many of them, whatever the soft rules say of it.
    """
    begun = time.monotonic()

    def rest() -> kernel.Limits:
        return limits if limits.deadline is None else kernel.Limits(limits.fails, max(0.0, limits.deadline - (time.monotonic() - begun)))

    best, ended = cell.search(None, None, rest())
    if best is None and partial:
        best, ended = cell.fill()
        return best, kernel.OPTIMAL if ended and not cell.spare and not cell.scored else kernel.FEASIBLE
    if best is None:
        return None, kernel.INFEASIBLE if ended else kernel.UNKNOWN
    proved = not (cell.spare and cell.scored) and len(cell.spare) <= 1
    if cell.spare:
        bound = cell.sums[cell.spare[0]][2]
        low, high = cell.value(best) if not cell.scored else 0, int(bound.max())
        while low < high:
            mid = (low + high + 1) // 2
            at, ended = cell.search(mid, None, rest())
            if at is None and not ended:
                at, ended = cell.search(mid, None, rest(), tight=True)
            if at is not None:
                best, low = at, max(mid, cell.value(at) if not cell.scored and len(cell.spare) == 1 else mid)
            else:
                high, proved = mid - 1, proved and ended
    elif cell.scored:
        while True:
            at, ended = cell.search(None, cell.value(best), rest())
            if at is None:
                proved &= ended
                break
            best = at
    return best, kernel.OPTIMAL if proved else kernel.FEASIBLE


#: Kinds of terms in the order in which a cell takes them.
KINDS = ["pair", "forbid", "bounded", "spare", "different", "together", "score"]
#: Stands for a bound that is unknown, which passes.
_NO_CAP = 1 << 60
#: Stands for a value that is null: no value.
_NO_NODE = -(1 << 63)


def _runs(batches):
    """cell_id, kind, part and rows of terms sorted by these, in pieces."""
    for batch in batches:
        own = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in ("cell_id", "kind", "part", "task", "node", "grp", "val", "cap")}
        if not batch.num_rows:
            continue
        turn = (np.diff(own["cell_id"]) != 0) | (np.diff(own["kind"]) != 0) | (np.diff(own["part"]) != 0)
        edge = [0, *(np.flatnonzero(turn) + 1).tolist(), batch.num_rows]
        for lo, hi in zip(edge, edge[1:], strict=False):
            yield int(own["cell_id"][lo]), KINDS[own["kind"][lo]], int(own["part"][lo]), {c: own[c][lo:hi] for c in ("task", "node", "grp", "val", "cap")}


def _search(timeout: float | None, fails: int, partial: bool):
    schema = pa.schema([("cell_id", pa.int64()), ("task", pa.int64()), ("node", pa.int64()), ("status", pa.string()), ("objective", pa.int64()), ("n_terms", pa.int64()), ("seconds", pa.float64())])

    def solved(key: int, cell: Cell, begun: float) -> pa.RecordBatch:
        cell.end()
        at, status = optimise(cell, kernel.Limits(fails=fails, deadline=timeout), partial)
        n = len(cell.tasks)
        full = lambda x, t: pa.array([x] * n, t)
        node = pa.array(cell.nodes[at], mask=at < 0) if at is not None and len(cell.nodes) else pa.nulls(n, pa.int64())
        value = cell.value(at) if at is not None else None
        return pa.RecordBatch.from_arrays([full(key, pa.int64()), pa.array(cell.tasks), node, full(status, pa.string()), full(value, pa.int64()), full(cell.n_terms, pa.int64()), full(time.perf_counter() - begun, pa.float64())], schema=schema)

    def run(batches):
        last, cell, pairs, begun = None, None, [], 0.0

        def opened() -> Cell:
            task, node = (np.concatenate([p[c] for p in pairs]) for c in ("task", "node"))
            real = node != _NO_NODE
            own = Cell(np.unique(task), np.unique(node[real]))
            own.add("pair", 0, {"task": task[real], "node": node[real]})
            pairs.clear()
            return own

        for key, kind, part, rows in _runs(batches):
            if key != last:
                if last is not None:
                    yield solved(last, cell or opened(), begun)
                last, cell, begun = key, None, time.perf_counter()
            if kind == "pair":
                pairs.append(rows)
            else:
                cell = cell or opened()
                cell.add(kind, part, rows)
        if last is not None:
            yield solved(last, cell or opened(), begun)

    return run


def solved_terms(terms: DataFrame, timeout: float | None, fails: int, partial: bool = False) -> DataFrame:
    """``SOLVED`` rows of all cells; a worker reads a cell's terms piece by piece."""
    order = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind")) - 1
    own = terms.select("cell_id", order.cast("int").alias("kind"), F.coalesce("part", F.lit(0)).cast("int").alias("part"), "task", F.coalesce("node", F.lit(_NO_NODE)).alias("node"), F.xxhash64("grp").alias("grp"), F.coalesce("val", F.lit(0)).cast("long").alias("val"), F.coalesce("cap", F.lit(_NO_CAP)).cast("long").alias("cap"))
    # by number, as few bytes of terms can be much search, which adaptive execution would put into one task
    return own.repartition(solve.spread(terms), "cell_id").sortWithinPartitions("cell_id", "kind", "part").mapInArrow(_search(timeout, fails, partial), SOLVED)
