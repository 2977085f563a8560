"""Specifications: tables with decision columns, views, hard rules with CHECK and soft rules.

A statement is preceded by an annotation comment: ``-- variable columns (c, ...)`` before a table,
``-- hard`` or ``-- soft`` before a view. Spark's parser knows no CHECK on views, so a scanner that
is aware of parentheses and quotes cuts it off first; the rest is Spark SQL.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

POLICIES = Path(__file__).parent / "policies"


@dataclass
class Rule:
    name: str
    kind: str  # hard, soft or view
    rows: str
    check: str | None = None
    uses: set[str] = field(default_factory=set)


@dataclass
class SpecParts:
    tables: dict[str, list[str]] = field(default_factory=dict)
    decisions: dict[str, list[str]] = field(default_factory=dict)
    rules: list[Rule] = field(default_factory=list)
    lines: int = 0


class SpecError(ValueError):
    pass


def statements(text: str) -> list[tuple[str, str]]:
    """(annotation, statement) pairs; semicolons in quotes and parentheses do not end a statement."""
    out, note, own, depth, quote = [], "", "", 0, ""
    for line in text.splitlines():
        if not quote and line.strip().startswith("--"):
            if not own.strip():
                note = line.strip()[2:].strip()
            continue
        for c in line + "\n":
            if quote:
                quote = "" if c == quote else quote
            elif c in "'\"`":
                quote = c
            elif c in "()":
                depth += 1 if c == "(" else -1
            elif c == ";" and depth == 0:
                out.append((note, own.strip()))
                note, own = "", ""
                continue
            own += c
    if own.strip():
        out.append((note, own.strip()))
    return out


def cut_check(sql: str) -> tuple[str, str | None]:
    """The query before a trailing CHECK (...), and the predicate."""
    depth, quote = 0, ""
    for i, c in enumerate(sql):
        if quote:
            quote = "" if c == quote else quote
        elif c in "'\"`":
            quote = c
        elif c in "()":
            depth += 1 if c == "(" else -1
        elif depth == 0 and (m := re.match(r"check\s*\(", sql[i:], re.I)) and (i == 0 or not sql[i - 1].isalnum()):
            body = sql[i + m.end() :].rstrip()
            if not body.endswith(")"):
                raise SpecError("CHECK must end the statement")
            return sql[:i].strip(), body[:-1].strip()
    return sql.strip(), None


def split_spec(text: str) -> SpecParts:
    parts = SpecParts(lines=sum(bool(x.strip()) and not x.strip().startswith("--") for x in text.splitlines()))
    for note, sql in statements(text):
        if m := re.match(r"create\s+table\s+(\w+)\s*\((.*)\)$", sql, re.I | re.S):
            cols = [c.split()[0] for c in re.split(r",(?![^()]*\))", m[2])]
            parts.tables[m[1]] = cols
            if v := re.match(r"variable\s+columns\s*\((.*)\)", note, re.I):
                own = [c.strip() for c in v[1].split(",")]
                if missing := [c for c in own if c not in cols]:
                    raise SpecError(f"table {m[1]} has no column {missing[0]}")
                parts.decisions[m[1]] = own
        elif m := re.match(r"create\s+view\s+(\w+)\s+as\s+(.*)$", sql, re.I | re.S):
            rows, check = cut_check(m[2])
            kind = note.lower() if note.lower() in ("hard", "soft") else "view"
            if kind == "hard" and check is None:
                raise SpecError(f"hard rule {m[1]} has no CHECK")
            if kind != "hard" and check is not None:
                raise SpecError(f"view {m[1]} has a CHECK but is not marked hard")
            parts.rules.append(Rule(m[1], kind, rows, check))
        else:
            raise SpecError(f"neither a table nor a view: {sql[:60]}")
    return parts


def relations(spark: SparkSession, sql: str) -> set[str]:
    """Names of the relations that a query reads, from Catalyst's unresolved plan."""
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(sql)
    return {re.sub(r"[\[\]\s]", "", str(n["multipartIdentifier"])) for n in json.loads(plan.toJSON()) if n["class"].endswith("UnresolvedRelation")} | {
        m.lower() for m in re.findall(r"'UnresolvedRelation \[(\w+)\]", plan.toString())
    }


#: Clauses of a rule over unknowns that must move to a view without them.
REFUSED = ["distinct", "order by", "limit", "over", "full join"]


@dataclass
class CompiledModel:
    """A specification with, for each rule, what it reads, whether it touches an unknown, and its encoding."""

    parts: SpecParts
    tainted: dict[str, bool]
    encoding: dict[str, str]
    warnings: dict[str, str]

    def explain(self, spark: SparkSession) -> DataFrame:
        rows = [(r.name, r.kind, self.tainted[r.name], self.encoding[r.name], self.warnings.get(r.name, "")) for r in self.parts.rules]
        return spark.createDataFrame(rows, "rule string, kind string, tainted boolean, encoding string, warning string")


def compile_model(spark: SparkSession, text: str) -> CompiledModel:
    """Splits, parses and classifies a specification; reads no data.

    A rule is tainted if it names a decision column of a table it reads, or reads a tainted view.
    Ground rules are left to Spark; tainted ones get the most compact encoding their shape allows.
    """
    parts = split_spec(text)
    tainted: dict[str, bool] = {}
    encoding: dict[str, str] = {}
    warnings: dict[str, str] = {}
    for r in parts.rules:
        body = f"{r.rows} {r.check or ''}".lower()
        r.uses = relations(spark, r.rows) | (relations(spark, f"select 1 where {r.check}") if r.check else set())
        named = any(re.search(rf"\b{c}\b", body) for t, cols in parts.decisions.items() if t in r.uses for c in cols)
        tainted[r.name] = named or any(tainted.get(u, False) for u in r.uses)
        if not tainted[r.name]:
            encoding[r.name] = "ground"
            continue
        for word in REFUSED:
            if r.kind != "view" and re.search(rf"\b{word}\b", re.sub(r"\(.*?\)", "", r.rows.lower())):
                raise SpecError(f"rule {r.name}: {word} over an unknown; move it to a view without decision columns")
        check = (r.check or "").lower()
        if "all_different" in body:
            encoding[r.name] = "alldiff"
        elif "all_equal" in body:
            encoding[r.name] = "alleq"
        elif re.search(r"\bin\s*\(\s*select", check):
            encoding[r.name] = "member"
        elif "sum(" in body and "group by" in body and r.kind == "hard":
            encoding[r.name] = "cumulative"
        elif r.kind == "soft" and re.search(r"\b(min|max)\(", body):
            encoding[r.name] = "threshold"
        else:
            encoding[r.name] = "linear"
            if " join " in body and " on " not in body:
                warnings[r.name] = "cross product"
    return CompiledModel(parts, tainted, encoding, warnings)


def load_policy(name: str) -> SpecParts:
    return split_spec((POLICIES / f"{name}.sql").read_text())


def policy_names() -> list[str]:
    return sorted(p.stem for p in POLICIES.glob("*.sql"))


def _run(spark: SparkSession, sql: str, tables: dict[str, DataFrame]) -> DataFrame:
    named = r"(?i)(\b(?:from|join)\s+)%s\b"
    used = {t: df for t, df in tables.items() if re.search(named % t, sql)}
    for t in used:
        sql = re.sub(named % t, rf"\g<1>{{{t}}}", sql)
    return spark.sql(sql, **used)


def views(spark: SparkSession, parts: SpecParts, tables: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """The state relations with the specification's own views added, each lazy."""
    out = dict(tables)
    for r in parts.rules:
        if r.kind == "view":
            out[r.name] = _run(spark, r.rows, out)
    return out


def violations(spark: SparkSession, parts: SpecParts, tables: dict[str, DataFrame], name: str) -> DataFrame:
    """Rows of a hard rule whose predicate is false; unknown passes, as in SQL."""
    known = views(spark, parts, tables)
    rule = next(r for r in parts.rules if r.name == name)
    return _run(spark, f"select * from ({rule.rows}) as v where not coalesce({rule.check}, true)", known)


def audit_hard(spark: SparkSession, parts: SpecParts, tables: dict[str, DataFrame]) -> DataFrame:
    """rule, n_rows, n_violations of each hard rule."""
    known, out = views(spark, parts, tables), None
    for r in (r for r in parts.rules if r.kind == "hard"):
        one = _run(spark, f"select '{r.name}' as rule, count(*) as n_rows, count_if(not ok) as n_violations from (select coalesce({r.check}, true) as ok from ({r.rows}) as v) as c", known)
        out = one if out is None else out.unionByName(one)
    return out


def audit_soft(spark: SparkSession, parts: SpecParts, tables: dict[str, DataFrame]) -> DataFrame:
    """rule, value of each soft rule; an empty one counts 0."""
    known, out = views(spark, parts, tables), None
    for r in (r for r in parts.rules if r.kind == "soft"):
        rows = _run(spark, r.rows, known)
        one = rows.select(F.lit(r.name).alias("rule"), F.coalesce(F.col(rows.columns[0]), F.lit(0)).cast("long").alias("value"))
        out = one if out is None else out.unionByName(one)
    return out


def check_sql(parts: SpecParts, name: str) -> str:
    """A hard rule's violating rows as one query over its own views, for other engines."""
    rule = next(r for r in parts.rules if r.name == name)
    own = "".join(f", {r.name} AS ({r.rows})" for r in parts.rules if r.kind == "view")
    return f"{own} SELECT * FROM ({rule.rows}) AS v WHERE NOT coalesce({rule.check}, true)"
