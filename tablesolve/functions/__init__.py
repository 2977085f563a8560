"""Modelling aggregates and label matching as native expressions, and the aggregate registry."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def all_different(col: Column) -> Column:
    """True if no two rows of the group have the same value."""
    return F.count(col) == F.countDistinct(col)


def all_equal(col: Column) -> Column:
    """True if the group's rows have one value at most."""
    return F.min(col).eqNullSafe(F.max(col))


def spread(col: Column) -> Column:
    return F.max(col) - F.min(col)


def at_most(predicate: Column, k: int) -> Column:
    return F.count_if(predicate) <= k


def at_least(predicate: Column, k: int) -> Column:
    return F.count_if(predicate) >= k


def within_capacity(demand: Column, capacity: Column) -> Column:
    """True if the group's demand fits its node's capacity, which is the same in all its rows."""
    return F.coalesce(F.sum(demand), F.lit(0)) <= F.min(capacity)


def increasing(col: Column, order: Column) -> Column:
    """True if the values never fall in the given order."""
    values = F.transform(F.array_sort(F.collect_list(F.struct(order.alias("o"), col.alias("v")))), lambda x: x["v"])
    return F.forall(F.sequence(F.lit(0), F.greatest(F.size(values) - 2, F.lit(0))), lambda i: F.coalesce(F.get(values, i) <= F.get(values, i + 1), F.lit(True)))


@dataclass(frozen=True)
class Aggregate:
    """A modelling aggregate: how rows are checked, which constraint kind it emits, which propagator keeps it."""

    name: str
    ground: Callable[..., Column]
    constraint: str
    propagator: str


AGGREGATES: dict[str, Aggregate] = {}


def register_aggregate(name: str, ground: Callable[..., Column], constraint: str, propagator: str) -> Aggregate:
    AGGREGATES[name] = Aggregate(name, ground, constraint, propagator)
    return AGGREGATES[name]


register_aggregate("all_different", all_different, "alldiff", "different")
register_aggregate("all_equal", all_equal, "alleq", "merge")
register_aggregate("capacity", within_capacity, "cumulative", "cumulative")
register_aggregate("at_most", at_most, "linear", "count")
register_aggregate("at_least", at_least, "linear", "count")
register_aggregate("spread", spread, "minmax", "bounds")
register_aggregate("increasing", increasing, "linear", "bounds")


def matches(labels: Column, key: str, op: str, values: list[str]) -> Column:
    """Whether a label map meets a requirement; a missing key meets NotIn and DoesNotExist only."""
    own = F.try_element_at(labels, F.lit(key))
    if op == "In":
        return F.coalesce(own.isin(values), F.lit(False))
    if op == "NotIn":
        return F.coalesce(~own.isin(values), F.lit(True))
    if op == "Exists":
        return own.isNotNull()
    if op == "DoesNotExist":
        return own.isNull()
    if op == "Gt":
        return F.coalesce(own.try_cast("long") > int(values[0]), F.lit(False))
    if op == "Lt":
        return F.coalesce(own.try_cast("long") < int(values[0]), F.lit(False))
    raise ValueError(f"unknown operator {op}: In, NotIn, Exists, DoesNotExist, Gt and Lt are known")


def matches_terms(labels: Column, terms: list[list[tuple[str, str, list[str]]]]) -> Column:
    """Node requirements: any term may hold, and within a term all its expressions must."""
    out = F.lit(not terms)
    for term in terms:
        own = F.lit(True)
        for e in term:
            own = own & matches(labels, *e)
        out = out | own
    return out
