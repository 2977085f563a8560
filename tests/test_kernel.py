"""The kernel against enumeration, and the baselines' behaviour."""

from __future__ import annotations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tablesolve import baselines, kernel


def cells():
    return st.tuples(st.lists(st.integers(1, 9), min_size=1, max_size=5), st.lists(st.integers(1, 20), min_size=1, max_size=4))


def _cell(demand, capacity, **rules):
    return kernel.Cell(np.array(demand)[:, None], np.array(capacity)[:, None], np.ones((len(demand), len(capacity)), bool), **rules)


@settings(max_examples=150, deadline=None)
@given(cells(), st.sampled_from(["sql", "total"]))
def test_max_min_spare_equals_enumeration(case, groups):
    demand, capacity = case
    best, code = baselines.solve_tiny(np.array(demand), np.array(capacity), groups) if _fits(case) else (None, None)
    found = kernel.maximise_min_spare(_cell(demand, capacity), groups=groups, canonical=groups == "sql")
    if best is None:
        assert found.assignment is None
    else:
        assert found.status == kernel.OPTIMAL
        assert found.objective == best
        if groups == "sql":
            assert kernel.spare_of(_cell(demand, capacity), found.assignment) == best


def _fits(case):
    demand, capacity = case
    codes = kernel.enumerate_codes(len(demand), len(capacity))
    return any((np.bincount(c, weights=demand, minlength=len(capacity)) <= capacity).all() for c in codes)


@settings(max_examples=100, deadline=None)
@given(cells(), st.lists(st.integers(1, 5), min_size=5, max_size=5))
def test_partial_placement_equals_enumeration(case, weights):
    demand, capacity = case
    weight = np.array(weights[: len(demand)])
    codes = kernel.enumerate_codes(len(demand), len(capacity) + 1)
    best = 0
    for c in codes:
        load = np.bincount(c, weights=demand, minlength=len(capacity) + 1)[: len(capacity)]
        if (load <= capacity).all():
            best = max(best, int(weight[c < len(capacity)].sum()))
    found = kernel.place_most(_cell(demand, capacity), weight, kernel.Limits(fails=10**6))
    assert found.objective == best


def test_all_different_by_class_needs_enough_classes():
    cell = _cell([1, 1, 1], [5, 5, 5], different=[np.arange(3)])
    assert len(set(kernel.feasible(cell).assignment)) == 3
    by_zone = _cell([1, 1, 1], [5, 5, 5], different=[np.arange(3)], classes=np.array([0, 0, 1]))
    assert kernel.feasible(by_zone).status == kernel.INFEASIBLE


def test_together_and_at_most():
    cell = _cell([2, 2, 2], [6, 5], together=[np.arange(3)])
    assert set(kernel.feasible(cell).assignment) == {0}
    capped = _cell([1, 1, 1], [9, 9], at_most=[(np.arange(3), 2)])
    at = kernel.feasible(capped).assignment
    assert np.bincount(at).max() == 2


def test_core_is_minimal():
    def infeasible(groups):
        return {"a", "b"} <= set(groups)

    assert kernel.minimal_core(["x", "a", "y", "b"], infeasible) == ["a", "b"]
    assert kernel.minimal_core(["x", "a"], infeasible) == []


def test_rebalance_beats_or_equals_hill_climbing():
    rng = np.random.default_rng(1)
    at, size = rng.choice(8, 200, p=[0.3, 0.2, 0.1, 0.1, 0.1, 0.1, 0.05, 0.05]), rng.integers(1, 60, 200)
    capacity = np.array([2500 + 300 * (k % 4) for k in range(8)])
    load = lambda x: np.bincount(x, weights=size, minlength=8).astype(np.int64)
    found = kernel.rebalance(at, size, capacity, 20)
    climbed = baselines.hill_climb(at, size, capacity, 20)
    start = kernel.utilisation_range(load(at), capacity)
    assert (found.assignment != at).sum() <= 20
    assert found.objective <= kernel.utilisation_range(load(climbed), capacity) < start


@pytest.mark.parametrize("slack", [1.0, 1.3])
def test_preemption_places_the_top_set(slack):
    priority = np.repeat([1, 3, 5], 6)
    cpu = np.tile([5, 4, 3, 3, 2, 2], 3)
    capacity = np.full(3, int(np.ceil(19 * slack / 3)) + 2)
    at, rounds = baselines.greedy_preempt(priority, cpu, capacity)
    assert rounds >= 1
    assert all(cpu[at == n].sum() <= capacity[n] for n in range(3))
    weight = np.where(priority == 5, 10_000, np.where(priority == 3, 100, 1))
    found = kernel.place_most(_cell(cpu.tolist(), capacity.tolist()), weight, kernel.Limits(fails=20_000))
    assert (found.assignment[priority == 5] >= 0).all()


def test_deadline_stops():
    hard = _cell([7] * 12, [20] * 4)
    assert kernel.feasible(hard, kernel.Limits(deadline=0.0, fails=10**9)).status in (kernel.UNKNOWN, kernel.INFEASIBLE)


def test_ladder_levels_agree_and_shrink():
    from itertools import product

    from tablesolve import ladder

    rng = np.random.default_rng(4)
    for _ in range(6):
        demand, capacity = rng.integers(1, 60, 4), rng.integers(40, 120, 3)
        want = max((min(int(c) - sum(int(d) for d, x in zip(demand, at, strict=True) if x == n) for n, c in enumerate(capacity)) for at in product(range(3), repeat=4)), default=-1)
        got = [ladder.solve(level, demand, capacity) for level in ladder.LEVELS]
        assert {v for v, _, _ in got} == {want if want >= 0 else -1}
        assert [v for _, v, _ in got] == sorted((v for _, v, _ in got), reverse=True)
        assert [c for _, _, c in got] == sorted((c for _, _, c in got), reverse=True)
