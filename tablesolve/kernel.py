"""A finite-domain kernel for one cell: assign tasks to nodes under capacities and group rules.

One variable per task; its domain is a row of a boolean matrix over the cell's nodes. Capacities act
as unit intervals packed on the node axis, one cumulative for each resource. Everything is numpy, so
that a cell is solved inside a Python worker.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np

OPTIMAL, FEASIBLE, INFEASIBLE, UNKNOWN = "OPTIMAL", "FEASIBLE", "INFEASIBLE", "UNKNOWN"


@dataclass
class Cell:
    """demand: tasks x resources; capacity: nodes x resources; domain: tasks x nodes.

    different: groups of tasks that need distinct classes; together: groups that need one class;
    classes: for each rule kind the class of each node (its own id, zone or domain).
    at_most: (group, k) pairs, k tasks of the group per node at most.
    """

    demand: np.ndarray
    capacity: np.ndarray
    domain: np.ndarray
    different: list[np.ndarray] = field(default_factory=list)
    together: list[np.ndarray] = field(default_factory=list)
    at_most: list[tuple[np.ndarray, int]] = field(default_factory=list)
    classes: np.ndarray | None = None

    def __post_init__(self):
        if self.classes is None:
            self.classes = np.arange(len(self.capacity))


@dataclass
class Limits:
    """A node limit keeps results the same on every machine; a deadline in seconds is for production."""

    fails: int = 20_000
    deadline: float | None = None
    gap: int = 0


@dataclass
class Solution:
    assignment: np.ndarray | None
    objective: int
    status: str
    nodes: int = 0


class Search:
    """Depth-first search with propagation; domains are restored from copies on backtracking."""

    def __init__(self, cell: Cell, limits: Limits, order: str = "spare", hint: np.ndarray | None = None, canonical: bool = False):
        self.c, self.limits, self.order, self.hint, self.canonical = cell, limits, order, hint, canonical
        n = len(cell.demand)
        self.member: list[list[tuple[str, int]]] = [[] for _ in range(n)]
        for kind, groups in (("different", cell.different), ("together", cell.together), ("at_most", [g for g, _ in cell.at_most])):
            for k, g in enumerate(groups):
                for i in g:
                    self.member[i].append((kind, k))
        self.fails = 0
        self.begun = time.monotonic()

    def run(self, floor: int = 0) -> np.ndarray | None:
        """An assignment that leaves at least floor of the first resource free on each used node."""
        free = self.c.capacity.astype(np.int64).copy()
        free[:, 0] -= floor
        dom = self.c.domain & (self.c.demand[:, None, :] <= free[None, :, :]).all(axis=2)
        self.fails = 0
        out = self._dive(dom, free, np.full(len(dom), -1))
        return out

    def _stop(self) -> bool:
        return self.fails > self.limits.fails or (self.limits.deadline is not None and time.monotonic() - self.begun > self.limits.deadline)

    def _sound(self, dom: np.ndarray, free: np.ndarray, at: np.ndarray) -> bool:
        left = at < 0
        if not left.any():
            return True
        if not dom[left].any(axis=1).all():
            return False
        useful = dom[left].any(axis=0)
        if (self.c.demand[left].sum(axis=0) > np.maximum(free[useful], 0).sum(axis=0)).any():
            return False
        for g in self.c.different:
            own = g[left[g]]
            if len(own) > 1 and len(np.unique(self.c.classes[dom[own].any(axis=0)])) < len(own):
                return False
        return True

    def _commit(self, i: int, n: int, dom: np.ndarray, free: np.ndarray, at: np.ndarray) -> bool:
        at[i] = n
        free[n] -= self.c.demand[i]
        dom[i] = False
        dom[i, n] = True
        left = at < 0
        dom[left, n] &= (self.c.demand[left] <= free[n]).all(axis=1)
        same = self.c.classes == self.c.classes[n]
        for kind, k in self.member[i]:
            if kind == "different":
                g = self.c.different[k]
                dom[np.ix_(g[left[g]], same)] = False
            elif kind == "together":
                g = self.c.together[k]
                dom[np.ix_(g[left[g]], ~same)] = False
            else:
                g, most = self.c.at_most[k]
                if (at[g] == n).sum() >= most:
                    dom[g[left[g]], n] = False
        return self._sound(dom, free, at)

    def _values(self, i: int, dom: np.ndarray, free: np.ndarray) -> np.ndarray:
        n = np.flatnonzero(dom[i])
        if self.canonical:
            return n
        slack = (free[n] - self.c.demand[i]).min(axis=1)
        rank = np.lexsort((n, -slack if self.order == "spare" else slack))
        n = n[rank]
        if self.hint is not None and self.hint[i] >= 0 and dom[i, self.hint[i]]:
            n = np.concatenate([[self.hint[i]], n[n != self.hint[i]]])
        return n

    def _dive(self, dom: np.ndarray, free: np.ndarray, at: np.ndarray) -> np.ndarray | None:
        if not self._sound(dom, free, at):
            self.fails += 1
            return None
        stack: list[tuple] = []
        while True:
            left = np.flatnonzero(at < 0)
            if not len(left):
                return at
            if self.canonical:
                i = int(left[0])
            else:
                size = dom[left].sum(axis=1)
                i = int(left[np.lexsort((left, -self.c.demand[left].max(axis=1), size))[0]])
            stack.append((i, list(self._values(i, dom, free)), dom, free, at))
            while True:
                if not stack or self._stop():
                    return None
                i, values, dom0, free0, at0 = stack[-1]
                if not values:
                    stack.pop()
                    self.fails += 1
                    continue
                n = int(values.pop(0))
                dom, free, at = dom0.copy(), free0.copy(), at0.copy()
                if self._commit(i, n, dom, free, at):
                    break
                self.fails += 1


def spare_of(cell: Cell, at: np.ndarray, groups: str = "sql") -> int:
    """The least free first resource over used nodes, or over all nodes for groups="total"."""
    used = np.zeros(len(cell.capacity), np.int64)
    np.add.at(used, at[at >= 0], cell.demand[at >= 0, 0])
    spare = cell.capacity[:, 0] - used
    if groups == "sql":
        spare = spare[np.unique(at[at >= 0])]
    return int(spare.min()) if len(spare) else 0


def feasible(cell: Cell, limits: Limits | None = None, **kind) -> Solution:
    s = Search(cell, limits or Limits(), **kind)
    at = s.run()
    status = FEASIBLE if at is not None else UNKNOWN if s._stop() else INFEASIBLE
    return Solution(at, 0, status, s.fails)


def maximise_min_spare(cell: Cell, limits: Limits | None = None, groups: str = "sql", canonical: bool = False) -> Solution:
    """Bisection: a least spare of z is possible exactly if all fits with capacities lowered by z.

    groups="sql" looks at used nodes only, as an inner join does; "total" at all nodes.
    """
    limits = limits or Limits()
    best = Search(cell, limits).run()
    if best is None:
        return feasible(cell, limits)
    top = int(cell.capacity[:, 0].max() - cell.demand[:, 0].min()) if len(cell.demand) else int(cell.capacity[:, 0].max(initial=0))
    if groups == "total":
        top = min(top, int(cell.capacity[:, 0].min()), int((cell.capacity[:, 0].sum() - cell.demand[:, 0].sum()) // max(1, len(cell.capacity))))
    lo, hi, proved = spare_of(cell, best, groups), top, True
    if groups == "sql" and len(cell.demand):
        need = int(cell.demand[:, 0].max())
        hi = min(hi, int(cell.capacity[:, 0].max()) - need)
    fails = 0
    while hi - lo > limits.gap:
        mid = (lo + hi + 1) // 2
        s = Search(cell, limits)
        at = s.run(mid)
        fails += s.fails
        if at is not None:
            best, lo = at, max(mid, spare_of(cell, at, groups))
        else:
            proved &= not s._stop()
            hi = mid - 1
    if canonical and proved:
        at = Search(cell, Limits(fails=10**7), canonical=True).run(lo)
        best = at if at is not None else best
    return Solution(best, lo, OPTIMAL if proved and not limits.gap else FEASIBLE, fails)


def place_most(cell: Cell, weight: np.ndarray, limits: Limits | None = None, bound: np.ndarray | None = None, max_null: int | None = None) -> Solution:
    """Places tasks of the greatest total weight; the others get node -1, the null node.

    Branch and bound in the order of weights. bound: tasks that sit on a node now (first value
    tried, and counted against max_null when they are taken off).
    """
    limits = limits or Limits()
    every = feasible(cell, Limits(fails=min(2000, limits.fails), deadline=limits.deadline), hint=bound)
    total = int(weight.sum())
    if every.assignment is not None:
        return Solution(every.assignment, total, OPTIMAL, every.nodes)
    s = Search(cell, limits, order="tight", hint=bound)
    order = np.lexsort((np.arange(len(weight)), -cell.demand.max(axis=1), -weight))
    tail = np.concatenate([np.cumsum(weight[order][::-1])[::-1], [0]])
    best: list = [None, -1]
    tries = 0

    def dive(k: int, value: int, off: int, dom: np.ndarray, free: np.ndarray, at: np.ndarray) -> None:
        nonlocal tries
        if value + tail[k] <= best[1] or tries > limits.fails:
            return
        if k == len(order):
            best[:] = [at.copy(), value]
            return
        i = int(order[k])
        for n in s._values(i, dom, free):
            tries += 1
            d, f, a = dom.copy(), free.copy(), at.copy()
            s._commit(i, int(n), d, f, a)
            dive(k + 1, value + int(weight[i]), off, d, f, a)
            if best[1] == total or tries > limits.fails:
                return
        taken = off + (bound is not None and bound[i] >= 0)
        if max_null is None or taken <= max_null:
            dive(k + 1, value, taken, dom, free, at)

    free = cell.capacity.astype(np.int64).copy()
    dom = cell.domain & (cell.demand[:, None, :] <= free[None, :, :]).all(axis=2)
    dive(0, 0, 0, dom, free, np.full(len(weight), -1))
    if best[0] is None:
        return Solution(None, 0, INFEASIBLE if tries <= limits.fails else UNKNOWN, tries)
    return Solution(best[0], best[1], OPTIMAL if tries <= limits.fails else FEASIBLE, tries)


def utilisation_range(load: np.ndarray, capacity: np.ndarray) -> int:
    """Highest less lowest utilisation in parts per million."""
    part = load * 1_000_000 // capacity
    return int(part.max() - part.min())


def rebalance(at: np.ndarray, size: np.ndarray, capacity: np.ndarray, max_moves: int, rounds: int = 400, seed: int = 0) -> Solution:
    """At most max_moves tasks to other nodes so that the utilisation range is as small as can be found.

    Steepest moves first; then sets of moves are undone at random and rebuilt, which leaves the local
    optima that single moves end in.
    """
    rng = np.random.default_rng(seed)
    start = at.copy()

    def load_of(x: np.ndarray) -> np.ndarray:
        return np.bincount(x, weights=size, minlength=len(capacity)).astype(np.int64)

    def descend(x: np.ndarray) -> np.ndarray:
        x, load = x.copy(), load_of(x)
        while True:
            moved = (x != start).sum()
            part = load / capacity
            hot, cold = int(part.argmax()), int(part.argmin())
            now = part.max() - part.min()
            best = None
            for source in {hot, int(np.argsort(part)[-2])}:
                for target in {cold, int(np.argsort(part)[1])}:
                    if source == target:
                        continue
                    for i in np.flatnonzero(x == source):
                        if moved >= max_moves and x[i] == start[i]:
                            continue
                        if load[target] + size[i] > capacity[target]:
                            continue
                        trial = part.copy()
                        trial[source] = (load[source] - size[i]) / capacity[source]
                        trial[target] = (load[target] + size[i]) / capacity[target]
                        value = (trial.max() - trial.min(), trial.var())
                        if value < (now - 1e-12, np.inf) and (best is None or value < best[0]):
                            best = (value, i, source, target)
            if best is None:
                return x
            _, i, source, target = best
            x[i] = target
            load[source] -= size[i]
            load[target] += size[i]

    best = descend(start)
    low = utilisation_range(load_of(best), capacity)
    for _ in range(rounds):
        x = best.copy()
        moved = np.flatnonzero(x != start)
        if len(moved):
            back = rng.choice(moved, size=rng.integers(1, min(6, len(moved)) + 1), replace=False)
            x[back] = start[back]
        load = load_of(x)
        for _ in range(rng.integers(1, 4)):
            if (x != start).sum() >= max_moves:
                break
            part = load / capacity
            source = int(rng.choice(np.argsort(part)[-4:]))
            target = int(rng.choice(np.argsort(part)[:4]))
            own = np.flatnonzero(x == source)
            if len(own) and source != target:
                i = rng.choice(own)
                if load[target] + size[i] <= capacity[target]:
                    x[i] = target
                    load[source] -= size[i]
                    load[target] += size[i]
        x = descend(x)
        value = utilisation_range(load_of(x), capacity)
        if value < low and (x != start).sum() <= max_moves:
            best, low = x, value
    return Solution(best, low, FEASIBLE)


def rebalance_exact(at: np.ndarray, size: np.ndarray, capacity: np.ndarray, max_moves: int) -> Solution:
    """The least utilisation range by enumeration, ties to the first assignment; for tiny instances."""
    codes = enumerate_codes(len(at), len(capacity))
    codes = codes[(codes != at).sum(axis=1) <= max_moves]
    load = np.stack([(size * (codes == n)).sum(axis=1) for n in range(len(capacity))], axis=1)
    part = load * 1_000_000 // capacity
    spread = part.max(axis=1) - part.min(axis=1)
    return Solution(codes[int(spread.argmin())], int(spread.min()), OPTIMAL)


def minimal_core(groups: list[str], infeasible) -> list[str]:
    """A subset of the groups that is infeasible while every subset of it less one group is not.

    Deletion filter: each group is dropped if the rest stays infeasible. Empty if all hold together.
    """
    if not infeasible(groups):
        return []
    core = list(groups)
    for g in list(groups):
        rest = [x for x in core if x != g]
        if infeasible(rest):
            core = rest
    return core


def enumerate_codes(tasks: int, values: int) -> np.ndarray:
    """All assignments as rows, in lexicographic order; for tiny cells only."""
    if values**tasks > 2_000_000:
        raise ValueError("too many assignments to enumerate")
    code = np.arange(values**tasks)
    return np.stack([code // values ** (tasks - 1 - i) % values for i in range(tasks)], axis=1) if tasks else np.zeros((1, 0), np.int64)
