"""Searches inside a task that hold one solution: guided, feature-punishing and tabu search, and branch and bound.

A `Holder` keeps for each variable the objects that meet its windows, and looks them up again only once a neighbour has
moved. Plain numbers and one index look-up a window are much faster here than array calls on a single row.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator

import numpy as np

from ..functions.predicates import holds_one
from ..plans.estimate import default_params, problem_bits
from .task import Budget, Problem, Trace, rng_for

#: Worths that differ by less are equal.
CLOSE = 1e-12


class Holder:
    """One solution: objects, boxes, satisfied and violated edges by variable, cost."""

    def __init__(self, p: Problem, sol: np.ndarray | list[int]):
        self.p, self.sol = p, [int(o) for o in sol]
        self.box = [p.box(v, o) for v, o in enumerate(self.sol)]
        self.ok = [self._test(k) for k in range(len(p.edges))]
        self.sat = [sum(self.ok[k] for k in own) for own in p.incident]
        self.vio = [len(own) - s for own, s in zip(p.incident, self.sat, strict=True)]
        self.cost = self.ok.count(False)
        self._found: list[dict[int, int] | None] = [None] * p.n

    def _test(self, k: int) -> bool:
        i, j, e = self.p.edges[k]
        return holds_one(e.pred, self.box[i], self.box[j], dict(e.params))

    def options(self, v: int) -> dict[int, int]:
        """Objects of v that meet a window, with a bit for each window met; objects that rivals hold are among them."""
        found = self._found[v]
        if found is None:
            found = self._found[v] = self.p.masks(self.box, v)
        return found

    def others(self, v: int) -> Iterator[tuple[int, int]]:
        """(object, bits) of the options that v may be bound to in place of its present one."""
        barred = {self.sol[v], *(self.sol[u] for u in self.p.rivals[v])}
        return ((o, m) for o, m in self.options(v).items() if o not in barred)

    def move(self, v: int, obj: int) -> None:
        self.sol[v], self.box[v] = obj, self.p.box(v, obj)
        for k in self.p.incident[v]:
            now = self._test(k)
            i, j, _ = self.p.edges[k]
            self._found[j if i == v else i] = None
            if now != self.ok[k]:
                self.ok[k] = now
                change = 1 if now else -1
                self.cost -= change
                for u in (i, j):
                    self.sat[u] += change
                    self.vio[u] -= change

    def worst_first(self, weight: Callable[[int], float] | None = None) -> list[int]:
        """Variables by weight (violations) descending, satisfied ascending, number ascending."""
        by = weight or self.vio.__getitem__
        return sorted(range(self.p.n), key=lambda v: (-by(v), self.sat[v], v))

    def seen_by(self, t: Trace, round_: int) -> None:
        if self.cost < t.best_cost or t.keep > 1:
            t.see(np.array([self.sol]), np.array([self.cost]), round_)


class Penalties:
    """(chain, variable, object) -> count; an array for small problems, a table of the penalised ones otherwise."""

    def __init__(self, p: Problem, chains: int, memory: str):
        if memory not in ("dense", "hash"):
            raise ValueError(memory)
        self.dense = memory == "dense"
        self.cells = np.zeros((chains, p.n, int(p.sizes.max())), np.int32) if self.dense else {}

    def get(self, chain: int, v: int, obj: int) -> int:
        return int(self.cells[chain, v, obj]) if self.dense else self.cells.get((chain, v, obj), 0)

    def put(self, chain: int, v: int, obj: int, value: int) -> None:
        self.cells[chain, v, obj] = value


def guided_step(h: Holder, penalty: Callable[[int, int], int], lam: float, worst_by: str = "effective", anywhere: Callable[[Holder, int], int] | None = None) -> list[float] | None:
    """One move by effective worth, the conditions met less the weighted penalty: the first variable, worst first, that has a
    better object gets it. An object that meets no window and has no penalty is worth 0; the index does not list these, but
    a variable that meets none and for which it lists no other object goes to one that `anywhere` draws (-1: none), once
    its present one is penalised. None where one moved; else for each variable by how much its best other falls short."""
    now = [penalty(v, o) for v, o in enumerate(h.sol)]
    weight = (lambda v: h.vio[v] + lam * now[v]) if worst_by == "effective" else None
    short = [math.inf] * h.p.n
    for v in h.worst_first(weight):
        own, best, obj = h.sat[v] - lam * now[v], -math.inf, -1
        for o, met in h.others(v):
            worth = met.bit_count() - lam * penalty(v, o)
            if worth > best or (worth == best and o < obj):
                best, obj = worth, o
        if anywhere is not None and obj < 0 and not h.sat[v]:
            best = 0.0
            obj = anywhere(h, v) if own < -CLOSE else -1
        if best > own + CLOSE and obj >= 0:
            h.move(v, obj)
            return None
        short[v] = own - best
    return short


def stuck_rounds(short: list[float], now: list[int], lam: float, penalise: str) -> float:
    """Rounds in which a stuck solution gathers penalties and nothing else: one less than the first variable needs to move. A
    variable's own penalty has to grow by its shortfall over lambda; under 'min' it grows once the common level is up to it."""
    level = min(now)
    need = [math.floor((s + CLOSE) / lam) + 1 + (n - level if penalise == "min" else 0) for s, n in zip(short, now, strict=True) if s < math.inf]
    return max(1, min(need) - 1) if need else math.inf


def guided_search(p: Problem, budget: Budget, lam: float | None = None, seed: int = 0, run: int = 0, chains: int = 1, memory: str = "hash", penalise: str = "min", worst_by: str = "effective", fast_forward: bool = True, start: np.ndarray | None = None, penalties: Penalties | None = None) -> Trace:
    """One seed for each chain. Moves lower the effective cost; at a local maximum the assignments with the least penalty
    get one more ('all': every one does). With fast_forward the rounds in which a stuck solution only gathers penalties are
    added in one go. With lambda zero a chain ends at its first maximum."""
    lam = default_params(problem_bits(p.sizes)).lam if lam is None else lam
    rng, t = rng_for(seed, run, "guided"), Trace(budget, len(p.edges))
    p.trace = t
    sols = p.random(rng, chains) if start is None else start
    holders, pen = [Holder(p, s) for s in sols], penalties or Penalties(p, len(sols), memory)
    ended, round_ = [False] * len(holders), 0

    def anywhere(c: int, h: Holder, v: int) -> int:
        for o in rng.integers(0, p.sizes[v], 16).tolist():
            if o not in [h.sol[u] for u in p.rivals[v]] and not pen.get(c, v, o):
                return o
        return -1

    while True:
        for h in holders:
            h.seen_by(t, round_)
        if t.over(round_) or all(ended):
            return t
        for c, h in enumerate(holders):
            if ended[c]:
                continue
            short = guided_step(h, lambda v, o, c=c: pen.get(c, v, o), lam, worst_by, (lambda h, v, c=c: anywhere(c, h, v)) if lam > 0 else None)
            if short is None:
                continue
            now = [pen.get(c, v, o) for v, o in enumerate(h.sol)]
            steps = stuck_rounds(short, now, lam, penalise) if lam > 0 else 1
            ended[c] = lam == 0
            if not fast_forward or steps == math.inf:
                steps = 1
            elif budget.maxima is not None:
                steps = max(1, min(steps, budget.maxima - t.maxima))
            level = min(now)
            for v, (o, n) in enumerate(zip(h.sol, now, strict=True)):
                value = n + steps if penalise == "all" else max(n, level + steps)
                if value != n:
                    pen.put(c, v, o, int(value))
            t.maxima += int(steps)
            t.forwarded += int(steps) - 1
        round_ += 1


def feature_search(p: Problem, budget: Budget, lam: float = 0.5, seed: int = 0, run: int = 0, start: np.ndarray | None = None) -> Trace:
    """Punishes features of local maxima in place of their assignments: the feature of a solution is its set of violated
    edges, and a solution costs lambda more for each maximum that had the same. Unrelated solutions that share a feature are
    avoided too."""
    rng, t = rng_for(seed, run, "features"), Trace(budget, len(p.edges))
    p.trace = t
    h, punished, round_ = Holder(p, p.random(rng, 1)[0] if start is None else start), {}, 0
    own = [sum(1 << k for k in ks) for ks in p.incident]
    while True:
        h.seen_by(t, round_)
        if t.over(round_):
            return t
        feature = sum(1 << k for k, ok in enumerate(h.ok) if not ok)
        price = lambda f: f.bit_count() + lam * punished.get(f, 0)
        here, best = price(feature), None
        for v in h.worst_first():
            rest = feature & ~own[v]
            for o, met in h.others(v):
                there = price(rest | sum(1 << k for at, k in enumerate(p.incident[v]) if not met >> at & 1))
                if there < here - CLOSE and (best is None or (there, o) < best[:2]):
                    best = there, o, v
            if best is not None:
                break
        if best is None:
            punished[feature] = punished.get(feature, 0) + 1
            t.maxima += 1
        else:
            h.move(best[2], best[1])
        round_ += 1


def tabu_search(p: Problem, budget: Budget, tenure: int = 1000, seed: int = 0, run: int = 0, start: np.ndarray | None = None, on_visit: Callable[[tuple[int, ...]], None] | None = None) -> Trace:
    """The best move of any variable to a solution not visited in the last `tenure` rounds, better or not; where there is
    none, a new random solution."""
    rng, t = rng_for(seed, run, "tabu"), Trace(budget, len(p.edges))
    p.trace = t
    h, visited, round_ = Holder(p, p.random(rng, 1)[0] if start is None else start), {}, 0
    while True:
        h.seen_by(t, round_)
        if t.over(round_):
            return t
        visited[tuple(h.sol)] = round_
        if on_visit is not None:
            on_visit(tuple(h.sol))
        best: tuple[int, int, int] | None = None
        for v in h.worst_first():
            sol = list(h.sol)
            for o, met in sorted(h.others(v), key=lambda x: (-x[1].bit_count(), x[0])):
                gain = met.bit_count() - h.sat[v]
                if best is not None and gain <= best[0]:
                    break
                sol[v] = o
                if round_ - visited.get(tuple(sol), -tenure - 1) > tenure:
                    best = gain, o, v
                    break
        if best is None:
            t.maxima += 1
            h = Holder(p, p.random(rng, 1)[0])
        else:
            t.maxima += best[0] <= 0
            h.move(best[2], best[1])
        round_ += 1


class OutOfTime(Exception):
    pass


class Systematic:
    """Depth-first branch and bound. Variables are bound in order; objects of the next one are tried by how many windows of
    bound neighbours they meet, most first. Objects that meet none need not be listed: the variable floats, its edges to the
    neighbours bound so far count as violated, and it is bound last, from the windows of those bound after it. Where nothing
    bound after them touches the floating variables, they are a problem of their own, solved once whatever else is bound.
    `variables` restricts the search to a part of the graph."""

    def __init__(self, p: Problem, order: list[int] | None = None, allowed: int | None = None, seconds: float | None = None, variables: frozenset[int] | None = None):
        self.p, self.deadline = p, None if seconds is None else time.monotonic() + seconds
        self.variables = frozenset(range(p.n)) if variables is None else variables
        self.edges = [(i, j, e) for i, j, e in p.edges if i in self.variables and j in self.variables]
        self.near = [[u for u, _, _ in own if u in self.variables] for own in p.near]
        self.order = order or self._most_constrained()
        self.best_cost = len(self.edges) + 1 if allowed is None else allowed + 1
        self.best: np.ndarray | None = None
        self.nodes = 0
        self.sol, self.box, self.bound = [-1] * p.n, [None] * p.n, [False] * p.n
        self.apart: dict[frozenset[int], tuple[int, list[int] | None]] = {}

    def _most_constrained(self) -> list[int]:
        left = set(self.variables)
        order = [min(left, key=lambda v: (-len(self.near[v]), v))]
        while left := left - set(order):
            order.append(min(left, key=lambda v: (-sum(u in order for u in self.near[v]), -len(self.near[v]), v)))
        return order

    def run(self, first: np.ndarray | None = None) -> bool:
        """True if the space (or the subtrees of the first variable's objects `first`) was searched to the end."""
        try:
            self._roots(range(self.p.sizes[self.order[0]]) if first is None else first)
            return True
        except OutOfTime:
            return False

    def _roots(self, objects) -> None:
        for obj in objects:
            self._bind(self.order[0], int(obj))
            self._down(1, 0, [])
            if self.best_cost == 0:
                return

    def _bind(self, v: int, obj: int) -> None:
        self.sol[v], self.bound[v] = obj, obj >= 0
        self.box[v] = self.p.box(v, obj) if obj >= 0 else None

    def _taken(self, v: int) -> set[int]:
        return {self.sol[u] for u in self.p.rivals[v] if self.bound[u]}

    def _listed(self, v: int, by: list[int]) -> list[tuple[int, int]]:
        """(conditions met, object) of the windows of `by`, most met and then least object first."""
        taken, bound = self._taken(v), [u in by for u in range(self.p.n)]
        return sorted(((m.bit_count(), o) for o, m in self.p.masks(self.box, v, bound).items() if o not in taken), key=lambda x: (-x[0], x[1]))

    def _tick(self) -> None:
        self.nodes += 1
        if self.deadline is not None and self.nodes % 64 == 0 and time.monotonic() > self.deadline:
            raise OutOfTime

    def _down(self, depth: int, cost: int, floating: list[tuple[int, frozenset[int]]]) -> None:
        """`floating` holds variables with the neighbours that were bound when they began to float."""
        self._tick()
        if cost >= self.best_cost:
            return
        if depth == len(self.order):
            self._land(cost, floating)
            return
        v = self.order[depth]
        by = [u for u in self.near[v] if self.bound[u]]
        for met, obj in self._listed(v, by) if by else []:
            if cost + len(by) - met >= self.best_cost:
                return
            self._bind(v, obj)
            self._down(depth + 1, cost + len(by) - met, floating)
            self._bind(v, -1)
        self._down(depth + 1, cost + len(by), [*floating, (v, frozenset(by))])

    def _land(self, cost: int, floating: list[tuple[int, frozenset[int]]]) -> None:
        """Bind the floating variables, the one with most neighbours bound since first."""
        self._tick()
        if cost >= self.best_cost:
            return
        if not floating:
            cost = sum(not holds_one(e.pred, self.box[i], self.box[j], dict(e.params)) for i, j, e in self.edges)
            if cost < self.best_cost:
                self.best_cost, self.best = cost, np.array(self.sol)
            return
        late = {v: [u for u in self.near[v] if self.bound[u] and u not in early] for v, early in floating}
        free = frozenset(late)
        if len(free) > 1 and not any(late.values()) and not self.p.q.distinct_objects and free != self.variables:
            objects = self._alone(free, self.best_cost - cost - 1)
            if objects is not None:
                for v in free:
                    self._bind(v, objects[v])
                self._land(cost + self.apart[free][0], [])
                for v in free:
                    self._bind(v, -1)
            return
        k = max(range(len(floating)), key=lambda k: len(late[floating[k][0]]))
        v, rest = floating[k][0], floating[:k] + floating[k + 1 :]
        listed = self._listed(v, late[v]) if late[v] else []
        for met, obj in listed:
            if cost + len(late[v]) - met >= self.best_cost:
                return
            self._bind(v, obj)
            self._land(cost + len(late[v]) - met, rest)
            self._bind(v, -1)
        cost += len(late[v])
        if cost >= self.best_cost:
            return
        barred = self._taken(v) | {o for _, o in listed}
        others = (o for o in range(self.p.sizes[v]) if o not in barred)
        if not any(u in free for u in self.near[v]):
            # It matters no more which, but for objects that another floating variable may need.
            several = len(rest) + 1 if any(u in free for u in self.p.rivals[v]) else 1
            others = (o for o, _ in zip(others, range(several)))
        for obj in others:
            self._bind(v, obj)
            self._land(cost, rest)
            self._bind(v, -1)

    def _alone(self, free: frozenset[int], allowed: int) -> list[int] | None:
        """The least costly binding of these variables by their own edges, if it costs `allowed` or less; remembered."""
        known = self.apart.get(free)
        if known is None or (known[1] is None and known[0] <= allowed):
            part = Systematic(self.p, None, allowed, None, free)
            part.deadline, part.apart = self.deadline, self.apart
            part._roots(range(self.p.sizes[part.order[0]]))
            self.nodes += part.nodes
            known = self.apart[free] = (part.best_cost, None if part.best is None else part.best.tolist())
        return known[1] if known[0] <= allowed else None
