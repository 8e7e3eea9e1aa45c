"""The searches inside one task, vectorised over many solutions at once.

A `Problem` holds each dataset's rectangles with a grid in compressed rows, a packed tree, or both. One probe call answers
for all rows of a batch: through the grid, windows are expanded to cells and cells to members with repeats, pairs are
tested together, counted by sorting and reduced to the best object for each row; through the tree, all rows walk in step. So
restarts and populations advance in lockstep with a fixed number of NumPy calls. Searches that hold one solution are in
`single`.
"""

from __future__ import annotations

import hashlib
import itertools
import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

from ..functions.predicates import PREDICATES, holds_one, of_array
from ..plans.estimate import Parameters, default_params, problem_bits
from ..query import QueryGraph
from .joins import directed
from .tree import PackedTree


@dataclass(frozen=True)
class Budget:
    """Limits of a search; at least one of the first four. A perfect match always ends it."""

    seconds: float | None = None
    rounds: int | None = None
    maxima: int | None = None
    generations: int | None = None
    target_similarity: float = 1.0

    def __post_init__(self) -> None:
        if all(x is None for x in (self.seconds, self.rounds, self.maxima, self.generations)):
            raise ValueError("a search needs a limit")


@dataclass
class Trace:
    """Best so far by time; the clock starts with the search. `keep` solutions are kept, the least cost first."""

    budget: Budget
    n_edges: int
    keep: int = 1
    rows: list[tuple[int, int, int, int]] = field(default_factory=list)  # ms, round, maxima, best cost
    best_cost: int = 1 << 30
    best: np.ndarray | None = None
    kept: dict[tuple[int, ...], int] = field(default_factory=dict)
    maxima: int = 0
    probes: int = 0
    candidates: int = 0
    nodes: int = 0
    pruned: int = 0
    forwarded: int = 0
    began: float = field(default_factory=time.monotonic)

    def see(self, sols: np.ndarray, costs: np.ndarray, round_: int) -> None:
        if not len(costs):
            return
        k = int(costs.argmin())
        if costs[k] < self.best_cost:
            self.best_cost, self.best = int(costs[k]), np.array(sols[k])
            self.rows.append((round((time.monotonic() - self.began) * 1000), round_, self.maxima, self.best_cost))
        if self.keep > 1:
            worst = max(self.kept.values()) if len(self.kept) >= self.keep else 1 << 30
            for i in np.flatnonzero(costs < worst)[np.argsort(costs[costs < worst], kind="stable")][: self.keep]:
                self.kept[tuple(map(int, sols[i]))] = int(costs[i])
            self.kept = dict(sorted(self.kept.items(), key=lambda x: (x[1], x[0]))[: self.keep])

    @property
    def solutions(self) -> list[tuple[tuple[int, ...], int]]:
        """The kept solutions with their costs."""
        if self.keep > 1:
            return list(self.kept.items())
        return [] if self.best is None else [(tuple(map(int, self.best)), self.best_cost)]

    @property
    def similarity(self) -> float:
        return 1.0 - self.best_cost / self.n_edges if self.n_edges else 1.0

    def over(self, round_: int) -> bool:
        b = self.budget
        return (
            (self.best is not None and self.similarity >= b.target_similarity - 1e-12)
            or (b.rounds is not None and round_ >= b.rounds)
            or (b.generations is not None and round_ >= b.generations)
            or (b.maxima is not None and self.maxima >= b.maxima)
            or (b.seconds is not None and time.monotonic() - self.began >= b.seconds)
        )


def grid_cell(widest: float, n: int) -> float:
    """The side of a cell for n rectangles of a mean extent."""
    return max(widest, (2.0 / n) ** 0.5)


class GridIndex:
    def __init__(self, rects: np.ndarray, cell: float):
        n = len(rects)
        self._place(rects, cell, rects[:, :2].min(0) if n else np.zeros(2), rects[:, 2:].max(0) if n else np.ones(2))
        owner, cells = self._cells(rects)
        order = np.argsort(cells, kind="stable")
        self._list(np.searchsorted(cells[order], np.arange(self.side**2 + 1)), owner[order])

    @classmethod
    def empty(cls, rects: np.ndarray, cell: float, low: np.ndarray, high: np.ndarray) -> GridIndex:
        """A grid over an area, whose lists are still to be made."""
        self = cls.__new__(cls)
        self._place(rects, cell, low, high)
        return self

    @classmethod
    def listed_by(cls, rects: np.ndarray, cell: float, x0: float, y0: float, side: int, first: np.ndarray, members: np.ndarray) -> GridIndex:
        """A grid whose lists were made before."""
        self = cls.__new__(cls)
        self.rects, self.cell, self.x0, self.y0, self.side = rects, cell, x0, y0, side
        self._list(first, members)
        return self

    def _place(self, rects: np.ndarray, cell: float, low: np.ndarray, high: np.ndarray) -> None:
        self.rects, (self.x0, self.y0) = rects, low
        spread = max(high[0] - self.x0, high[1] - self.y0, 1e-12)
        self.cell = max(cell, spread / 2000)
        self.side = int(spread / self.cell) + 1

    def _list(self, first: np.ndarray, members: np.ndarray) -> None:
        self.first, self.members = first, members
        self.flat = memoryview(np.ascontiguousarray(self.rects, float).reshape(-1))
        self.starts, self.listed = memoryview(first.astype(np.int64, copy=False)), memoryview(members)

    def _axis(self, v: np.ndarray, origin: float) -> np.ndarray:
        return np.clip(np.floor((v - origin) / self.cell), 0, self.side - 1).astype(np.int64)

    def _cells(self, r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        ax, bx = self._axis(r[:, 0], self.x0), self._axis(r[:, 2], self.x0)
        ay, by = self._axis(r[:, 1], self.y0), self._axis(r[:, 3], self.y0)
        wide, high = bx - ax + 1, by - ay + 1
        n = wide * high
        owner = np.repeat(np.arange(len(r)), n)
        k = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
        return owner, (ax[owner] + k // high[owner]) * self.side + ay[owner] + k % high[owner]

    def meeting(self, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(window, object) positions of all overlapping pairs, each once."""
        owner, cells = self._cells(w)
        n = self.first[cells + 1] - self.first[cells]
        at = np.repeat(np.arange(len(cells)), n)
        obj = self.members[np.repeat(self.first[cells], n) + np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)]
        a, b = w[owner[at]], self.rects[obj]
        ok = (a[:, 0] <= b[:, 2]) & (b[:, 0] <= a[:, 2]) & (a[:, 1] <= b[:, 3]) & (b[:, 1] <= a[:, 3])
        at, obj, a, b = at[ok], obj[ok], a[ok], b[ok]
        ref = self._axis(np.maximum(a[:, 0], b[:, 0]), self.x0) * self.side + self._axis(np.maximum(a[:, 1], b[:, 1]), self.y0)
        once = ref == cells[at]
        return owner[at[once]], obj[once]


    def near_one(self, window: tuple[float, float, float, float]) -> list[int]:
        """Objects that overlap one window, each once. The cells of a column lie one after another."""
        a, b, c, d = window
        last, cell, flat = self.side - 1, self.cell, self.flat
        i0, i1 = (min(max(int((x - self.x0) // cell), 0), last) for x in (a, c))
        j0, j1 = (min(max(int((y - self.y0) // cell), 0), last) for y in (b, d))
        out = []
        for i in range(i0, i1 + 1):
            at = i * self.side
            for o in self.listed[self.starts[at + j0] : self.starts[at + j1 + 1]].tolist():
                k = 4 * o
                if flat[k] <= c and a <= flat[k + 2] and flat[k + 1] <= d and b <= flat[k + 3]:
                    out.append(o)
        return list(dict.fromkeys(out))


class Problem:
    """data: dataset -> (ids sorted, rects n x 4[, grid made before]). `index` ('grid' or 'tree') answers probes; directions always go through a
    tree. A query of distinct objects binds no object of a dataset to two of its variables."""

    def __init__(self, data: dict[int, tuple[np.ndarray, np.ndarray]], q: QueryGraph, cell: float | None = None, index: str = "grid"):
        if index not in ("grid", "tree"):
            raise ValueError(index)
        self.q, self.n, self.index = q, q.n, index
        self.ids = [data[q.dataset(v)][0] for v in range(1, q.n + 1)]
        self.rects = [data[q.dataset(v)][1] for v in range(1, q.n + 1)]
        if any(len(r) == 0 for r in self.rects):
            raise ValueError("a dataset of the query is empty")
        self.sizes = np.array([len(r) for r in self.rects])
        if cell is None:
            made = [d[2].cell for d in data.values() if len(d) > 2]
            cell = max(made) if made else grid_cell(max(float((r[:, 2:] - r[:, :2]).mean()) for r in self.rects), self.sizes.max())
        self.cell, self._data = cell, data
        self._grids: dict[int, GridIndex] = {k: d[2] for k, d in data.items() if len(d) > 2}
        self._trees: dict[int, PackedTree] = {}
        self.edges = [(e.i - 1, e.j - 1, e) for e in q.edges]
        self.near = [[(e.other(v + 1) - 1, *directed(e, v + 1)) for e in q.incident(v + 1)] for v in range(q.n)]
        self.incident = [[k for k, e in enumerate(q.edges) if v + 1 in (e.i, e.j)] for v in range(q.n)]
        self.local = [all(PREDICATES[pred].local for _, pred, _ in own) for own in self.near]
        self.rivals = [[u for u in range(q.n) if u != v and q.distinct_objects and q.dataset_of[u] == q.dataset_of[v]] for v in range(q.n)]
        for v in range(q.n):
            if len(self.rivals[v]) >= self.sizes[v]:
                raise ValueError("a dataset has fewer objects than variables that need distinct ones")
        self.flat = [memoryview(np.ascontiguousarray(r, float).reshape(-1)) for r in self.rects]
        self.trace: Trace | None = None

    def grid(self, v: int) -> GridIndex:
        d = self.q.dataset_of[v]
        if d not in self._grids:
            self._grids[d] = GridIndex(self._data[d][1], self.cell)
        return self._grids[d]

    def tree(self, v: int) -> PackedTree:
        d = self.q.dataset_of[v]
        if d not in self._trees:
            self._trees[d] = PackedTree(self._data[d][1])
        return self._trees[d]

    def random(self, rng: np.random.Generator, m: int) -> np.ndarray:
        sols = (rng.random((m, self.n)) * self.sizes).astype(np.int64)
        while (clash := self.clashing(sols)).any():
            sols[clash] = (rng.random((int(clash.sum()), self.n)) * self.sizes).astype(np.int64)
        return sols

    def clashing(self, sols: np.ndarray) -> np.ndarray:
        """Rows in which two variables share an object that they may not share."""
        out = np.zeros(len(sols), bool)
        for v, rivals in enumerate(self.rivals):
            for u in rivals:
                if u > v:
                    out |= sols[:, u] == sols[:, v]
        return out

    def free(self, sols: np.ndarray, v: int, row: np.ndarray, obj: np.ndarray) -> np.ndarray:
        """Which objects of v no rival of v holds in their row."""
        ok = np.ones(len(obj), bool)
        for u in self.rivals[v]:
            ok &= sols[row, u] != obj
        return ok

    def box(self, v: int, obj: int) -> tuple[float, float, float, float]:
        return tuple(self.flat[v][4 * obj : 4 * obj + 4].tolist())

    def masks(self, boxes: list, v: int, bound: list[bool] | None = None) -> dict[int, int]:
        """Objects of v that meet a window at all, for one solution's boxes: a bit for each of near[v] that is met. With
        `bound`, only windows of these variables."""
        out: dict[int, int] = {}
        index = self.grid(v) if self.index == "grid" else self.tree(v)
        for k, (u, pred, params) in enumerate(self.near[v]):
            if bound is not None and not bound[u]:
                continue
            w, bit = boxes[u], 1 << k
            if PREDICATES[pred].local:
                reach = PREDICATES[pred].reach(params)
                found = index.near_one((w[0] - reach, w[1] - reach, w[2] + reach, w[3] + reach) if reach else w)
                if pred != "overlap":
                    found = [o for o in found if holds_one(pred, self.box(v, o), w, params)]
            else:
                found = self.tree(v).meeting(np.array([w]), PREDICATES[pred], params)[1].tolist()
            for o in found:
                out[o] = out.get(o, 0) | bit
        if self.trace is not None:
            self.trace.probes += 1
            self.trace.candidates += len(out)
        return out

    def boxes(self, sols: np.ndarray, v: int) -> np.ndarray:
        return self.rects[v][sols[:, v]]

    def tests(self, sols: np.ndarray) -> np.ndarray:
        out = np.empty((len(sols), len(self.edges)), bool)
        boxes = {v: of_array(self.boxes(sols, v)) for v in {v for i, j, _ in self.edges for v in (i, j)}}
        for k, (i, j, e) in enumerate(self.edges):
            out[:, k] = PREDICATES[e.pred].holds(boxes[i], boxes[j], dict(e.params))
        return out

    def conflicts(self, ok: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        sat, vio = np.zeros((len(ok), self.n), int), np.zeros((len(ok), self.n), int)
        for k, (i, j, _) in enumerate(self.edges):
            for v in (i, j):
                sat[:, v] += ok[:, k]
                vio[:, v] += ~ok[:, k]
        return sat, vio

    def costs(self, sols: np.ndarray) -> np.ndarray:
        return (~self.tests(sols)).sum(1)

    def counted(self, sols: np.ndarray, v: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, object, conditions met) of all objects of v that meet a window at all and that no rival holds."""
        n, keys = self.sizes[v], []
        for u, pred, params in self.near[v]:
            w = self.boxes(sols, u)
            p = PREDICATES[pred]
            if p.local and self.index == "grid":
                reach = p.reach(params)
                row, obj = self.grid(v).meeting(w + np.array([-reach, -reach, reach, reach]) if reach else w)
                if pred != "overlap":
                    keep = p.holds(of_array(self.rects[v][obj]), of_array(w[row]), params)
                    row, obj = row[keep], obj[keep]
            else:
                row, obj = self.tree(v).meeting(w, p, params)
            keys.append(row * n + obj)
        key, count = np.unique(np.concatenate(keys) if keys else np.zeros(0, np.int64), return_counts=True)
        if self.rivals[v]:
            ok = self.free(sols, v, key // n, key % n)
            key, count = key[ok], count[ok]
        if self.trace is not None:
            self.trace.probes += len(sols)
            self.trace.candidates += len(key)
        return key // n, key % n, count

    def best(self, sols: np.ndarray, v: int, worth: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None, rng: np.random.Generator | None = None, more_than: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """For each row the best object (-1: none meets a window) and its worth: conditions met, less worth(row, object). Of
        equal ones the least position, or with `rng` any. Objects at `more_than` or below need not be found."""
        if self.near[v] and (self.index == "tree" or not self.local[v]):
            wins = [(PREDICATES[pred], params, self.boxes(sols, u)) for u, pred, params in self.near[v]]
            allowed = (lambda row, obj: self.free(sols, v, row, obj)) if self.rivals[v] else None
            best, top, visited, pruned = self.tree(v).best(wins, more_than, worth, allowed, rng)
            if self.trace is not None:
                self.trace.probes += len(sols)
                self.trace.nodes += visited
                self.trace.pruned += pruned
            return best, top
        row, obj, count = self.counted(sols, v)
        value = count.astype(float) if worth is None else count - worth(row, obj)
        best, top = np.full(len(sols), -1), np.full(len(sols), -np.inf)
        if len(row):
            start = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
            top[row[start]] = np.maximum.reduceat(value, start)
            if rng is None:
                first = np.where(value == top[row], obj, np.iinfo(np.int64).max)
                best[row[start]] = np.minimum.reduceat(first, start)
            else:
                lot = np.where(value == top[row], rng.random(len(obj)), -1.0)
                won = np.flatnonzero(lot == np.repeat(np.maximum.reduceat(lot, start), np.diff(np.append(start, len(lot)))))
                best[row[won]] = obj[won]
        return best, top

    def best_one(self, boxes: list, sol: list[int], v: int, more_than: float = 0.0) -> tuple[int, float]:
        """The same for one solution: through the tree a walk, through the grid a count."""
        taken = [sol[u] for u in self.rivals[v]]
        if self.index == "tree" and all(pred == "overlap" for _, pred, _ in self.near[v]):
            best, top, visited, pruned = self.tree(v).best_one([boxes[u] for u, _, _ in self.near[v]], more_than, taken)
            if self.trace is not None:
                self.trace.probes += 1
                self.trace.nodes += visited
                self.trace.pruned += pruned
            return best, top
        found = {o: m.bit_count() for o, m in self.masks(boxes, v).items() if o not in taken}
        best = min(found, key=lambda o: (-found[o], o), default=-1)
        return (best, float(found[best])) if best >= 0 and found[best] > more_than else (-1, float(more_than))


def rng_for(seed: int, run: int, purpose: str) -> np.random.Generator:
    return np.random.default_rng(int(hashlib.md5(f"{seed}:{run}:{purpose}".encode()).hexdigest()[:15], 16))


def worst_first(sat: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Variables by weight (violations) descending, satisfied ascending, number ascending."""
    n = sat.shape[1]
    return np.lexsort((np.broadcast_to(np.arange(n), sat.shape), sat, -weight), axis=1)


def improve(p: Problem, sols: np.ndarray, sat: np.ndarray, vio: np.ndarray, fallback: bool = True) -> np.ndarray:
    """Re-binds in each row the first variable, worst first, that has a strictly better object. Changes sols; True where moved."""
    order, moved = worst_first(sat, vio), np.zeros(len(sols), bool)
    for place in range(p.n if fallback else 1):
        v_of = order[:, place]
        live = ~moved & (vio[np.arange(len(sols)), v_of] > 0)
        if not live.any():
            break
        for v in np.unique(v_of[live]):
            rows = np.flatnonzero(live & (v_of == v))
            best, top = p.best(sols[rows], v, more_than=sat[rows, v].astype(float))
            better = top > sat[rows, v]
            sols[rows[better], v] = best[better]
            moved[rows[better]] = True
    return moved


def local_search(p: Problem, budget: Budget, seed: int = 0, run: int = 0, seeds: int = 256, fallback: bool = True, rebind: str = "index", start: np.ndarray | None = None, on_maxima: Callable[[np.ndarray, np.ndarray], None] | None = None, keep: int = 1) -> Trace:
    """Restarts in lockstep: every row climbs to its local maximum and is then replaced by a new random solution.
    rebind='random' tries one random object for the worst variable instead of the index; a row then counts as stuck after
    `2 n` failed tries in a row."""
    rng, t = rng_for(seed, run, "local"), Trace(budget, len(p.edges), keep)
    p.trace = t
    sols = p.random(rng, seeds) if start is None else start.copy()
    stuck, round_ = np.zeros(len(sols), int), 0
    while True:
        ok = p.tests(sols)
        t.see(sols, (~ok).sum(1), round_)
        if t.over(round_):
            return t
        sat, vio = p.conflicts(ok)
        if rebind == "random":
            v = worst_first(sat, vio)[:, 0] if round_ % 2 == 0 else rng.integers(0, p.n, len(sols))
            trial = sols.copy()
            trial[np.arange(len(sols)), v] = (rng.random(len(sols)) * p.sizes[v]).astype(int)
            better = (p.costs(trial) < (~ok).sum(1)) & ~p.clashing(trial)
            sols[better] = trial[better]
            stuck = np.where(better, 0, stuck + 1)
            done = stuck >= 2 * p.n
        else:
            done = ~improve(p, sols, sat, vio, fallback)
        if done.any():
            t.maxima += int(done.sum())
            if on_maxima is not None:
                on_maxima(sols[done], (~ok[done]).sum(1))
            sols[done] = p.random(rng, int(done.sum()))
            stuck[done] = 0
        round_ += 1


def tournament(rng: np.random.Generator, costs: np.ndarray, opponents: int) -> np.ndarray:
    """Index of the winner for each member: the least cost of itself and of drawn others; ties to itself, then to the lower index."""
    m = len(costs)
    if m == 1:
        return np.zeros(1, int)
    drawn = rng.integers(0, m - 1, (m, opponents))
    drawn += drawn >= np.arange(m)[:, None]
    every = np.concatenate([np.arange(m)[:, None], drawn], 1)
    key = costs[every].astype(np.int64) * (m + 1) + np.where(every == np.arange(m)[:, None], 0, every + 1)
    return every[np.arange(m), key.argmin(1)]


def select(rng: np.random.Generator, costs: np.ndarray, kind: str, opponents: int, n_edges: int) -> np.ndarray:
    m = len(costs)
    if kind == "tournament":
        return tournament(rng, costs, opponents)
    if kind == "ranking":
        weight = np.empty(m)
        weight[np.lexsort((np.arange(m), costs))] = np.arange(m, 0, -1)
    else:
        weight = n_edges - costs + 1e-9
    share = weight / weight.sum()
    if kind == "remainder":
        sure = np.floor(share * m).astype(int)
        rest = share * m - sure
        out = np.repeat(np.arange(m), sure)
        more = m - len(out)
        return np.concatenate([out, rng.choice(m, more, p=rest / rest.sum())]) if more else out
    if kind not in ("ranking", "proportional"):
        raise ValueError(kind)
    return np.searchsorted(np.cumsum(share), rng.random(m)).clip(0, m - 1)


def crossover_point(generation: int, every: int, n: int) -> int:
    return min(1 + generation // every, max(1, n - 1))


def keep_set(p: Problem, ok: np.ndarray, c: int) -> np.ndarray:
    """Boolean (rows x n): the c variables grown greedily from the best one by satisfied links into the set."""
    sat, vio = p.conflicts(ok)
    n, rows = p.n, np.arange(len(ok))
    rank = np.empty((len(ok), n), int)
    rank[rows[:, None], np.lexsort((np.broadcast_to(np.arange(n), sat.shape), vio, -sat), axis=1)] = np.arange(n)
    links, kept = np.zeros((len(ok), n), int), np.zeros((len(ok), n), bool)
    for step in range(c):
        key = np.where(kept, np.iinfo(int).max, rank if step == 0 else rank - links * n)
        v = key.argmin(1)
        kept[rows, v] = True
        for k, (i, j, _) in enumerate(p.edges):
            links[:, j] += ok[:, k] & (v == i)
            links[:, i] += ok[:, k] & (v == j)
    return kept


class Population:
    """One population and its generations: evaluate, select, cross over, mutate, each step on a snapshot of the one before.
    Mutation gives the worst variable its best object, if that is strictly better, the least of equals. With `plateaus`, a
    variant, it may be any of several equally good ones, the present cost at worst, and equally bad variables are drawn from:
    a population that has become uniform goes on moving. `spread`, another, is the chance that mutation takes any violated
    variable in place of the worst."""

    def __init__(self, p: Problem, sols: np.ndarray, rng: np.random.Generator, params: Parameters, selection: str = "tournament", crossover: str = "greedy", mutation: str = "index", plateaus: bool = False, spread: float = 0.0, crossover_every: int | None = None):
        self.p, self.sols, self.rng, self.params = p, sols, rng, params
        self.selection, self.crossover, self.mutation, self.plateaus, self.spread = selection, crossover, mutation, plateaus, spread
        self.every = crossover_every or params.crossover_every
        self.evaluate()

    def evaluate(self) -> None:
        self.ok = self.p.tests(self.sols)
        self.costs = (~self.ok).sum(1)

    def step(self, generation: int) -> None:
        p, rng, params = self.p, self.rng, self.params
        winner = select(rng, self.costs, self.selection, params.tournament, len(p.edges))
        sols, ok = self.sols[winner], self.ok[winner]
        m = len(sols)
        mates = sols[(np.arange(m) + rng.integers(1, max(2, m), m)) % m]
        cross = rng.random(m) < params.crossover_rate
        if cross.any() and p.n > 1:
            if self.crossover == "greedy":
                kept = keep_set(p, ok[cross], crossover_point(generation, self.every, p.n))
            else:
                kept = np.arange(p.n)[None, :] < rng.integers(1, p.n, int(cross.sum()))[:, None]
            child = np.where(kept, sols[cross], mates[cross])
            clash = p.clashing(child)  # such a child would bind one object twice: the parent goes on unchanged
            child[clash] = sols[cross][clash]
            sols[cross] = child
            ok[cross] = p.tests(child)
        change = rng.random(m) < params.mutation_rate
        if self.mutation != "none" and change.any():
            self._mutate(sols, ok, change)
        self.sols = sols
        self.evaluate()

    def _mutate(self, sols: np.ndarray, ok: np.ndarray, change: np.ndarray) -> None:
        p, rng, m = self.p, self.rng, len(sols)
        sat, vio = p.conflicts(ok)
        if self.plateaus:
            worst = (vio * (p.n + 1) * len(p.edges) - sat * (p.n + 1) + rng.random(sat.shape)).argmax(1)
        else:
            worst = worst_first(sat, vio)[:, 0]
        if self.spread:
            any_bad = np.where(vio > 0, rng.random(sat.shape), -1.0).argmax(1)
            worst = np.where(rng.random(m) < self.spread, any_bad, worst)
        for v in np.unique(worst[change]):
            rows = np.flatnonzero(change & (worst == v))
            if self.mutation == "random":
                self._bind_any(sols, v, rows)
                continue
            own = sat[rows, v]
            best, top = p.best(sols[rows], v, rng=rng if self.plateaus else None, more_than=own - 0.5 if self.plateaus else own.astype(float))
            better = (top >= own) if self.plateaus else (top > own)
            sols[rows[better], v] = best[better]
            if self.plateaus:  # no window is met at all: any object will do as well
                self._bind_any(sols, v, rows[~better & (own == 0) & (vio[rows, v] > 0)])

    def _bind_any(self, sols: np.ndarray, v: int, rows: np.ndarray) -> None:
        drawn = (self.rng.random(len(rows)) * self.p.sizes[v]).astype(int)
        ok = self.p.free(sols, v, rows, drawn)
        sols[rows[ok], v] = drawn[ok]


def evolve(p: Problem, budget: Budget, params: Parameters | None = None, seed: int = 0, run: int = 0, init: str = "random", population: int | None = None, start: np.ndarray | None = None, islands: int = 1, migrate_every: int = 10, migrants: int = 4, keep: int = 1, **variant) -> Trace:
    """Generations until the budget ends. With several islands each has a population of its own, and every `migrate_every`
    generations an island's `migrants` best replace the worst of the next one in the ring. Variants: see Population."""
    params = params or default_params(problem_bits(p.sizes))
    size = population or params.population
    t = Trace(budget, len(p.edges), keep)
    p.trace = t
    own = []
    for k in range(islands):
        rng = rng_for(seed, run, f"evolve {k}" if k else "evolve")
        if start is not None:
            sols = start.copy()
        elif init == "local_maxima":
            found: list[np.ndarray] = []
            local_search(p, Budget(maxima=size, seconds=budget.seconds and budget.seconds / 4, rounds=10_000, target_similarity=2.0), seed, run * islands + k, min(size, 512), on_maxima=lambda s, c, found=found: found.append(s.copy()))
            p.trace = t
            sols = np.vstack([*found, p.random(rng, size)])[:size]
        else:
            sols = p.random(rng, size)
        own.append(Population(p, sols, rng, params, **variant))
    for generation in itertools.count():
        for x in own:
            t.see(x.sols, x.costs, generation)
        if t.over(generation):
            return t
        if islands > 1 and generation and generation % migrate_every == 0:
            migrate(own, migrants)
        for x in own:
            x.step(generation)


def migrate(islands: list[Population], migrants: int) -> None:
    """The best of each island replace the worst of the next; all from one snapshot."""
    best = [(x.sols[k].copy(), k) for x in islands for k in (np.argsort(x.costs, kind="stable")[:migrants],)]
    for k, x in enumerate(islands):
        worst = np.argsort(-x.costs, kind="stable")[: len(best[k - 1][0])]
        x.sols[worst] = best[k - 1][0]
        x.evaluate()


def budgeted_population(p: Problem, seconds: float, probes_per_second: float = 200_000.0, generations: int = 50) -> int:
    """A population that leaves time for some generations within the budget."""
    return int(np.clip(seconds * probes_per_second / generations, 32, default_params(problem_bits(p.sizes)).population))


def most_constrained(q: QueryGraph) -> list[int]:
    """Variables (from 0): most edges first, then always the one with most edges into those before."""
    order = [min(range(q.n), key=lambda v: (-len(q.incident(v + 1)), v))]
    while len(order) < q.n:
        rest = [v for v in range(q.n) if v not in order]
        order.append(min(rest, key=lambda v: (-sum(e.other(v + 1) - 1 in order for e in q.incident(v + 1)), -len(q.incident(v + 1)), v)))
    return order
