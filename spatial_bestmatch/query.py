"""Query graphs: variables over datasets, and conditions between pairs of them."""

from __future__ import annotations

import json
import random
from collections.abc import Sequence
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Edge:
    """A condition between variables i and j (from 1); direction matters for asymmetric predicates."""

    i: int
    j: int
    pred: str = "overlap"
    params: tuple[tuple[str, float], ...] = ()

    def other(self, v: int) -> int:
        return self.j if v == self.i else self.i


@dataclass(frozen=True)
class QueryGraph:
    n: int
    edges: tuple[Edge, ...]
    dataset_of: tuple[int, ...] = field(default=())
    distinct_objects: bool = False

    def __post_init__(self) -> None:
        if not self.dataset_of:
            object.__setattr__(self, "dataset_of", tuple(range(self.n)))
        if len(self.dataset_of) != self.n:
            raise ValueError("one dataset for each variable")
        seen = set()
        for e in self.edges:
            if not (1 <= e.i <= self.n and 1 <= e.j <= self.n) or e.i == e.j:
                raise ValueError(f"edge {e} is not between two of the variables")
            if frozenset((e.i, e.j)) in seen:
                raise ValueError(f"edge {e} is there twice")
            seen.add(frozenset((e.i, e.j)))

    def incident(self, v: int) -> list[Edge]:
        return [e for e in self.edges if v in (e.i, e.j)]

    def dataset(self, v: int) -> int:
        return self.dataset_of[v - 1]

    @property
    def components(self) -> list[list[int]]:
        left, out = set(range(1, self.n + 1)), []
        while left:
            todo, own = [min(left)], set()
            while todo:
                v = todo.pop()
                if v not in own:
                    own.add(v)
                    todo += [e.other(v) for e in self.incident(v)]
            left -= own
            out.append(sorted(own))
        return out

    @property
    def is_acyclic(self) -> bool:
        return len(self.edges) == self.n - len(self.components)

    @property
    def is_clique(self) -> bool:
        return len(self.edges) == self.n * (self.n - 1) // 2

    def to_json(self) -> str:
        return json.dumps({"n": self.n, "edges": [[e.i, e.j, e.pred, dict(e.params)] for e in self.edges], "dataset_of": list(self.dataset_of), "distinct_objects": self.distinct_objects})

    @staticmethod
    def from_json(text: str) -> QueryGraph:
        d = json.loads(text)
        edges = tuple(Edge(i, j, p, tuple(sorted(a.items()))) for i, j, p, a in d["edges"])
        return QueryGraph(d["n"], edges, tuple(d.get("dataset_of") or ()), bool(d.get("distinct_objects")))


def _graph(n: int, pairs: Sequence[tuple[int, int]], pred: str = "overlap", **more) -> QueryGraph:
    return QueryGraph(n, tuple(Edge(min(p), max(p), pred) for p in pairs), **more)


def chain(n: int, **more) -> QueryGraph:
    return _graph(n, [(v, v + 1) for v in range(1, n)], **more)


def clique(n: int, **more) -> QueryGraph:
    return _graph(n, [(i, j) for i in range(1, n + 1) for j in range(i + 1, n + 1)], **more)


def star(n: int, **more) -> QueryGraph:
    return _graph(n, [(1, v) for v in range(2, n + 1)], **more)


def cycle(n: int, **more) -> QueryGraph:
    return _graph(n, [(v, v % n + 1) for v in range(1, n + 1)], **more)


def tree(parents: Sequence[int], **more) -> QueryGraph:
    """parents[k] is the parent of variable k + 2."""
    return _graph(len(parents) + 1, [(p, k + 2) for k, p in enumerate(parents)], **more)


def random_graph(n: int, m: int, seed: int = 0, **more) -> QueryGraph:
    """Connected: a random tree and then further random edges, m in all."""
    rng = random.Random(seed)
    pairs = {(rng.randint(1, v - 1), v) for v in range(2, n + 1)}
    rest = [(i, j) for i in range(1, n + 1) for j in range(i + 1, n + 1) if (i, j) not in pairs]
    rng.shuffle(rest)
    return _graph(n, sorted(pairs | set(rest[: max(0, m - len(pairs))])), **more)


def blocks(q: QueryGraph) -> list[tuple[list[int], list[Edge]]]:
    """Biconnected parts: (variables, edges), for estimates of mixed graphs."""
    index: dict[int, int] = {}
    low: dict[int, int] = {}
    stack: list[Edge] = []
    out: list[tuple[list[int], list[Edge]]] = []

    def visit(v: int, via: Edge | None) -> None:
        index[v] = low[v] = len(index)
        for e in q.incident(v):
            if e is via:
                continue
            u = e.other(v)
            if u not in index:
                stack.append(e)
                visit(u, e)
                low[v] = min(low[v], low[u])
                if low[u] >= index[v]:
                    part = []
                    while True:
                        part.append(stack.pop())
                        if part[-1] is e:
                            break
                    out.append((sorted({x for p in part for x in (p.i, p.j)}), part[::-1]))
            elif index[u] < index[v]:
                stack.append(e)
                low[v] = min(low[v], index[u])

    for c in q.components:
        visit(c[0], None)
    return out
