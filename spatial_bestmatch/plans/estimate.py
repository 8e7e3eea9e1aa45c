"""Sizes of exact results on uniform rectangles, and the workload settings that follow from them."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from ..query import QueryGraph, blocks


@dataclass(frozen=True)
class DatasetStats:
    dataset: int
    n_objects: int
    ext_x: float
    ext_y: float
    density: float

    @property
    def extent(self) -> float:
        return math.sqrt(self.ext_x * self.ext_y)


def extent_for(density: float, n_objects: int) -> float:
    """Mean extent r with density = N r^2."""
    return math.sqrt(density / n_objects)


def pair_selectivity(a: DatasetStats, b: DatasetStats) -> float:
    return min(1.0, (a.ext_x + b.ext_x) * (a.ext_y + b.ext_y))


def _of(stats: Sequence[DatasetStats], q: QueryGraph, v: int) -> DatasetStats:
    return {s.dataset: s for s in stats}[q.dataset(v)]


def expected_acyclic(stats: Sequence[DatasetStats], q: QueryGraph) -> float:
    if not q.is_acyclic:
        raise ValueError("the graph has a cycle")
    out = math.prod(float(_of(stats, q, v).n_objects) for v in range(1, q.n + 1))
    return out * math.prod(pair_selectivity(_of(stats, q, e.i), _of(stats, q, e.j)) for e in q.edges)


def clique_selectivity(parts: Sequence[DatasetStats]) -> float:
    """Chance that one object of each part shares a common area: on each axis the sum over i of the product of all other extents."""
    side = lambda name: sum(math.prod(getattr(s, name) for k, s in enumerate(parts) if k != i) for i in range(len(parts)))
    return min(1.0, side("ext_x") * side("ext_y"))


def expected_clique(stats: Sequence[DatasetStats], q: QueryGraph) -> float:
    if not q.is_clique:
        raise ValueError("the graph is not a clique")
    parts = [_of(stats, q, v) for v in range(1, q.n + 1)]
    return math.prod(float(s.n_objects) for s in parts) * clique_selectivity(parts)


def expected_mixed(stats: Sequence[DatasetStats], q: QueryGraph) -> float | None:
    """Product over biconnected parts; None where a part is neither an edge nor a clique."""
    out = math.prod(float(_of(stats, q, v).n_objects) for v in range(1, q.n + 1))
    for variables, edges in blocks(q):
        if any(e.pred != "overlap" for e in edges):
            return None
        parts = [_of(stats, q, v) for v in variables]
        if len(edges) == 1:
            out *= pair_selectivity(*parts)
        elif len(edges) == len(variables) * (len(variables) - 1) // 2:
            out *= clique_selectivity(parts)
        else:
            return None
    return out


def expected_uniform(kind: str, n: int, n_objects: int, density: float) -> float:
    """Equal sizes and extents; kind is `chain` (any acyclic shape) or `clique`."""
    if kind == "clique":
        return n_objects * n**2 * density ** (n - 1)
    return n_objects * 4.0 ** (n - 1) * density ** (n - 1)


def density_for(kind: str, n: int, n_objects: int, solutions: float = 1.0) -> float:
    """Density at which so many exact solutions are expected: the inverse of `expected_uniform`."""
    if kind == "clique":
        return (solutions / (n_objects * n**2)) ** (1 / (n - 1))
    return 0.25 * (solutions / n_objects) ** (1 / (n - 1))


def constrainedness(solutions: float, hard: tuple[float, float] = (1.0, 10.0)) -> str:
    return "over-constrained" if solutions < hard[0] else "hard" if solutions <= hard[1] else "under-constrained"


def problem_bits(sizes: Sequence[int]) -> float:
    """Bits of the search space: log2 of the product of the variables' domain sizes."""
    return sum(math.log2(s) for s in sizes)


@dataclass(frozen=True)
class Parameters:
    bits: float
    lam: float
    tournament: int
    crossover_rate: float
    crossover_every: int
    mutation_rate: float
    population: int


def default_params(bits: float) -> Parameters:
    whole = lambda x: max(1, round(x))
    return Parameters(bits, 1e-10 * bits, whole(0.05 * bits), 0.6, whole(10 * bits), 1.0, whole(100 * bits))


def q_error(estimate: float, actual: float) -> float:
    return max(estimate, 1e-12) / max(actual, 1e-12) if estimate > actual else max(actual, 1e-12) / max(estimate, 1e-12)
