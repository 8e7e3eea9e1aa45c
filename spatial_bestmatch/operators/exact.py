"""Ground truth: brute force, a dynamic programme for acyclic graphs, and relaxation by dropped edges."""

from __future__ import annotations

import itertools
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import PREDICATES, SIDES, box
from ..plans.estimate import DatasetStats
from ..query import Edge, QueryGraph
from ..session import settled
from .joins import directed, multiway_join, spatial_join

#: Most tuples that brute force goes through.
BRUTE_LIMIT = 50_000_000


def brute_force(rects: DataFrame, q: QueryGraph) -> DataFrame:
    """(cost, tuples): how many tuples there are of each cost. Tiny sets only; checked."""
    sizes = {r["dataset"]: r["n"] for r in rects.groupBy("dataset").agg(F.count("*").alias("n")).collect()}
    total = 1
    for d in q.dataset_of:
        total *= sizes.get(d, 0)
    if total > BRUTE_LIMIT:
        raise ValueError(f"{total} tuples are too many for brute force")
    done = None
    for v in range(1, q.n + 1):
        own = rects.filter(F.col("dataset") == q.dataset(v)).select(*[F.col(s).alias(f"v{v}_{s}") for s in SIDES])
        done = own if done is None else done.crossJoin(F.broadcast(own))  # of a checked size
    cost = F.lit(0)
    for e in q.edges:
        cost = cost + F.when(PREDICATES[e.pred].holds(box(f"v{e.i}_"), box(f"v{e.j}_"), dict(e.params)), 0).otherwise(1)
    return done.select(cost.alias("cost")).groupBy("cost").agg(F.count("*").alias("tuples"))


def acyclic_optimum(rects: DataFrame, q: QueryGraph, cell: float) -> DataFrame:
    """One row: the most edges that a tuple can satisfy, and the cost. From the leaves up: the best below an object of v
    through child u is the greater of the best of all u and one more than the best of the u that meet it. Each variable's
    table is written once, so the plan of one does not hold those below it."""
    if not q.is_acyclic or len(q.components) > 1:
        raise ValueError("a connected acyclic graph is needed")

    def below(v: int, parent: int | None) -> DataFrame:
        own = rects.filter(F.col("dataset") == q.dataset(v)).select("obj_id", *SIDES).withColumn("value", F.lit(0))
        for e in q.incident(v):
            u = e.other(v)
            if u == parent:
                continue
            child = below(u, v)
            top = child.agg(F.max("value").alias("top"))
            pred, params = directed(e, v)
            pairs = spatial_join(own, child, cell, pred, params).select(F.col("a_id").alias("obj_id"), "b_id")
            met = pairs.join(child.select(F.col("obj_id").alias("b_id"), F.col("value").alias("below")), "b_id").groupBy("obj_id").agg((F.max("below") + 1).alias("met"))
            own = own.join(met, "obj_id", "left").crossJoin(F.broadcast(top)).withColumn("value", F.col("value") + F.greatest(F.coalesce("met", F.lit(0)), "top")).drop("met", "top")
        return settled(own)

    best = below(1, None).agg(F.max("value").alias("satisfied"))
    return best.select(F.col("satisfied").cast("int").alias("satisfied"), (F.lit(len(q.edges)) - F.col("satisfied")).cast("int").alias("cost"))


def relaxation_optimum(rects: DataFrame, q: QueryGraph, cell: float, stats: Sequence[DatasetStats] | None = None) -> int:
    """The least number of edges to drop so that the rest has an exact tuple; parts that fall apart are tested on their own."""
    empty: dict[frozenset[Edge], bool] = {}

    def holds(edges: frozenset[Edge]) -> bool:
        if edges not in empty:
            variables = sorted({v for e in edges for v in (e.i, e.j)})
            at = {v: k + 1 for k, v in enumerate(variables)}
            sub = QueryGraph(len(variables), tuple(Edge(at[e.i], at[e.j], e.pred, e.params) for e in sorted(edges, key=lambda e: (e.i, e.j))), tuple(q.dataset(v) for v in variables))
            empty[edges] = bool(multiway_join(rects, sub, cell, stats).limit(1).collect())
        return empty[edges]

    for dropped in range(len(q.edges) + 1):
        for gone in itertools.combinations(q.edges, dropped):
            left = QueryGraph(q.n, tuple(e for e in q.edges if e not in gone), q.dataset_of)
            parts = [frozenset(e for e in left.edges if e.i in c) for c in left.components]
            if all(holds(p) for p in parts if p):
                return dropped
    return len(q.edges)
