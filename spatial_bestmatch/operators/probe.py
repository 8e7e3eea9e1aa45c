"""Best-value probes: the object of a variable's dataset that meets most of the windows set by its neighbours.

`best_values` answers for all (solution, variable) pairs of a round in one plan. Modes, all with the same answers:
`grid` (windows and rectangles meet by cell), `scan` (every window against every rectangle of its dataset)
and `overlaps` (pairwise overlap lists made once, so a probe is an equi-join without geometry).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import PREDICATES, SIDES, box
from ..query import QueryGraph
from .joins import NESTED_LIMIT, directed, on_grid, reference_cell, spatial_join

#: Windows up to which their side is broadcast.
BROADCAST_WINDOWS = 200_000
KEYS = ("run_id", "sol_id", "var")


def window_query(rects: DataFrame, window: tuple[float, float, float, float], pred: str = "overlap", params: dict[str, float] | None = None) -> DataFrame:
    """Objects for which `object pred window` holds: a filter on flat columns, which Parquet row groups can skip by."""
    from ..functions.predicates import Box

    return rects.filter(PREDICATES[pred].holds(box(), Box(*(F.lit(float(x)) for x in window)), params))


def windows(state: DataFrame, q: QueryGraph) -> DataFrame:
    """(run_id, sol_id, var, dataset, kind, w_obj, w_xl..w_yu): for each variable the rectangles of its neighbours. `kind`
    numbers the predicate read as `object of var pred window`."""
    kinds = window_kinds(q)
    rows = []
    for e in q.edges:
        for v in (e.i, e.j):
            pred, params = directed(e, v)
            rows.append(F.struct(F.lit(v).alias("var"), F.lit(e.other(v)).alias("of"), F.lit(q.dataset(v)).alias("dataset"), F.lit(kinds.index((pred, tuple(sorted(params.items()))))).alias("kind")))
    each = state.select("run_id", "sol_id", "assign", F.explode(F.array(*rows)).alias("x"))
    at = F.get("assign", F.col("x.of") - 1)
    return each.select("run_id", "sol_id", "x.var", "x.of", "x.dataset", "x.kind", at["obj_id"].alias("w_obj"), *[at[s].alias(f"w_{s}") for s in SIDES])


def taken(state: DataFrame, q: QueryGraph) -> DataFrame:
    """(run_id, sol_id, var, obj_id): objects that a query of distinct objects bars from a variable."""
    pairs = F.array(*[F.struct(F.lit(v).alias("var"), F.lit(u).alias("of")) for v in range(1, q.n + 1) for u in range(1, q.n + 1) if u != v and q.dataset(u) == q.dataset(v)])
    each = state.select("run_id", "sol_id", "assign", F.explode(pairs).alias("x"))
    return each.select("run_id", "sol_id", "x.var", F.get("assign", F.col("x.of") - 1)["obj_id"].alias("obj_id")).distinct()


def few_windows(state: DataFrame, q: QueryGraph) -> bool:
    """Whether a state's windows may be broadcast, by counting them."""
    most = BROADCAST_WINDOWS // max(1, 2 * len(q.edges))
    return state.limit(most + 1).count() <= most


def window_kinds(q: QueryGraph) -> list[tuple[str, tuple[tuple[str, float], ...]]]:
    out = []
    for e in q.edges:
        for v in (e.i, e.j):
            pred, params = directed(e, v)
            k = (pred, tuple(sorted(params.items())))
            if k not in out:
                out.append(k)
    return out


def _test(kinds: list) -> Column:
    ok = None
    for k, (pred, params) in enumerate(kinds):
        holds = PREDICATES[pred].holds(box(), box("w_"), dict(params))
        ok = holds if ok is None else F.when(F.col("kind") == k, holds).otherwise(ok)
    return ok


def met_windows(wins: DataFrame, rects: DataFrame, q: QueryGraph, cell: float | None, mode: str = "grid", small: bool = True, gridded: DataFrame | None = None) -> DataFrame:
    """(run_id, sol_id, var, obj_id, sides): a row for each window that an object meets. `gridded` is on_grid(rects) made before."""
    kinds = window_kinds(q)
    if mode == "scan":
        # The smaller side is broadcast, if either is small; two large sides meet by dataset.
        right = rects.select("dataset", "obj_id", *SIDES)
        if small:
            wins = F.broadcast(wins)
        elif rects.limit(NESTED_LIMIT + 1).count() <= NESTED_LIMIT:
            right = F.broadcast(right)
        return right.join(wins, "dataset").filter(_test(kinds)).select(*KEYS, "obj_id", *SIDES)
    if any(not PREDICATES[p].local for p, _ in kinds):
        raise ValueError("the grid serves local predicates only")
    reach = max(PREDICATES[p].reach(dict(a)) for p, a in kinds)
    left = on_grid(wins, cell, box("w_"), reach)
    right = gridded if gridded is not None else on_grid(rects.select("dataset", "obj_id", *SIDES), cell)
    if small:
        left = F.broadcast(left)
    return right.join(left, ["dataset", "cx", "cy"]).filter(reference_cell(box("w_"), box(), cell, reach) & _test(kinds)).select(*KEYS, "obj_id", *SIDES)


def overlap_lists(rects: DataFrame, q: QueryGraph, cell: float) -> DataFrame:
    """(var, of, obj_id, sides, w_obj): for both directions of each overlap edge, all overlapping pairs. Made once for a query."""
    out = None
    for e in q.edges:
        for v, u in ((e.i, e.j), (e.j, e.i)):
            a = rects.filter(F.col("dataset") == q.dataset(v))
            b = rects.filter(F.col("dataset") == q.dataset(u))
            pred, params = directed(e, v)
            pairs = spatial_join(b, a, cell, PREDICATES[pred].inverse, params)
            own = pairs.select(F.lit(v).alias("var"), F.lit(u).alias("of"), F.col("b_id").alias("obj_id"), *[F.col(f"b_{s}").alias(s) for s in SIDES], F.col("a_id").alias("w_obj"))
            out = own if out is None else out.unionByName(own)
    return out


def best_values(state: DataFrame, rects: DataFrame, q: QueryGraph, cell: float | None = None, mode: str = "grid", start_bound: DataFrame | None = None, penalty: DataFrame | None = None, lam: float = 0.0, small: bool | None = None, gridded: DataFrame | None = None, lists: DataFrame | None = None) -> DataFrame:
    """(run_id, sol_id, var, obj_id, sides, n_conditions[, penalty, score]): for each pair the object that meets most windows,
    the least id among equals. With `start_bound` (run_id, sol_id, var, sat) only strictly better ones. With `penalty`
    objects are ranked by conditions less lambda times their penalty. The windows are broadcast where `small` says so or, for
    None, where they are counted to be few."""
    wins = windows(state, q)
    if mode == "overlaps":
        met = wins.join(lists, ["var", "of", "w_obj"]).select(*KEYS, "obj_id", *SIDES)
    else:
        met = met_windows(wins, rects, q, cell, mode, few_windows(state, q) if small is None else small, gridded)
    counted = met.groupBy(*KEYS, "obj_id", *SIDES).agg(F.count("*").cast("int").alias("n_conditions"))
    if q.distinct_objects and len(set(q.dataset_of)) < q.n:
        counted = counted.join(taken(state, q), [*KEYS, "obj_id"], "left_anti")
    if start_bound is not None:
        counted = counted.join(start_bound, list(KEYS)).filter(F.col("n_conditions") > F.col("sat")).drop("sat")
    value = F.col("n_conditions").cast("double")
    if penalty is not None:
        counted = counted.join(penalty, [*KEYS, "obj_id"], "left").withColumn("penalty", F.coalesce("cnt", F.lit(0))).drop("cnt")
        value = F.col("n_conditions") - lam * F.col("penalty")
        best = F.max(F.struct(value.alias("score"), (-F.col("obj_id")).alias("neg"), *SIDES, "n_conditions", "penalty")).alias("m")
        return counted.groupBy(*KEYS).agg(best).select(*KEYS, (-F.col("m.neg")).alias("obj_id"), *[F.col(f"m.{s}").alias(s) for s in SIDES], "m.n_conditions", "m.penalty", "m.score")
    best = F.max(F.struct("n_conditions", (-F.col("obj_id")).alias("neg"), *SIDES)).alias("m")
    return counted.groupBy(*KEYS).agg(best).select(*KEYS, (-F.col("m.neg")).alias("obj_id"), *[F.col(f"m.{s}").alias(s) for s in SIDES], "m.n_conditions")
