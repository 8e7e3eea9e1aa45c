"""The searches as Spark jobs.

Task mode: the rectangles go to the executors once, by broadcast up to a size and as mapped files above it, and each run (or chain, island, subtree)
is a row of a small table, searched by one task with the in-task engine; results come back as a best table and a trace.
Bulk mode: state is a DataFrame and every round is one plan over the rectangles, which never move for it when they are laid
out by cell. Rounds are counted or timed; each is written to the shared folder, so a lost executor costs one round.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.predicates import SIDES
from ..plans.estimate import Parameters
from ..query import QueryGraph
from ..session import released, settled
from . import single, task
from .joins import on_grid
from .probe import best_values
from .score import best_of, similarity, update_best, with_conflicts, with_cost
from .state import domain_sizes, random_seeds
from .stored import Stored, store, widened
from .task import Budget

#: Most rectangles that are sent to every executor: 40 bytes each, and some 100 in each Python worker with its grid. More go as files.
BROADCAST_RECTS = 5_000_000
BEST = "run_id int, place int, algo string, similarity double, cost int, maxima long, rounds long, elapsed_ms long, probes long, candidates long, nodes long, pruned long, proved boolean, assign array<struct<var:int,obj_id:bigint,xl:double,yl:double,xu:double,yu:double>>"
TRACE = "run_id int, algo string, round long, elapsed_ms long, maxima long, best_cost int, best_similarity double"


@dataclass
class SearchResult:
    best: DataFrame
    trace: DataFrame
    proved: bool = False


def collected(rects: DataFrame, q: QueryGraph, limit: int | None = None) -> dict[int, tuple[np.ndarray, ...]]:
    """The query's datasets as arrays: in memory, or mapped from files where they are more than BROADCAST_RECTS. A caller that
    can use arrays in memory alone gives a limit, above which they are refused."""
    own = rects.filter(F.col("dataset").isin(sorted(set(q.dataset_of))))
    n = own.count()
    if limit is not None and n > limit:
        raise ValueError(f"{n} rectangles are more than the {limit} that may be held in memory")
    if n > BROADCAST_RECTS:
        return _complete(store(own).value, q)
    return _complete(_arrays(own), q)


def _complete(sets: dict[int, tuple], q: QueryGraph) -> dict[int, tuple]:
    missing = set(q.dataset_of) - sets.keys()
    if missing:
        raise ValueError(f"datasets {sorted(missing)} are empty")
    return sets


def _arrays(own: DataFrame) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    sent = own.select("dataset", "obj_id", *SIDES).toArrow().combine_chunks()  # by Arrow, column by column
    dataset, ids = (sent.column(c).to_numpy() for c in ("dataset", "obj_id"))
    order = np.lexsort((ids, dataset))
    dataset, ids = dataset[order], ids[order]
    sides = np.column_stack([sent.column(c).to_numpy()[order] for c in SIDES]).astype(float)
    cuts = np.flatnonzero(np.diff(dataset)) + 1
    return {int(d[0]): (i, r) for d, i, r in zip(np.split(dataset, cuts), np.split(ids, cuts), np.split(sides, cuts), strict=True) if len(d)}


def _rows(p: task.Problem, t: task.Trace, run: int, algo: str, proved: bool) -> tuple[list[dict], list[dict]]:
    sim = lambda c: 1.0 - c / t.n_edges if t.n_edges else 1.0
    elapsed = round((time.monotonic() - t.began) * 1000)
    bests = []
    for place, (sol, cost) in enumerate(t.solutions, 1):
        assign = [{"var": v + 1, "obj_id": int(p.ids[v][o]), **dict(zip(SIDES, p.box(v, o), strict=True))} for v, o in enumerate(sol)]
        bests.append({"run_id": run, "place": place, "algo": algo, "similarity": sim(cost), "cost": cost, "maxima": t.maxima, "rounds": t.rows[-1][1] if t.rows else 0, "elapsed_ms": elapsed, "probes": t.probes, "candidates": t.candidates, "nodes": t.nodes, "pruned": t.pruned, "proved": proved or cost == 0, "assign": assign})
    return bests, [{"run_id": run, "algo": algo, "round": r, "elapsed_ms": ms, "maxima": m, "best_cost": c, "best_similarity": sim(c)} for ms, r, m, c in t.rows]


def send(spark: SparkSession, rects: DataFrame, q: QueryGraph) -> Broadcast | Stored:
    """The query's datasets for every executor, for several searches over the same sets: as a broadcast, or as files in the shared
    folder where they are more than BROADCAST_RECTS."""
    own = rects.filter(F.col("dataset").isin(sorted(set(q.dataset_of))))
    if own.count() > BROADCAST_RECTS:
        sent = store(own)
        _complete(sent._sets, q)
        return sent
    return spark.sparkContext.broadcast(_complete(_arrays(own), q))


def send_widened(spark: SparkSession, sent: Broadcast | Stored, half: float) -> Broadcast | Stored:
    """Sets that `send` gave, with each side moved outwards by `half`: made from these, without their table."""
    if isinstance(sent, Stored):
        return widened(sent, half)
    return spark.sparkContext.broadcast({d: (ids, np.concatenate([r[:, :2] - half, r[:, 2:] + half], axis=1)) for d, (ids, r) in sent.value.items()})


#: What a Python worker keeps of the last sets that it searched, with their index.
_problems: dict[tuple, task.Problem] = {}


def run_tasks(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, runs: int, algo: str, search: Callable[[task.Problem, int], tuple[task.Trace, bool]], index: str = "grid") -> SearchResult:
    """search(problem, run) in a task for each run; written once, read for both tables. rects: a table, or what `send` gave."""
    data = rects if isinstance(rects, (Broadcast, Stored)) else send(spark, rects, q)
    both = f"best array<struct<{_ddl(BEST)}>>, trace array<struct<{_ddl(TRACE)}>>"
    name = data._path

    def work(batches):
        for pdf in batches:
            for run in pdf["run_id"]:
                key = (name, q, index)
                if key not in _problems:
                    _problems.clear()
                    _problems[key] = task.Problem(data.value, q, index=index)
                problem = _problems[key]
                t, proved = search(problem, int(run))
                best, trace = _rows(problem, t, int(run), algo, proved)
                yield pd.DataFrame({"best": [best], "trace": [trace]})

    table = spark.range(0, runs, 1, runs).select(F.col("id").cast("int").alias("run_id"))
    done = settled(table.mapInPandas(work, both))
    return SearchResult(done.select(F.explode("best").alias("b")).select("b.*"), done.select(F.explode("trace").alias("t")).select("t.*"))


def _ddl(columns: str) -> str:
    """`a int, b x` as struct fields."""
    depth, out, part = 0, [], ""
    for c in columns + ",":
        depth += (c == "<") - (c == ">")
        if c == "," and depth == 0:
            name, kind = part.strip().split(" ", 1)
            out.append(f"{name}:{kind}")
            part = ""
        else:
            part += c
    return ",".join(out)


def local_search(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, budget: Budget, runs: int = 1, seeds: int = 256, seed: int = 0, index: str = "grid", **options) -> SearchResult:
    """Indexed local search. Options: fallback, rebind ('index' or 'random'), keep (the best so many solutions of a run)."""
    return run_tasks(spark, rects, q, runs, "ils", lambda p, run: (task.local_search(p, budget, seed, run, seeds, **options), False), index)


def guided_local_search(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, budget: Budget, runs: int = 1, lam: float | None = None, seed: int = 0, chains: int = 1, index: str = "grid", **options) -> SearchResult:
    """Local search with penalty memory. Options: memory ('hash' or 'dense'), penalise ('min' or 'all'), worst_by, fast_forward."""
    return run_tasks(spark, rects, q, runs, "gils", lambda p, run: (single.guided_search(p, budget, lam, seed, run, chains, **options), False), index)


def evolutionary_search(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, budget: Budget, runs: int = 1, params: Parameters | None = None, seed: int = 0, index: str = "grid", **options) -> SearchResult:
    """Evolutionary search. Options: population (a number, or 'budget'), islands, migrate_every, migrants, selection, crossover,
    mutation, init, crossover_every, plateaus, spread, keep."""

    def search(p: task.Problem, run: int) -> tuple[task.Trace, bool]:
        own = dict(options)
        if own.get("population") == "budget":
            own["population"] = task.budgeted_population(p, budget.seconds or 1.0)
        return task.evolve(p, budget, params, seed, run, **own), False

    return run_tasks(spark, rects, q, runs, "sea", search, index)


def tabu_search(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, budget: Budget, runs: int = 1, tenure: int = 1000, seed: int = 0) -> SearchResult:
    return run_tasks(spark, rects, q, runs, "tabu", lambda p, run: (single.tabu_search(p, budget, tenure, seed, run), False))


def feature_punishing(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, budget: Budget, runs: int = 1, lam: float = 0.5, seed: int = 0) -> SearchResult:
    """Local search that punishes the features of visited maxima, their sets of violated edges."""
    return run_tasks(spark, rects, q, runs, "features", lambda p, run: (single.feature_search(p, budget, lam, seed, run), False))


def branch_and_bound(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, target_cost: int | None = None, order: str = "most_constrained", seconds: float | None = None, waves: int = 5, exact_only: bool = False, index: str = "grid") -> SearchResult:
    """The optimum, by subtrees of the first variable's objects. They go out in waves, each twice as large as the one before,
    and the best cost so far is passed on from wave to wave, so that most subtrees start with a good bound; `target_cost` (a
    heuristic's result) starts it, and only strictly better solutions are looked for. exact_only gives the search for
    tuples that satisfy every edge. `proved` is false where the time ran out."""
    data = rects if isinstance(rects, (Broadcast, Stored)) else send(spark, rects, q)
    own = [v - 1 for v in range(1, q.n + 1)] if order == "given" else task.most_constrained(q)
    n = len(data.value[q.dataset_of[own[0]]][0])
    parts = spark.sparkContext.defaultParallelism * 2
    bound = 0 if exact_only else (target_cost - 1 if target_cost is not None else len(q.edges))
    best_rows: list[dict] = []
    trace: list[dict] = []
    proved, began, wall, name = True, time.monotonic(), time.time(), data._path

    def work(allowed: int):
        def run(batches):
            key = (name, q, index)
            if key not in _problems:
                _problems.clear()
                _problems[key] = task.Problem(data.value, q, index=index)
            problem = _problems[key]
            for pdf in batches:
                left = None if seconds is None else max(0.1, seconds - (time.time() - wall))
                t = problem.trace = task.Trace(Budget(rounds=1), len(q.edges))
                s = single.Systematic(problem, own, allowed, left)
                ended = s.run(pdf["id"].to_numpy())
                if s.best is not None:
                    t.best, t.best_cost = s.best, s.best_cost
                found, _ = _rows(problem, t, 0, "ibb", False)
                allowed_now = s.best_cost
                yield pd.DataFrame({"best": [found], "ended": [ended], "nodes": [s.nodes], "cost": [allowed_now]})

        return run

    cuts = sorted({0, n, *(n >> k for k in range(1, waves))})
    nodes = 0
    for wave, (first, last) in enumerate(zip(cuts, cuts[1:], strict=False)):
        if bound < 0:
            break
        share = spark.range(first, last, 1, max(1, min(parts, last - first)))
        rows = share.mapInPandas(work(bound), f"best array<struct<{_ddl(BEST)}>>, ended boolean, nodes long, cost long")
        told = rows.groupBy().agg(F.min_by("best", "cost").alias("best"), F.bool_and("ended").alias("ended"), F.sum("nodes").alias("nodes")).first()  # one row
        proved &= bool(told["ended"])
        nodes += told["nodes"] or 0
        if told["best"] and told["best"][0]["cost"] <= bound:
            best = told["best"][0].asDict(recursive=True)
            bound = best["cost"] - 1
            best_rows = [best]
            trace.append({"run_id": 0, "algo": "ibb", "round": wave, "elapsed_ms": round((time.monotonic() - began) * 1000), "maxima": 0, "best_cost": bound + 1, "best_similarity": best["similarity"]})
    elapsed = round((time.monotonic() - began) * 1000)
    best_rows = [b | {"proved": proved or b["cost"] == 0, "elapsed_ms": elapsed, "nodes": nodes} for b in best_rows]
    return SearchResult(spark.createDataFrame([tuple(b.values()) for b in best_rows], BEST), spark.createDataFrame([tuple(t.values()) for t in trace], TRACE), proved)


def two_step(spark: SparkSession, rects: DataFrame | Broadcast | Stored, q: QueryGraph, first: str = "ils", budget: Budget | None = None, seconds: float | None = None, seed: int = 0, **options) -> SearchResult:
    """A heuristic, and then the systematic search for something strictly better. The second step is left out where the first
    result is exact. Columns: those of a best table, algo naming both steps, and `second_step`."""
    budget = budget or Budget(seconds=1.0)
    heuristics = {"ils": local_search, "gils": guided_local_search, "sea": evolutionary_search}
    data = rects if isinstance(rects, (Broadcast, Stored)) else send(spark, rects, q)
    start = heuristics[first](spark, data, q, budget, seed=seed, **options)
    row = start.best.orderBy("cost").first()
    name = F.lit(f"{first}+ibb").alias("algo")
    columns = [name if c == "algo" else F.col(c) for c in start.best.columns]
    if row["cost"] == 0:
        return SearchResult(start.best.select(*columns, F.lit(False).alias("second_step")), start.trace, True)
    second = branch_and_bound(spark, data, q, row["cost"], seconds=seconds)
    better = second.best.select(*columns, F.lit(True).alias("second_step"))
    own = start.best.select(*[F.lit(second.proved).alias("proved") if c == "proved" else name if c == "algo" else F.col(c) for c in start.best.columns], F.lit(True).alias("second_step"))
    best = better if second.best.limit(1).count() else own
    return SearchResult(best, start.trace.unionByName(second.trace), second.proved)


# Bulk mode: rounds as plans.


def local_search_round(state: DataFrame, rects: DataFrame, q: QueryGraph, cell: float | None, mode: str = "grid", small: bool | None = None, gridded: DataFrame | None = None, lists: DataFrame | None = None) -> DataFrame:
    """One move of every solution: (run_id, sol_id, assign, moved). All violated variables are probed in one spatial join;
    the worst one that has a strictly better object is re-bound."""
    ranked = with_conflicts(state.select("run_id", "sol_id", "assign"), q)
    per = ranked.select("run_id", "sol_id", F.explode("worst").alias("x")).select("run_id", "sol_id", "x.var", "x.sat", "x.neg_vio")
    open_vars = per.filter("neg_vio < 0")
    found = best_values(state, rects, q, cell, mode, start_bound=open_vars.select("run_id", "sol_id", "var", "sat"), small=small, gridded=gridded, lists=lists)
    ordered = found.join(open_vars, ["run_id", "sol_id", "var"])
    pick = ordered.groupBy("run_id", "sol_id").agg(F.min(F.struct("neg_vio", "sat", "var", "obj_id", *SIDES)).alias("pick"))
    both = ranked.select("run_id", "sol_id", "assign").join(pick, ["run_id", "sol_id"], "left")
    item = F.struct(F.col("pick.var").alias("var"), F.col("pick.obj_id").alias("obj_id"), *[F.col(f"pick.{s}").alias(s) for s in SIDES])
    return both.select("run_id", "sol_id", F.transform("assign", lambda a: F.when(a["var"] == F.col("pick.var"), item).otherwise(a)).alias("assign"), F.col("pick").isNotNull().alias("moved"))


def bulk_local_search(spark: SparkSession, rects: DataFrame, q: QueryGraph, budget: Budget, cell: float, runs: int = 1, seeds: int = 64, seed: int = 0, keep: int = 1, mode: str = "grid") -> SearchResult:
    """Restarts in bulk: solutions that reach a local maximum are counted and replaced by the next random ones of their run."""
    from .probe import overlap_lists

    sizes = domain_sizes(rects)
    gridded = settled(on_grid(rects.select("dataset", "obj_id", *SIDES), cell)) if mode == "grid" else None
    lists = settled(overlap_lists(rects, q, cell)) if mode == "overlaps" else None
    state, drawn = settled(random_seeds(spark, rects, q, seeds, seed, runs, sizes)), seeds
    best, rows, maxima, round_, began = None, [], 0, 0, time.monotonic()
    while True:
        scored = with_cost(state, q)
        before, best = best, settled(update_best(best, scored.select("run_id", "sol_id", "assign", "cost"), keep))
        released(before)
        top = best.agg(F.min("cost")).first()[0]
        sim = 1.0 - top / len(q.edges) if q.edges else 1.0
        rows.append((0, "ils", round_, round((time.monotonic() - began) * 1000), maxima, top, sim))
        if sim >= budget.target_similarity or (budget.rounds is not None and round_ >= budget.rounds) or (budget.maxima is not None and maxima >= budget.maxima) or (budget.seconds is not None and time.monotonic() - began >= budget.seconds):
            break
        moved = settled(local_search_round(state, rects, q, cell, mode, None, gridded, lists))
        stuck = moved.filter(~F.col("moved"))
        n = stuck.count()
        maxima += n
        if n:
            fresh = random_seeds(spark, rects, q, n, seed, runs, sizes, drawn)
            drawn += n
            after = moved.filter("moved").select("run_id", "sol_id", "assign").unionByName(_one_each(stuck, fresh))
        else:
            after = moved.select("run_id", "sol_id", "assign")
        before, state = state, settled(after)
        released(before, moved)
        round_ += 1
    final = best.select("run_id", "sol_id", "assign", "cost", similarity("cost", q).alias("similarity"))
    return SearchResult(final, spark.createDataFrame(rows, TRACE))


def bulk_guided_search(spark: SparkSession, rects: DataFrame, q: QueryGraph, budget: Budget, cell: float, lam: float, chains: int = 16, runs: int = 1, seed: int = 0, penalise: str = "min") -> SearchResult:
    """Guided search in bulk: every round is one move of each chain, or one more penalty for those at a local maximum."""
    from .guided import PENALTY, guided_round, penalised

    sizes = domain_sizes(rects)
    gridded = settled(on_grid(rects.select("dataset", "obj_id", *SIDES), cell))
    state = settled(random_seeds(spark, rects, q, chains, seed, runs, sizes))
    penalty = spark.createDataFrame([], PENALTY)
    best, rows, maxima, round_, began = None, [], 0, 0, time.monotonic()
    while True:
        scored = with_cost(state, q)
        before, best = best, settled(update_best(best, scored.select("run_id", "sol_id", "assign", "cost")))
        released(before)
        top = best.agg(F.min("cost")).first()[0]
        sim = 1.0 - top / len(q.edges) if q.edges else 1.0
        rows.append((0, "gils", round_, round((time.monotonic() - began) * 1000), maxima, top, sim))
        if sim >= budget.target_similarity or (budget.rounds is not None and round_ >= budget.rounds) or (budget.maxima is not None and maxima >= budget.maxima) or (budget.seconds is not None and time.monotonic() - began >= budget.seconds):
            break
        moved = settled(guided_round(state, penalty, rects, q, cell, lam, gridded=gridded))
        stuck = moved.filter(~F.col("moved")).select("run_id", "sol_id", "assign")
        n = stuck.count()
        maxima += n
        if n:
            old, penalty = penalty, settled(penalised(stuck, penalty, penalise == "all"))
            released(old)
        old, state = state, moved.select("run_id", "sol_id", "assign")
        released(old)
        state._scratch = moved._scratch
        round_ += 1
    final = best.select("run_id", "sol_id", "assign", "cost", similarity("cost", q).alias("similarity"))
    return SearchResult(final, spark.createDataFrame(rows, TRACE))


def bulk_evolutionary_search(spark: SparkSession, rects: DataFrame, q: QueryGraph, generations: int, cell: float, population: int, opponents: int, crossover_every: int, seed: int = 0, crossover_rate: float = 0.6, mutation_rate: float = 1.0, kind: str = "greedy") -> SearchResult:
    """Evolutionary search in bulk: a plan for each generation, the population written between them."""
    from .evolve import generation

    gridded = settled(on_grid(rects.select("dataset", "obj_id", *SIDES), cell))
    state = settled(random_seeds(spark, rects, q, population, seed))
    best, rows, began = None, [], time.monotonic()
    for gen in range(generations + 1):
        scored = with_cost(state, q).select("run_id", "sol_id", "assign", "cost")
        before, best = best, settled(update_best(best, scored))
        released(before)
        top = best.agg(F.min("cost")).first()[0]
        rows.append((0, "sea", gen, round((time.monotonic() - began) * 1000), 0, top, 1.0 - top / len(q.edges) if q.edges else 1.0))
        if gen == generations or top == 0:
            break
        before, state = state, settled(generation(state, rects, q, cell, population, opponents, seed, gen, crossover_every, crossover_rate, mutation_rate, kind, gridded))
        released(before)
    final = best.select("run_id", "sol_id", "assign", "cost", similarity("cost", q).alias("similarity"))
    return SearchResult(final, spark.createDataFrame(rows, TRACE))


def _one_each(stuck: DataFrame, fresh: DataFrame) -> DataFrame:
    """As many fresh solutions of a run as it has stuck ones: the first by id."""
    from pyspark.sql.window import Window

    want = stuck.groupBy("run_id").agg(F.count("*").alias("want"))
    w = Window.partitionBy("run_id").orderBy("sol_id")
    return fresh.withColumn("k", F.row_number().over(w)).join(F.broadcast(want), "run_id").filter("k <= want").select("run_id", "sol_id", "assign")


def random_only(spark: SparkSession, rects: DataFrame, q: QueryGraph, seeds: int, seed: int = 0, sizes: dict[int, int] | None = None) -> DataFrame:
    """The start level: the best of random solutions, without a step."""
    return best_of(with_cost(random_seeds(spark, rects, q, seeds, seed, sizes=sizes), q)).drop("place").withColumn("similarity", similarity("cost", q))
