"""Inconsistency, similarity, per-variable conflicts and the best so far."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..query import QueryGraph
from .state import edge_tests


def cost(q: QueryGraph, assign: Column | str = "assign") -> Column:
    """Failing edges."""
    return F.size(F.filter(edge_tests(q, assign), lambda e: ~e["ok"]))


def with_cost(state: DataFrame, q: QueryGraph) -> DataFrame:
    return state.withColumn("cost", cost(q))


def similarity(c: Column | str, q: QueryGraph) -> Column:
    """1 - failing / all; 1 for a graph without edges."""
    c = F.col(c) if isinstance(c, str) else c
    return F.lit(1.0) - c / F.lit(float(len(q.edges))) if q.edges else F.lit(1.0)


def conflicts(q: QueryGraph, tests: Column) -> Column:
    """Array of (neg_vio, sat, var): its natural order is worst first."""
    own = lambda v: F.filter(tests, lambda e: (e["i"] == v) | (e["j"] == v))
    one = lambda v: F.struct((-F.size(F.filter(own(v), lambda e: ~e["ok"]))).alias("neg_vio"), F.size(F.filter(own(v), lambda e: e["ok"])).alias("sat"), v.cast("int").alias("var"))
    return F.transform(F.sequence(F.lit(1), F.lit(q.n)), one)


def with_conflicts(state: DataFrame, q: QueryGraph) -> DataFrame:
    """Adds `worst`: variables in worst-first order (most violated, then fewest satisfied, then lowest number)."""
    return state.withColumn("__tests", edge_tests(q)).withColumn("worst", F.sort_array(conflicts(q, F.col("__tests")))).drop("__tests")


def variable_conflicts(state: DataFrame, q: QueryGraph) -> DataFrame:
    """A row for each solution and variable: satisfied and violated edges, rank from the worst."""
    w = with_conflicts(state, q).select("run_id", "sol_id", F.posexplode("worst").alias("rank", "x"))
    return w.select("run_id", "sol_id", F.col("x.var").alias("var"), F.col("x.sat").alias("sat"), (-F.col("x.neg_vio")).alias("vio"), (F.col("rank") + 1).alias("worst_rank"))


def effective_cost(state: DataFrame, q: QueryGraph, penalty: DataFrame, lam: float) -> DataFrame:
    """(run_id, sol_id, cost, penalties, eff_cost): penalties of the present assignments weighted by lambda."""
    now = state.select("run_id", "sol_id", F.explode("assign").alias("a")).select("run_id", "sol_id", "a.var", "a.obj_id")
    have = now.join(penalty, ["run_id", "sol_id", "var", "obj_id"], "left").groupBy("run_id", "sol_id").agg(F.sum(F.coalesce("cnt", F.lit(0))).alias("penalties"))
    return with_cost(state, q).join(have, ["run_id", "sol_id"]).select("run_id", "sol_id", "cost", "penalties", (F.col("cost") + lam * F.col("penalties")).alias("eff_cost"))


def best_of(state: DataFrame, keep: int = 1) -> DataFrame:
    """The `keep` best rows of each run by cost, then by id; needs column cost."""
    w = Window.partitionBy("run_id").orderBy("cost", "sol_id")
    return state.withColumn("place", F.row_number().over(w)).filter(F.col("place") <= keep)


def update_best(best: DataFrame | None, state: DataFrame, keep: int = 1) -> DataFrame:
    both = state if best is None else best.unionByName(state)
    return best_of(both, keep).drop("place")
