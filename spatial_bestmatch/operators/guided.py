"""The memory round in bulk: penalties as rows (run_id, sol_id, var, obj_id, cnt)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.predicates import SIDES
from ..query import QueryGraph
from .probe import best_values
from .score import with_conflicts
from .state import exploded

PENALTY = "run_id int, sol_id long, var int, obj_id long, cnt int"


def present_penalties(state: DataFrame, penalty: DataFrame) -> DataFrame:
    """(run_id, sol_id, var, obj_id, cnt) of the assignments now bound, 0 where none is stored."""
    return exploded(state).select("run_id", "sol_id", "var", "obj_id").join(penalty, ["run_id", "sol_id", "var", "obj_id"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)).cast("int"))


def penalised(state: DataFrame, penalty: DataFrame, all_of_them: bool = False) -> DataFrame:
    """The memory after a local maximum: each assignment with the least penalty of its solution gets one more."""
    now = present_penalties(state, penalty).withColumn("least", F.min("cnt").over(Window.partitionBy("run_id", "sol_id")))
    add = now.filter(F.lit(all_of_them) | (F.col("cnt") == F.col("least"))).select("run_id", "sol_id", "var", "obj_id", F.lit(1).alias("cnt"))
    return penalty.unionByName(add).groupBy("run_id", "sol_id", "var", "obj_id").agg(F.sum("cnt").cast("int").alias("cnt"))


def guided_round(state: DataFrame, penalty: DataFrame, rects: DataFrame, q: QueryGraph, cell: float, lam: float, mode: str = "grid", gridded: DataFrame | None = None) -> DataFrame:
    """One move by effective worth: (run_id, sol_id, assign, moved). Variables are tried worst first by violations plus the
    weighted penalty of their assignment; a strictly greater worth is needed."""
    now = present_penalties(state, penalty)
    per = with_conflicts(state, q).select("run_id", "sol_id", F.explode("worst").alias("x")).select("run_id", "sol_id", "x.var", "x.sat", (-F.col("x.neg_vio")).alias("vio"))
    own = per.join(now.select("run_id", "sol_id", "var", "cnt"), ["run_id", "sol_id", "var"])
    found = best_values(state, rects, q, cell, mode, penalty=penalty, lam=lam, gridded=gridded)
    better = found.join(own, ["run_id", "sol_id", "var"]).filter(F.col("score") > F.col("sat") - lam * F.col("cnt"))
    key = F.struct((-(F.col("vio") + lam * F.col("cnt"))).alias("k"), "sat", "var", "obj_id", *SIDES)
    pick = better.groupBy("run_id", "sol_id").agg(F.min(key).alias("pick"))
    item = F.struct(F.col("pick.var").alias("var"), F.col("pick.obj_id").alias("obj_id"), *[F.col(f"pick.{s}").alias(s) for s in SIDES])
    both = state.select("run_id", "sol_id", "assign").join(pick, ["run_id", "sol_id"], "left")
    return both.select("run_id", "sol_id", F.transform("assign", lambda a: F.when(a["var"] == F.col("pick.var"), item).otherwise(a)).alias("assign"), F.col("pick").isNotNull().alias("moved"))
