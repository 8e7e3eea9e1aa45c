"""Accuracy and cost measures over best tables and traces."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def mean_best_similarity(best: DataFrame, *by: str) -> DataFrame:
    return best.groupBy(*(by or ("algo",))).agg(F.avg("similarity").alias("mean_similarity"), F.max("similarity").alias("best_similarity"), F.count("*").alias("runs"))


def running_best(trace: DataFrame) -> DataFrame:
    """Adds the best similarity so far, and the gain over the point before."""
    w = Window.partitionBy("algo", "run_id").orderBy("elapsed_ms", "round")
    best = F.max("best_similarity").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return trace.withColumn("so_far", best).withColumn("gain", F.col("so_far") - F.coalesce(F.lag("best_similarity").over(w), F.lit(0.0)))


def similarity_at(trace: DataFrame, grid_ms: list[int]) -> DataFrame:
    """(algo, run_id, at_ms, similarity): an as-of read of each trace at the grid's times; null before the first point."""
    spark = trace.sparkSession
    runs = trace.select("algo", "run_id").distinct()
    grid = runs.join(F.broadcast(spark.createDataFrame([(int(t),) for t in grid_ms], "at_ms long")))  # the grid's few times for each run
    points = trace.select("algo", "run_id", F.col("elapsed_ms").alias("at_ms"), F.col("best_similarity").alias("s"), F.lit(0).alias("ask"))
    both = points.unionByName(grid.select("algo", "run_id", "at_ms", F.lit(None).cast("double").alias("s"), F.lit(1).alias("ask")))
    w = Window.partitionBy("algo", "run_id").orderBy("at_ms", "ask").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("similarity", F.max("s").over(w)).filter("ask = 1").select("algo", "run_id", "at_ms", "similarity")


def convergence_point(trace: DataFrame, eps: float = 0.0) -> DataFrame:
    """(algo, run_id, converged_ms): the first time from which on no more than eps is gained."""
    w = Window.partitionBy("algo", "run_id")
    final = trace.withColumn("final", F.max("best_similarity").over(w))
    return final.filter(F.col("best_similarity") >= F.col("final") - eps).groupBy("algo", "run_id").agg(F.min("elapsed_ms").alias("converged_ms"))


def maxima_visited(trace: DataFrame, within_ms: int) -> DataFrame:
    return trace.filter(F.col("elapsed_ms") <= within_ms).groupBy("algo", "run_id").agg(F.max("maxima").alias("maxima"))


def time_to_target(trace: DataFrame, target: float = 1.0) -> DataFrame:
    """Mean time to the target over the runs that reach it, and how many do."""
    each = trace.groupBy("algo", "run_id").agg(F.min(F.when(F.col("best_similarity") >= target - 1e-12, F.col("elapsed_ms"))).alias("ms"))
    return each.groupBy("algo").agg(F.avg("ms").alias("mean_ms"), F.count("ms").alias("reached"), F.count("*").alias("runs"))


def perfect_rate(best: DataFrame) -> DataFrame:
    return best.groupBy("algo").agg(F.avg((F.col("cost") == 0).cast("double")).alias("perfect_rate"))


def speedup(times: DataFrame, base: str) -> DataFrame:
    """(algo, speedup) against the algorithm `base`; times has algo and mean_ms."""
    one = times.filter(F.col("algo") == base).agg(F.first("mean_ms").alias("base_ms"))
    return times.crossJoin(F.broadcast(one)).select("algo", (F.col("base_ms") / F.col("mean_ms")).alias("speedup"))  # one row


def gap_to_optimum(best: DataFrame, optimum_cost: int) -> DataFrame:
    return best.select("algo", "run_id", "cost", (F.col("cost") - optimum_cost).alias("gap"))


def second_step_share(best: DataFrame) -> DataFrame:
    """(algo, share, runs): how many two-step runs needed the systematic step."""
    return best.groupBy("algo").agg(F.avg(F.col("second_step").cast("double")).alias("share"), F.count("*").alias("runs"))


def effort(best: DataFrame) -> DataFrame:
    """Hardware-free cost: probes, candidates, nodes visited and left out, rounds, maxima."""
    return best.groupBy("algo").agg(*[F.sum(c).alias(c) for c in ("probes", "candidates", "nodes", "pruned", "rounds", "maxima")])
