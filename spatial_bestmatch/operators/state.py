"""Search state as a DataFrame: (run_id, sol_id, assign), assign an array of bound variables in order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import draw
from ..functions.predicates import PREDICATES, SIDES, of_struct
from ..query import QueryGraph

ASSIGN = "array<struct<var:int,obj_id:bigint,xl:double,yl:double,xu:double,yu:double>>"


def domain_sizes(rects: DataFrame) -> dict[int, int]:
    """Objects of each dataset: a row for each dataset."""
    return {r["dataset"]: r["n"] for r in rects.groupBy("dataset").agg(F.count("*").alias("n")).collect()}


def random_seeds(spark: SparkSession, rects: DataFrame, q: QueryGraph, m: int, seed: int = 0, runs: int = 1, sizes: dict[int, int] | None = None, first: int = 0) -> DataFrame:
    """m random solutions for each run: every variable gets the object at a drawn position of its dataset. For distinct
    objects, the k-th variable of a dataset draws among the positions that the ones before it have left."""
    sizes = sizes or domain_sizes(rects)
    sols = spark.range(runs * m).select(F.floor(F.col("id") / m).cast("int").alias("run_id"), (F.pmod("id", F.lit(m)) + first).cast("long").alias("sol_id"))
    variables = F.array(*[F.struct(F.lit(v).alias("var"), F.lit(q.dataset(v)).alias("dataset"), F.lit(sizes[q.dataset(v)]).cast("long").alias("n")) for v in range(1, q.n + 1)])
    if q.distinct_objects and len(set(q.dataset_of)) < q.n:
        return assembled(_distinct(sols, q, seed, sizes).join(rects.select("dataset", "pos", "obj_id", *SIDES), ["dataset", "pos"]))
    drawn = sols.withColumn("x", F.explode(variables)).select("run_id", "sol_id", "x.*")
    drawn = drawn.withColumn("pos", F.pmod(draw(seed, F.col("run_id"), "seed", F.col("sol_id"), F.col("var")), F.col("n"))).drop("n")
    return assembled(drawn.join(rects.select("dataset", "pos", "obj_id", *SIDES), ["dataset", "pos"]))


def _distinct(sols: DataFrame, q: QueryGraph, seed: int, sizes: dict[int, int]) -> DataFrame:
    """(run_id, sol_id, var, dataset, pos): positions without repeats in a dataset."""
    out, before = sols, {}
    for v in range(1, q.n + 1):
        d = q.dataset(v)
        own = before.setdefault(d, [])
        if len(own) >= sizes[d]:
            raise ValueError("a dataset has fewer objects than variables that need distinct ones")
        pos = F.pmod(draw(seed, F.col("run_id"), "seed", F.col("sol_id"), F.lit(v)), F.lit(sizes[d] - len(own)))
        if own:  # step over each position taken, from the lowest
            pos = F.aggregate(F.array_sort(F.array(*own)), pos, lambda at, x: F.when(x <= at, at + 1).otherwise(at))
        out = out.withColumn(f"p{v}", pos)
        own.append(F.col(f"p{v}"))
    each = F.array(*[F.struct(F.lit(v).alias("var"), F.lit(q.dataset(v)).alias("dataset"), F.col(f"p{v}").alias("pos")) for v in range(1, q.n + 1)])
    return out.select("run_id", "sol_id", F.explode(each).alias("x")).select("run_id", "sol_id", "x.*")


def assembled(bound: DataFrame) -> DataFrame:
    """From rows (run_id, sol_id, var, obj_id, sides) to one row a solution."""
    item = F.struct(F.col("var").cast("int").alias("var"), F.col("obj_id").cast("long").alias("obj_id"), *SIDES)
    return bound.groupBy("run_id", "sol_id").agg(F.sort_array(F.collect_list(item)).alias("assign"))


def exploded(state: DataFrame) -> DataFrame:
    return state.select("run_id", "sol_id", F.explode("assign").alias("a")).select("run_id", "sol_id", "a.*")


def edge_tests(q: QueryGraph, assign: Column | str = "assign") -> Column:
    """Array of (i, j, ok) over the graph's edges."""
    assign = F.col(assign) if isinstance(assign, str) else assign
    kinds = sorted({(e.pred, e.params) for e in q.edges})
    listed = F.array(*[F.struct(F.lit(e.i).alias("i"), F.lit(e.j).alias("j"), F.lit(kinds.index((e.pred, e.params))).alias("kind")) for e in q.edges])

    def test(e: Column) -> Column:
        a, b = of_struct(F.get(assign, e["i"] - 1)), of_struct(F.get(assign, e["j"] - 1))
        ok = None
        for k, (pred, params) in enumerate(kinds):
            holds = PREDICATES[pred].holds(a, b, dict(params))
            ok = holds if ok is None else F.when(e["kind"] == k, holds).otherwise(ok)
        return F.struct(e["i"].alias("i"), e["j"].alias("j"), ok.alias("ok"))

    return F.transform(listed, test) if q.edges else F.array().cast("array<struct<i:int,j:int,ok:boolean>>")
