"""One generation in bulk: selection, crossover and mutation of a population held as a DataFrame.

Members are numbered 0..p-1 by sol_id. Every draw is a hash of seed, purpose, generation and member, so a generation is the
same on any layout. Only the population moves; it is small beside the data (some 10^5 rows even at 10^11 objects a set).
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.draws import SCALE, draw
from ..functions.predicates import SIDES
from ..query import QueryGraph
from .probe import best_values
from .score import with_conflicts, with_cost
from .state import edge_tests
from .task import crossover_point


def _other(p: int, *labels) -> Column:
    """A drawn member other than sol_id."""
    k = F.pmod(draw(*labels), F.lit(max(1, p - 1)))
    return F.when(k >= F.col("sol_id"), k + 1).otherwise(k)


def tournament(pop: DataFrame, p: int, opponents: int, seed: int, gen: int) -> DataFrame:
    """(run_id, sol_id, winner): the least cost of a member and its drawn opponents; ties to itself, then to the lower id."""
    costs = pop.select("run_id", F.col("sol_id").alias("opp"), "cost")
    own = pop.select("run_id", "sol_id", F.col("sol_id").alias("opp"), F.lit(0).alias("foreign"))
    drawn = pop.select("run_id", "sol_id", F.explode(F.sequence(F.lit(1), F.lit(opponents))).alias("t")).select("run_id", "sol_id", _other(p, seed, F.col("run_id"), "tour", gen, F.col("sol_id"), F.col("t")).alias("opp"), F.lit(1).alias("foreign"))
    return own.unionByName(drawn).join(costs, ["run_id", "opp"]).groupBy("run_id", "sol_id").agg(F.min(F.struct("cost", "foreign", "opp")).alias("m")).select("run_id", "sol_id", F.col("m.opp").alias("winner"))


def by_weight(pop: DataFrame, kind: str, n_edges: int, seed: int, gen: int) -> DataFrame:
    """(run_id, sol_id, winner) by ranking, proportional or stochastic-remainder selection: intervals of a prefix sum, one a
    member, and a drawn point for each place. The sum is cut into as many buckets as there are members, and a point meets
    the intervals of its bucket alone."""
    w = Window.partitionBy("run_id").orderBy("cost", "sol_id")
    size = F.count("*").over(Window.partitionBy("run_id"))
    weight = (size - F.row_number().over(w) + 1) if kind == "ranking" else (F.lit(n_edges) - F.col("cost") + 1)
    weighed = pop.select("run_id", "sol_id", "cost", weight.cast("double").alias("weight"), size.alias("size"))
    total = F.sum("weight").over(Window.partitionBy("run_id"))
    share = weighed.withColumn("share", F.col("weight") / total * F.col("size"))
    run = Window.partitionBy("run_id").orderBy("sol_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    if kind == "remainder":
        share = share.withColumn("sure", F.floor("share")).withColumn("rest", F.col("share") - F.col("sure"))
        share = share.withColumn("hi", F.sum("sure").over(run)).withColumn("lo", F.col("hi") - F.col("sure"))
        share = share.withColumn("rest_hi", F.sum("rest").over(run)).withColumn("rest_lo", F.col("rest_hi") - F.col("rest"))
        sums = F.broadcast(share.groupBy("run_id").agg(F.sum("sure").alias("sure_all"), F.sum("rest").alias("rest_all")))
        places = pop.select("run_id", "sol_id").join(sums, "run_id")
        point = draw(seed, F.col("run_id"), kind, gen, F.col("sol_id")) / F.lit(float(SCALE)) * F.col("rest_all")
        places = places.withColumn("point", point)
        # Places below the sum of whole shares are filled one by one, the others by drawn points.
        whole = share.filter("sure > 0").select("run_id", F.col("sol_id").alias("winner"), F.explode(F.sequence(F.col("lo").cast("long"), F.col("hi").cast("long") - 1)).alias("sol_id"))
        found = places.filter("sol_id < sure_all").join(whole, ["run_id", "sol_id"]).select("run_id", "sol_id", "winner")
        found = found.unionByName(_drawn(places.filter("sol_id >= sure_all"), share, "rest_lo", "rest_hi", F.col("rest_all")))
    else:
        share = share.withColumn("hi", F.sum("weight").over(run)).withColumn("lo", F.col("hi") - F.col("weight"))
        sums = F.broadcast(share.groupBy("run_id").agg(F.sum("weight").alias("all")))
        point = draw(seed, F.col("run_id"), kind, gen, F.col("sol_id")) / F.lit(float(SCALE)) * F.col("all")
        places = pop.select("run_id", "sol_id").join(sums, "run_id").withColumn("point", point)
        found = _drawn(places, share, "lo", "hi", F.col("all"))
    return found.select("run_id", "sol_id", "winner")


def _drawn(places: DataFrame, members: DataFrame, lo: str, hi: str, whole: Column) -> DataFrame:
    """(run_id, sol_id, winner): for each place the member whose interval holds its point."""
    total = places.groupBy("run_id").agg(F.first(whole).alias("whole"))
    at = lambda c: F.floor(F.col(c) * F.col("size") / F.col("whole")).cast("long")
    cut = members.select("run_id", F.col("sol_id").alias("winner"), lo, hi, "size").join(F.broadcast(total), "run_id").withColumn("bucket", F.explode(F.sequence(at(lo), at(hi))))
    size = members.select("run_id", "size").distinct()
    asked = places.select("run_id", "sol_id", "point").join(F.broadcast(total), "run_id").join(F.broadcast(size), "run_id").withColumn("bucket", at("point")).drop("whole", "size")
    return asked.join(cut, ["run_id", "bucket"]).filter((F.col("point") >= F.col(lo)) & (F.col("point") < F.col(hi))).select("run_id", "sol_id", "winner")


def replaced(pop: DataFrame, winners: DataFrame) -> DataFrame:
    """The population after selection."""
    src = pop.select("run_id", F.col("sol_id").alias("winner"), "assign")
    return winners.join(src, ["run_id", "winner"]).select("run_id", "sol_id", "assign")


def split_keep(tests: pd.Series, n: int, c: int) -> pd.Series:
    """For each solution the kept variables: the one with most satisfied edges first, then always the one with most satisfied
    edges into the set; ties by more satisfied, fewer violated, lower number."""
    out = []
    for edges in tests:
        near: dict[int, list[int]] = {v: [] for v in range(1, n + 1)}
        vio = dict.fromkeys(near, 0)
        for e in edges:
            if e["ok"]:
                near[e["i"]].append(e["j"])
                near[e["j"]].append(e["i"])
            else:
                vio[e["i"]] += 1
                vio[e["j"]] += 1
        order = sorted(near, key=lambda v: (-len(near[v]), vio[v], v))
        kept = order[:1]
        while len(kept) < c:
            rest = [v for v in order if v not in kept]
            kept.append(min(rest, key=lambda v: -sum(u in kept for u in near[v])))
        out.append(kept)
    return pd.Series(out)


def kept_variables(pop: DataFrame, q: QueryGraph, c: int) -> DataFrame:
    """Adds `kept`, the variables that crossover leaves alone."""
    keep = F.pandas_udf(lambda s: split_keep(s, q.n, c), "array<int>")
    return pop.withColumn("kept", keep(edge_tests(q)))


def crossover(pop: DataFrame, q: QueryGraph, p: int, c: int, rate: float, seed: int, gen: int, kind: str = "greedy") -> DataFrame:
    """With the given chance, variables outside the kept set (or behind a random cut) take a drawn partner's values."""
    coin = draw(seed, F.col("run_id"), "cross", gen, F.col("sol_id")) < F.lit(int(rate * SCALE))
    partner = _other(p, seed, F.col("run_id"), "mate", gen, F.col("sol_id"))
    if kind == "greedy":
        own = kept_variables(pop, q, c)
    else:
        cut = F.pmod(draw(seed, F.col("run_id"), "cut", gen, F.col("sol_id")), F.lit(max(1, q.n - 1))) + 1
        own = pop.withColumn("kept", F.sequence(F.lit(1), cut.cast("int")))
    own = own.withColumn("mate", F.when(coin, partner))
    mates = pop.select("run_id", F.col("sol_id").alias("mate"), F.col("assign").alias("other"))
    mixed = F.zip_with("assign", "other", lambda a, b: F.when(F.array_contains(F.col("kept"), a["var"]), a).otherwise(b))
    child = own.join(mates, ["run_id", "mate"], "left").withColumn("child", F.when(F.col("other").isNotNull(), mixed).otherwise(F.col("assign")))
    fine = distinct_objects(F.col("child"), q)
    return child.select("run_id", "sol_id", F.when(fine, F.col("child")).otherwise(F.col("assign")).alias("assign"))


def distinct_objects(assign: Column, q: QueryGraph) -> Column:
    """Whether no two variables share an object that the query wants distinct."""
    out = F.lit(True)
    if q.distinct_objects:
        for v in range(1, q.n + 1):
            for u in range(v + 1, q.n + 1):
                if q.dataset(u) == q.dataset(v):
                    out = out & (F.get(assign, F.lit(u - 1))["obj_id"] != F.get(assign, F.lit(v - 1))["obj_id"])
    return out


def mutation(pop: DataFrame, rects: DataFrame, q: QueryGraph, cell: float, rate: float, seed: int, gen: int, mode: str = "grid", gridded: DataFrame | None = None) -> DataFrame:
    """With the given chance the worst variable gets its best object, if that is strictly better."""
    ranked = with_conflicts(pop.select("run_id", "sol_id", "assign"), q).withColumn("first", F.get("worst", F.lit(0)))
    chosen = ranked.filter((F.col("first.neg_vio") < 0) & (draw(seed, F.col("run_id"), "mutate", gen, F.col("sol_id")) < F.lit(int(rate * SCALE))))
    bound = chosen.select("run_id", "sol_id", F.col("first.var").alias("var"), F.col("first.sat").alias("sat"))
    found = best_values(pop, rects, q, cell, mode, start_bound=bound, gridded=gridded)
    item = F.struct(F.col("var"), F.col("obj_id"), *[F.col(s) for s in SIDES])
    both = pop.select("run_id", "sol_id", "assign").join(found.select("run_id", "sol_id", item.alias("new")), ["run_id", "sol_id"], "left")
    return both.select("run_id", "sol_id", F.transform("assign", lambda a: F.when(a["var"] == F.col("new.var"), F.col("new")).otherwise(a)).alias("assign"))


def generation(pop: DataFrame, rects: DataFrame, q: QueryGraph, cell: float, p: int, opponents: int, seed: int, gen: int, crossover_every: int, crossover_rate: float = 0.6, mutation_rate: float = 1.0, kind: str = "greedy", gridded: DataFrame | None = None) -> DataFrame:
    """Evaluate, tournament, crossover, mutation."""
    scored = with_cost(pop.select("run_id", "sol_id", "assign"), q)
    chosen = replaced(scored, tournament(scored, p, opponents, seed, gen))
    mixed = crossover(chosen, q, p, crossover_point(gen, crossover_every, q.n), crossover_rate, seed, gen, kind)
    return mutation(mixed, rects, q, cell, mutation_rate, seed, gen, gridded=gridded)


def crossover_schedule(spark, generations: int, every: int, n: int) -> DataFrame:
    """(generation, c)."""
    g = spark.range(generations).select(F.col("id").alias("generation"))
    return g.withColumn("c", F.least(1 + F.floor(F.col("generation") / every), F.lit(max(1, n - 1))).cast("int"))
