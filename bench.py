"""Headline queries by the clock: one JSON line.

BENCH_SF_DIR and BENCH_CPUS choose the tables and the threads. Searches run to a fixed amount of work whose published time
seconds with everything (statistics, broadcast, Spark's own overhead); `detail` has the search's own clock and its results.
"""

from __future__ import annotations

import dataclasses
import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from spatial_bestmatch.catalog.common import Uniform
from spatial_bestmatch.operators import exact, joins, measures, probe, search, state
from spatial_bestmatch.operators.search import Budget
from spatial_bestmatch.plans.estimate import default_params, problem_bits
from spatial_bestmatch.query import chain, clique
from spatial_bestmatch.sources import rects as R

DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), int(os.environ.get("BENCH_CPUS", "8"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(CPUS))
        .config("spark.driver.memory", "12g")
        .config("spark.driver.maxResultSize", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    detail: dict[str, object] = {}

    def timed(name: str, f):
        began = time.perf_counter()
        out = f()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    def summary(found: search.SearchResult) -> dict[str, object]:
        r = found.best.agg(F.max("elapsed_ms"), F.sum("maxima"), F.avg("similarity"), F.max("similarity"), F.sum("probes")).first()
        return {"search_s": round(r[0] / 1000, 3), "maxima": r[1], "mean_similarity": round(r[2], 4), "best_similarity": round(r[3], 4), "probes": r[4]}

    spark.range(10).count()
    c15, k5 = Uniform("orders", 15), Uniform("orders", 5, "clique")
    size = c15.size(spark, DIR)
    for kind, n in (("chain", 15), ("chain", 20), ("chain", 25), ("clique", 15), ("clique", 20), ("clique", 25)):
        sets, q, name = Uniform("orders", n, kind), chain(n) if kind == "chain" else clique(n), f"{kind}{n}"
        sent = timed(f"send_{name}_sets", lambda sets=sets, q=q: search.send(spark, sets.rects(spark, DIR), q))
        if name == "chain15":
            found = timed("w2_ils_chain15_60k_maxima", lambda: search.local_search(spark, sent, chain(15), Budget(maxima=60_000 // CPUS, target_similarity=2.0), runs=CPUS, seeds=1024))
            detail["w2_ils_chain15_60k_maxima"] = s = summary(found)
            detail["ils_maxima_per_s"] = round(s["maxima"] / s["search_s"])
        # A population that fits the seconds given here asks for weaker selection and an earlier schedule than one of 10 n s.
        params = dataclasses.replace(default_params(problem_bits([size] * n)), tournament=2, population=4096 if kind == "chain" else 2048, crossover_every=10)
        for algo, run in (
            ("ils", lambda r, q: search.local_search(spark, r, q, Budget(seconds=4), runs=CPUS, seeds=256)),
            ("gils", lambda r, q: search.guided_local_search(spark, r, q, Budget(seconds=4), runs=CPUS)),
            ("sea", lambda r, q: search.evolutionary_search(spark, r, q, Budget(seconds=8), runs=CPUS, params=params, plateaus=True, spread=0.5)),
        ):
            detail[f"w1_{algo}_{name}"] = summary(timed(f"w1_{algo}_{name}", lambda run=run, sent=sent, q=q: run(sent, q)))
        sent.unpersist()
    found = timed("w4_ils_clique5_12k_maxima", lambda: search.local_search(spark, k5.rects(spark, DIR), clique(5), Budget(maxima=12_000 // CPUS, target_similarity=2.0), runs=CPUS, seeds=512))
    detail["w4_ils_clique5_12k_maxima"] = summary(found)
    sent = search.send(spark, R.planted(k5.rects(spark, DIR), 2 * size // 3), clique(5))
    alone = timed("w4_ibb_clique5", lambda: search.branch_and_bound(spark, sent, clique(5), seconds=40).best.collect())
    detail["w4_ibb_clique5"] = [[r["cost"], r["proved"], r["elapsed_ms"], r["nodes"]] for r in alone]
    for first, budget, more in (("ils", Budget(seconds=1.0), {}), ("sea", Budget(seconds=5.0), {"population": 4096, "plateaus": True, "spread": 0.5, "crossover_every": 10})):
        runs = []
        for seed in range(2):
            began = time.perf_counter()
            r = search.two_step(spark, sent, clique(5), first, budget, seconds=60, seed=seed, **more).best.orderBy("cost").first()
            runs.append([r["cost"], r["second_step"], round(time.perf_counter() - began, 2)])
        seconds[f"w4_{first}_ibb_clique5"] = round(sum(r[2] for r in runs) / len(runs), 3)
        detail[f"w4_{first}_ibb_clique5"] = runs
    chain_sets = c15.rects(spark, DIR)
    two = Uniform("orders", 2, solutions=100.0)
    r = two.rects(spark, DIR)
    detail["pairs"] = timed("pairwise_join", lambda: joins.spatial_join(r.filter("dataset = 0"), r.filter("dataset = 1"), two.cell(spark, DIR)).count())
    c5 = Uniform("orders", 5, solutions=100.0)
    detail["chain5_tuples"] = timed("multiway_chain5", lambda: joins.multiway_join(c5.rects(spark, DIR), chain(5), c5.cell(spark, DIR)).count())
    detail["chain5_optimum"] = timed("acyclic_optimum_chain5", lambda: exact.acyclic_optimum(c5.rects(spark, DIR), chain(5), c5.cell(spark, DIR)).first()["satisfied"])
    pop = timed("seeds_25k_chain15", lambda: search.settled(state.random_seeds(spark, chain_sets, chain(15), 25_000, sizes=dict.fromkeys(range(15), size))))
    grid = timed("lay_out_chain15_sets", lambda: search.settled(joins.on_grid(chain_sets.select("dataset", "obj_id", "xl", "yl", "xu", "yu"), c15.cell(spark, DIR))))
    detail["probed"] = timed("bulk_probe_25k_chain15", lambda: probe.best_values(pop, chain_sets, chain(15), c15.cell(spark, DIR), small=False, gridded=grid).count())
    timed("bulk_ils_round_25k_chain15", lambda: search.local_search_round(pop, chain_sets, chain(15), c15.cell(spark, DIR), small=False, gridded=grid).agg(F.count_if("moved")).first())
    timed("convergence", lambda: measures.convergence_point(found.trace).collect())
    print(json.dumps({"metric": "total wall seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(DIR.rstrip("/")), "cpus": CPUS, "detail": detail}), flush=True)
    spark.stop()


if __name__ == "__main__":
    main()
