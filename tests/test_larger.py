"""Queries on tables larger than those of the other tests, or shaped so that a limit of an earlier round is passed."""

import duckdb
import pytest

from spatial_bestmatch import catalog
from spatial_bestmatch.session import table

from .conftest import SF
from .test_oracles import rows

QUERIES, ORACLE = catalog.collect()


def keyed(spark, folder, name, key, n):
    """A table of keys 0..n-1 under the name of a given one."""
    path = f"{folder}/{name}.parquet"
    spark.range(n).withColumnRenamed("id", key).write.parquet(path)
    return str(folder)


def both(spark, query, folder, *tables):
    """The rows of a query and of its SQL."""
    con = duckdb.connect()
    for t in tables:
        con.sql(f"create view {t} as select * from '{folder}/{t}.parquet/*.parquet'")
    df = QUERIES[query](spark, folder)
    want = con.sql(ORACLE[query])
    return rows([tuple(r) for r in df.collect()], df.columns), rows(want.fetchall(), want.columns)


def test_self_join_sea_ends_at_the_optimum(spark, tmp_path):
    """Thirty generations alone ended at one violated condition on as many suppliers."""
    got, want = both(spark, "self_join_sea", keyed(spark, tmp_path, "supplier", "s_suppkey", 60_000), "supplier")
    assert got == want


def test_sets_above_the_broadcast_bound_are_searched_from_files(spark, tmp_path, monkeypatch):
    """They were refused. Ids are not dense here, and a dataset is larger than a chunk of the grid's making."""
    import os

    from pyspark.sql import functions as F

    from spatial_bestmatch.operators import search, stored
    from spatial_bestmatch.query import chain
    from spatial_bestmatch.sources import rects as R

    rects = search.settled(R.uniform(spark.range(3000), "id", 4, 3000, 0.2).withColumn("obj_id", F.col("obj_id") * 7 + 3))
    q, budget = chain(4), search.Budget(rounds=8)
    runs = {
        "ils": lambda sent: search.local_search(spark, sent, q, budget, runs=2, seeds=32),
        "gils": lambda sent: search.guided_local_search(spark, sent, q, search.Budget(rounds=40), lam=0.3),
        "ibb": lambda sent: search.branch_and_bound(spark, sent, q, 2),
    }
    told = lambda found: sorted((r["run_id"], r["cost"], str(r["assign"])) for r in found.best.collect())
    want = {k: told(f(search.send(spark, rects, q))) for k, f in runs.items()}
    monkeypatch.setattr(search, "BROADCAST_RECTS", 100)
    monkeypatch.setattr(stored, "CHUNK", 700)
    sent = search.send(spark, rects, q)
    assert isinstance(sent, stored.Stored) and {k: told(f(sent)) for k, f in runs.items()} == want
    arrays = search.collected(rects, q)
    assert all(len(a[0]) == 3000 and (a[0] == sorted(a[0])).all() for a in arrays.values())
    sent.unpersist()
    assert not os.path.exists(stored.on_disk(sent._path))


@pytest.mark.parametrize("query", ["w1_similarity_vs_n_chain", "w1_bounds", "w3_bounds"])
def test_workloads_give_up_their_files_in_a_thread_without_an_active_session(spark, monkeypatch, query):
    """Giving up file-backed sets asked for the thread's active session, and there was none."""
    import os
    from concurrent.futures import ThreadPoolExecutor

    from spatial_bestmatch.operators import search, stored

    monkeypatch.setattr(search, "BROADCAST_RECTS", 500)
    kept = []
    monkeypatch.setattr(search, "store", lambda rects, store=search.store: kept.append(store(rects)) or kept[-1])
    with ThreadPoolExecutor(1) as other:
        got = other.submit(lambda: QUERIES[query](spark, SF).collect()).result()
    assert got and kept and not any(os.path.exists(stored.on_disk(x._path)) for x in kept)


@pytest.mark.parametrize("name", ["best_value_three_ways", "ils_local_maxima"])
def test_scan_probes_have_no_limit(spark, monkeypatch, name):
    """They were refused above NESTED_LIMIT rectangles."""
    from spatial_bestmatch.operators import probe

    monkeypatch.setattr(probe, "NESTED_LIMIT", 10)
    for windows in (probe.BROADCAST_WINDOWS, 10):
        monkeypatch.setattr(probe, "BROADCAST_WINDOWS", windows)
        assert all(r["holds"] for r in QUERIES[name](spark, SF).collect())


@pytest.mark.parametrize("name", ["gils_memory_equiv", "w6_ablation"])
def test_facts_of_searches_hold_on_many_customers(spark, tmp_path, name):
    """One start, and one generation, did not show them on as many."""
    assert all(r["holds"] for r in QUERIES[name](spark, keyed(spark, tmp_path, "customer", "c_custkey", 900_000)).collect())


@pytest.mark.parametrize("name", ["density_table", "fn_json_query_graph", "op_cte_recursive"])
def test_results_follow_a_given_table(spark, tmp_path, name):
    """They made their rows up."""
    spark.range(700).selectExpr("id AS o_orderkey", "id % 90 AS o_custkey").write.parquet(f"{tmp_path}/orders.parquet")
    spark.range(90).selectExpr("id AS c_custkey", "CAST(id % 25 AS INT) AS c_nationkey").write.parquet(f"{tmp_path}/customer.parquet")
    got, want = both(spark, name, str(tmp_path), "orders", "customer")
    assert got == want != rows([tuple(r) for r in QUERIES[name](spark, SF).collect()], QUERIES[name](spark, SF).columns)


def test_directions_join_sets_of_any_size(spark, monkeypatch):
    """The right side was refused above NESTED_LIMIT rows, and no side may be broadcast there."""
    from spatial_bestmatch.operators import joins
    from spatial_bestmatch.sources import rects as R

    r = R.uniform(spark.range(200), "id", 2, 200, 0.1)
    pairs = lambda: joins.spatial_join(r.filter("dataset = 0"), r.filter("dataset = 1"), 0.1, "northeast")
    want = sorted(map(tuple, pairs().collect()))
    monkeypatch.setattr(joins, "NESTED_LIMIT", 10)
    assert sorted(map(tuple, pairs().collect())) == want
    assert "Broadcast" not in pairs()._jdf.queryExecution().toString()


def test_sides_listed_by_cell_are_not_broadcast(spark):
    """A small table's rectangles fill the driver once they are listed under many cells."""
    from spatial_bestmatch.operators import joins
    from spatial_bestmatch.sources import rects as R

    r = R.uniform(table(spark, SF, "part"), "p_partkey", 2, 200, 0.1)
    text = joins.spatial_join(r.filter("dataset = 0"), r.filter("dataset = 1"), 0.1, "near", {"eps": 0.1})._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" not in text
    assert "Broadcast" not in QUERIES["w11_kd_boxes"](spark, SF)._jdf.queryExecution().toString()


def test_an_exact_match_settles_that_the_join_has_one(spark, monkeypatch):
    """The whole join was made to find that it has a row."""
    from spatial_bestmatch.catalog import workloads

    sizes, plain = [], workloads.joins.multiway_join
    monkeypatch.setattr(workloads.joins, "multiway_join", lambda rects, *more: sizes.append(rects.count()) or plain(rects, *more))
    assert all(r["holds"] for r in QUERIES["w9_natural_search"](spark, SF).collect())
    assert len(sizes) == 1 and sizes[0] <= 3


def test_tuples_join_the_pairs_of_their_objects(spark):
    """Tuples met the next set cell by cell. An object may occur twice, and each occurrence counts."""
    from itertools import product

    from spatial_bestmatch.operators import joins
    from spatial_bestmatch.query import Edge, QueryGraph
    from spatial_bestmatch.sources import rects as R

    boxes = [(k % 13, x := (k * 0.37) % 1, y := (k * 0.61) % 1, x + 0.3, y + 0.3) for k in range(15)]
    r = R.from_rows(spark, [(0, *b) for b in boxes + boxes[:2]])
    q = QueryGraph(4, (Edge(1, 2, "near", (("eps", 0.05),)), Edge(2, 3), Edge(1, 4), Edge(3, 4)), (0, 0, 0, 0), True)
    df = joins.multiway_join(r, q, 0.2)
    assert "__u" in df._jdf.queryExecution().toString()
    gap = lambda a, b: max(a[1] - b[3], b[1] - a[3], 0) ** 2 + max(a[2] - b[4], b[2] - a[4], 0) ** 2
    want = []
    for t in product(boxes + boxes[:2], repeat=4):
        if len({b[0] for b in t}) == 4 and gap(t[0], t[1]) <= 0.05**2 and all(gap(t[i], t[j]) == 0 for i, j in ((1, 2), (0, 3), (2, 3))):
            want.append(tuple(b[0] for b in t))
    got = sorted(map(tuple, df.collect()))
    assert got == sorted(want) and len(set(got)) < len(got)


def test_boxes_are_counted_without_a_row_for_each_pair(spark, monkeypatch, tmp_path):
    """Every pair was a row of a join. Ids repeat, arrays are short, sides touch, and blocks are of two boxes."""
    from spatial_bestmatch.operators import joins

    assert not any(x in QUERIES["w11_kd_boxes"](spark, SF)._jdf.queryExecution().toString() for x in ("a_obj_id", "b_obj_id"))
    grid = [((7 * k) % 11, [float((k * m) % 5) / 10 for m in range(1, 9 if k % 6 else 4)]) for k in range(40)]
    spark.createDataFrame(grid, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    for block in (joins.BLOCK, 2):
        monkeypatch.setattr(joins, "BLOCK", block)
        got, want = both(spark, "w11_kd_boxes", str(tmp_path), "embeddings")
        assert got == want and len(got) == 3


def test_heuristics_are_compared_over_whole_populations(spark):
    """Ten rounds of 256 solutions were all that similarity against time and against expected solutions rested on."""
    from spatial_bestmatch.catalog import workloads
    from spatial_bestmatch.catalog.common import Uniform
    from spatial_bestmatch.operators import search
    from spatial_bestmatch.plans import estimate as E
    from spatial_bestmatch.query import clique

    sets, q = Uniform("customer", 6, "clique", 1e-6), clique(6)
    size = sets.size(spark, SF)
    population = E.default_params(E.problem_bits([size] * 6)).population
    best = {name: f.best.collect() for name, f in workloads.compared_in_full(spark, search.send(spark, sets.rects(spark, SF), q), q, size)}
    assert population > 4000 and all(r["cost"] > 0 for rows in best.values() for r in rows)
    assert all(r["maxima"] >= population for r in best["ils"]) and all(r["probes"] >= population for r in best["sea"])
    assert all("compared_in_full" in QUERIES[name].__code__.co_names for name in ("w2_similarity_vs_time", "w3_similarity_vs_sol"))


def test_widened_sets_are_the_sets_of_their_table(spark, monkeypatch):
    """All sets of w3_similarity_vs_sol were drawn, sorted and dealt out anew for each case."""
    import os

    import numpy as np

    from spatial_bestmatch.catalog.common import Uniform
    from spatial_bestmatch.operators import search, stored
    from spatial_bestmatch.query import clique

    for limit in (search.BROADCAST_RECTS, 100):
        monkeypatch.setattr(search, "BROADCAST_RECTS", limit)
        monkeypatch.setattr(stored, "CHUNK", 700)
        sets, q = Uniform("orders", 3, "clique", 10.0), clique(3)
        want, centres = search.send(spark, sets.rects(spark, SF), q), search.send(spark, sets.centres(spark, SF), q)
        got = search.send_widened(spark, centres, sets.half(sets.size(spark, SF)))
        assert type(got) is type(want) and got.value.keys() == want.value.keys()
        assert all(np.array_equal(got.value[d][k], want.value[d][k]) for d in want.value for k in (0, 1))
        if limit == 100:
            assert all(np.array_equal(getattr(got.value[d][2], name), getattr(want.value[d][2], name)) for d in want.value for name in ("first", "members"))
            centres.unpersist()
            told = [sorted(map(str, search.local_search(spark, s, q, search.Budget(rounds=6), seeds=32).best.select("assign").collect())) for s in (got, want)]
            assert told[0] == told[1]
            for s in (got, want):
                s.unpersist()
            assert not any(os.path.exists(stored.on_disk(s._path)) for s in (got, want, centres))
