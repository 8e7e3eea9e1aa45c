"""Shapes of plans, and checks of inputs."""

import pytest
from pyspark.sql import functions as F

from spatial_bestmatch.catalog.common import Uniform
from spatial_bestmatch.operators import exact, joins, probe, search, state
from spatial_bestmatch.query import chain
from spatial_bestmatch.session import table
from spatial_bestmatch.sources import rects as R

from .conftest import SF


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_grid_joins_have_no_nested_loop(spark):
    u = Uniform("orders", 2)
    r = u.rects(spark, SF)
    text = plan(joins.spatial_join(r.filter("dataset = 0"), r.filter("dataset = 1"), u.cell(spark, SF)))
    assert "NestedLoop" not in text and "Cartesian" not in text
    seeds = state.random_seeds(spark, r, chain(2), 8)
    assert "NestedLoop" not in plan(probe.best_values(seeds, r, chain(2), u.cell(spark, SF)))


def test_scan_reads_only_what_is_asked(spark):
    text = plan(R.uniform(table(spark, SF, "orders"), "o_orderkey", 2, 1500, 0.1))
    assert "ReadSchema: struct<o_orderkey:bigint>" in text


def test_invalid_rectangles_are_refused(spark):
    bad = R.from_rows(spark, [(0, 1, 0.0, 0.0, 1.0, 1.0), (0, 2, 2.0, 0.0, 1.0, 1.0)])
    with pytest.raises(ValueError):
        R.validated(bad)
    nan = R.from_rows(spark, [(0, 1, 0.0, float("nan"), 1.0, 1.0)])
    assert not R.validity(nan).first()["valid"]


def test_large_sets_are_not_sent_out(spark):
    r = Uniform("orders", 2).rects(spark, SF)
    with pytest.raises(ValueError):
        search.collected(r, chain(2), limit=100)
    with pytest.raises(ValueError):
        search.collected(r, chain(3))


def test_statistics_follow_the_formula(spark):
    u = Uniform("orders", 2, solutions=400.0)
    r = u.rects(spark, SF)
    n = joins.spatial_join(r.filter("dataset = 0"), r.filter("dataset = 1"), u.cell(spark, SF)).count()
    assert 0.7 * 400 <= n <= 1.3 * 400


def test_left_out_subpackage(tmp_path):
    """A copy without the subpackage and the pipeline still lists its other queries."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    home = Path(__file__).parents[1]
    shutil.copytree(home / "spatial_bestmatch", tmp_path / "spatial_bestmatch", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(home / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'ils_run' in q and not any(n.startswith('op4_') for n in q); assert set(e.oracle_sql()) <= set(q)"
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
    assert done.returncode == 0, done.stderr[-800:]


def test_windows_are_broadcast_only_if_few(spark, monkeypatch):
    u = Uniform("orders", 2)
    r, seeds = u.rects(spark, SF), None
    seeds = search.settled(state.random_seeds(spark, r, chain(2), 64))
    assert "BroadcastHashJoin" in plan(probe.best_values(seeds, r, chain(2), u.cell(spark, SF)))
    monkeypatch.setattr(probe, "BROADCAST_WINDOWS", 100)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "BroadcastHashJoin" not in plan(probe.best_values(seeds, r, chain(2), u.cell(spark, SF)))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_a_long_chain_has_a_short_plan(spark):
    u = Uniform("part", 12)
    found = exact.acyclic_optimum(u.rects(spark, SF), chain(12), u.cell(spark, SF))
    assert len(plan(found)) < 20_000 and 0 <= found.first()["cost"] <= 11


def test_identical_and_degenerate_rectangles(spark):
    rows = [(0, k, 0.2, 0.2, 0.3, 0.3) for k in range(3)] + [(1, k, 0.3, 0.3, 0.3, 0.3) for k in range(2)]
    r = R.from_rows(spark, rows)
    pairs = joins.spatial_join(r.filter("dataset = 0"), r.filter("dataset = 1"), 0.1)
    assert pairs.count() == 6  # touching points count, each pair once
    assert joins.spatial_join(r.filter("dataset = 5"), r, 0.1).count() == 0
    assert r.filter(F.col("dataset") == 1).count() == 2
