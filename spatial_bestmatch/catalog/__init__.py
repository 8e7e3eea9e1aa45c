"""Registered queries, each beside the SQL that gives the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


def collect() -> tuple[dict[str, Query], dict[str, str]]:
    from . import geometry, searches, streams, surface, workloads

    queries: dict[str, Query] = {}
    oracle: dict[str, str] = {}
    for module in (geometry, searches, workloads, surface, streams):
        queries |= module.QUERIES
        oracle |= module.ORACLE_SQL
    return queries, oracle
