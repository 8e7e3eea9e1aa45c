"""The SQL surface: a predicate function, a table function and a grouped aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


class BestMatches:
    """best_matches(TABLE(rects), query json, seconds): the best tuple found within the time, a row for each variable. One task
    gathers the rows, so more than MOST are refused."""

    MOST = 2_000_000

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.query, self.seconds = "", 1.0

    def eval(self, row, query: str, seconds: float):
        self.query, self.seconds = query, float(seconds)
        if len(self.rows) >= self.MOST:
            raise ValueError(f"best_matches takes {self.MOST} rectangles at most; use the search functions")
        self.rows.append((row["dataset"], row["obj_id"], row["xl"], row["yl"], row["xu"], row["yu"]))

    def terminate(self):
        import numpy as np

        from ..operators import task
        from ..query import QueryGraph

        if not self.rows:
            return
        q = QueryGraph.from_json(self.query)
        data = {}
        for d in {r[0] for r in self.rows}:
            own = sorted(r for r in self.rows if r[0] == d)
            data[d] = (np.array([r[1] for r in own]), np.array([r[2:] for r in own], float))
        p = task.Problem(data, q)
        t = task.local_search(p, task.Budget(seconds=self.seconds), seeds=64)
        for v in range(q.n):
            yield v + 1, int(p.ids[v][t.best[v]]), t.similarity


def register_sql(spark: SparkSession) -> None:
    spark.udtf.register("best_matches", F.udtf(BestMatches, returnType="var int, obj_id long, similarity double"))
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION boxes_overlap(axl DOUBLE, ayl DOUBLE, axu DOUBLE, ayu DOUBLE, bxl DOUBLE, byl DOUBLE, bxu DOUBLE, byu DOUBLE) RETURNS BOOLEAN "
        "RETURN axl <= bxu AND bxl <= axu AND ayl <= byu AND byl <= ayu"
    )


def _greatest(x: pd.Series) -> float:
    return float(x.max())


def best_of(column: str) -> Column:
    """Grouped aggregate in Arrow batches: the greatest value."""
    return F.pandas_udf(_greatest, "double")(column)
