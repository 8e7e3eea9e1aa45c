"""Spatial joins: grid equi-joins with a residual test, exact multiway joins, semi and anti forms.

A bare overlap condition would be planned as a nested loop. Both sides are therefore listed under every grid cell that they
touch and joined on the cell; a pair is kept only in the cell of its reference point, so it comes out once.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import PREDICATES, SIDES, Box, box, kd_overlap_count
from ..plans.estimate import DatasetStats, pair_selectivity
from ..query import Edge, QueryGraph

#: Rows of a side up to which a nested loop goes by broadcast, for predicates that no grid serves.
NESTED_LIMIT = 50_000
#: Boxes of a cell that one task compares with as many others, about.
BLOCK = 1 << 14


def cell_size(stats: Sequence[DatasetStats], rows_per_cell: float = 4.0) -> float:
    """Wide enough that most rectangles touch few cells, and that a cell holds some rows."""
    widest = max(max(s.ext_x, s.ext_y) for s in stats)
    return max(2 * widest, math.sqrt(rows_per_cell / max(1, max(s.n_objects for s in stats))), 1e-9)


def on_grid(df: DataFrame, cell: float, sides: Box | None = None, reach: Column | float = 0.0) -> DataFrame:
    """df with columns cx, cy: a row for each cell that the (widened) rectangle touches."""
    b = sides or box()
    at = lambda c: F.floor(c / F.lit(cell)).cast("int")
    wide = df.withColumn("cx", F.explode(F.sequence(at(b.xl - reach), at(b.xu + reach))))
    return wide.withColumn("cy", F.explode(F.sequence(at(b.yl - reach), at(b.yu + reach))))


def reference_cell(a: Box, b: Box, cell: float, reach: Column | float = 0.0) -> Column:
    """True in the cell of the lower left corner of the (widened) intersection."""
    at = lambda x, y: F.floor(F.greatest(x - reach, y) / F.lit(cell)).cast("int")
    return (F.col("cx") == at(a.xl, b.xl)) & (F.col("cy") == at(a.yl, b.yl))


def _sided(df: DataFrame, prefix: str) -> DataFrame:
    return df.select(F.col("obj_id").alias(f"{prefix}id"), *[F.col(s).alias(prefix + s) for s in SIDES])


def spatial_join(a: DataFrame, b: DataFrame, cell: float, pred: str = "overlap", params: dict[str, float] | None = None, strategy: str = "grid") -> DataFrame:
    """All pairs (a_id, b_id, sides of both) of rectangles for which `a pred b` holds."""
    p = PREDICATES[pred]
    left, right = _sided(a, "a_"), _sided(b, "b_")
    holds = p.holds(box("a_"), box("b_"), params)
    if strategy == "broadcast" or not p.local:
        if right.limit(NESTED_LIMIT + 1).count() > NESTED_LIMIT:
            parts = 4 * left.sparkSession.sparkContext.defaultParallelism
            return left.repartition(parts).join(right.hint("shuffle_replicate_nl"), holds)  # parts against parts, none of them on every executor
        return left.join(F.broadcast(right), holds)
    reach = p.reach(params)
    ga, gb = on_grid(left, cell, box("a_"), reach), on_grid(right, cell, box("b_"))
    # Never by broadcast: Spark judges a side by its table, and listing it by cell can make it many times larger.
    return ga.join(gb.hint("merge"), ["cx", "cy"]).filter(reference_cell(box("a_"), box("b_"), cell, reach) & holds).drop("cx", "cy")


def kd_counts(listed: DataFrame, k: int, cell: float) -> DataFrame:
    """(n): numbers that add up to the pairs a.obj_id < b.obj_id of boxes that overlap on all k axes. `listed` has obj_id, lo, hi, the sides
    of the first two axes and the cells of `on_grid`; a pair counts in its reference cell. A cell's boxes are dealt out in blocks by id, and
    every two blocks meet in a task that makes no rows of them. A side that is null bounds nothing."""
    at = lambda c: F.floor(F.col(c) / F.lit(cell)).cast("int")
    rows = listed.select("cx", "cy", "obj_id", "lo", "hi", (F.col("cx") == at("xl")).alias("in_x"), (F.col("cy") == at("yl")).alias("in_y"))
    blocks = listed.groupBy("cx", "cy").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    dealt = rows.join(blocks.hint("merge"), ["cx", "cy"]).withColumn("block", F.pmod(F.xxhash64("obj_id"), "blocks").cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("cx", "cy", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "obj_id", "lo", "hi", "in_x", "in_y")
    parts = max(int(listed.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * listed.sparkSession.sparkContext.defaultParallelism)

    def sides(column: pa.ChunkedArray, unbounded: float) -> np.ndarray:
        held = column.combine_chunks()
        if held.null_count == 0 and held.flatten().null_count == 0 and (np.diff(held.offsets.to_numpy()) == k).all():
            return held.flatten().to_numpy().reshape(-1, k)
        return np.array([[unbounded if x is None else x for x in [*(row or []), *[None] * k][:k]] for row in held.to_pylist()], float).reshape(-1, k)

    def count(key: tuple, t: pa.Table) -> pa.Table:
        ids, block, in_x, in_y = (t.column(c).to_numpy() for c in ("obj_id", "block", "in_x", "in_y"))
        lo, hi = sides(t.column("lo"), -np.inf), sides(t.column("hi"), np.nan)  # nothing is above NaN
        i, j = key[2].as_py(), key[3].as_py()
        a, b = (rows[np.argsort(ids[rows], kind="stable")] for rows in (np.flatnonzero(block == i), np.flatnonzero(block == j)))
        # Ids are dealt to blocks, so boxes of two blocks differ in them; in a block the greater ids follow.
        first = np.searchsorted(ids[b], ids[a], "right") if i == j else np.zeros(len(a), int)
        # The reference cell is the one where the greater of both lower sides lies.
        masks = {(x, y): None if x and y else (in_x[b] | x) & (in_y[b] | y) for x in (False, True) for y in (False, True)}
        among = ((f, masks[x, y]) for f, x, y in zip(first.tolist(), in_x[a].tolist(), in_y[a].tolist(), strict=True))
        return pa.table({"n": pa.array([kd_overlap_count((lo[a], hi[a]), (lo[b], hi[b]), among)], pa.int64())})

    # Into a stated number of parts: few rows are much work here.
    return dealt.repartition(parts, "cx", "cy", "i", "j").groupBy("cx", "cy", "i", "j").applyInArrow(count, "n long").filter("n > 0")


def partner_ids(a: DataFrame, b: DataFrame, cell: float) -> DataFrame:
    return spatial_join(a, b, cell).select(F.col("a_id").alias("obj_id")).distinct()


def spatial_semi(a: DataFrame, b: DataFrame, cell: float) -> DataFrame:
    """Objects of a with a partner in b."""
    return a.join(partner_ids(a, b, cell), "obj_id", "left_semi")


def spatial_anti(a: DataFrame, b: DataFrame, cell: float) -> DataFrame:
    """Objects of a without a partner in b."""
    return a.join(partner_ids(a, b, cell), "obj_id", "left_anti")


def spatial_left_outer(a: DataFrame, b: DataFrame, cell: float) -> DataFrame:
    """(obj_id, b_id): b_id null for objects without a partner."""
    pairs = spatial_join(a, b, cell).select(F.col("a_id").alias("obj_id"), "b_id")
    return a.select("obj_id").join(pairs, "obj_id", "left")


def join_order(q: QueryGraph, stats: Sequence[DatasetStats] | None = None) -> list[int]:
    """Variables so that each has an edge to earlier ones where the graph allows, the smallest expected step first."""
    by = {s.dataset: s for s in stats or ()}

    def growth(v: int, bound: set[int]) -> float:
        out = float(by[q.dataset(v)].n_objects) if by else 1e6
        for e in q.incident(v):
            if e.other(v) in bound:
                out *= pair_selectivity(by[q.dataset(v)], by[q.dataset(e.other(v))]) if by else 1e-4
        return out

    order = [min(range(1, q.n + 1), key=lambda v: (-len(q.incident(v)), v))]
    while len(order) < q.n:
        bound = set(order)
        rest = [v for v in range(1, q.n + 1) if v not in bound]
        near = [v for v in rest if any(e.other(v) in bound for e in q.incident(v))] or rest
        order.append(min(near, key=lambda v: (growth(v, bound), v)))
    return order


def directed(e: Edge, v: int) -> tuple[str, dict[str, float]]:
    """The edge's predicate read as `v pred other`."""
    return (e.pred if e.i == v else PREDICATES[e.pred].inverse), dict(e.params)


def multiway_join(rects: DataFrame, q: QueryGraph, cell: float, stats: Sequence[DatasetStats] | None = None) -> DataFrame:
    """All tuples that satisfy every edge: columns v1..vn with object ids. Overlap cliques carry the running intersection, in
    which every further member must lie in part; other graphs join over one edge and test the rest."""
    order = join_order(q, stats)
    whole = q.is_clique and q.n > 2 and all(e.pred == "overlap" for e in q.edges)
    first = order[0]

    def of(v: int) -> DataFrame:
        return rects.filter(F.col("dataset") == q.dataset(v)).select(F.col("obj_id").alias(f"v{v}"), *[F.col(s).alias(f"v{v}_{s}") for s in SIDES])

    done = of(first)
    if whole:
        done = done.select("*", *[F.col(f"v{first}_{s}").alias(f"i_{s}") for s in SIDES])
    for k, v in enumerate(order[1:], 1):
        bound, new = order[:k], box(f"v{v}_")
        links = [e for e in q.edges if v in (e.i, e.j) and e.other(v) in bound]
        right = of(v)
        if whole:
            shared = box("i_")
            j = on_grid(done, cell, shared).join(on_grid(right, cell, new), ["cx", "cy"]).filter(reference_cell(shared, new, cell) & PREDICATES["overlap"].holds(shared, new)).drop("cx", "cy")
            j = j.withColumns({"i_xl": F.greatest("i_xl", f"v{v}_xl"), "i_yl": F.greatest("i_yl", f"v{v}_yl"), "i_xu": F.least("i_xu", f"v{v}_xu"), "i_yu": F.least("i_yu", f"v{v}_yu")})
        else:
            local = next((e for e in links if PREDICATES[e.pred].local), None)
            if local is not None:
                u = box(f"v{local.other(v)}_")
                pred, params = directed(local, v)
                reach = PREDICATES[pred].reach(params)
                # Tuples share objects: each object meets the new set once, and tuples join its pairs, so as many rows arise as come out.
                left, via = done, [f"v{local.other(v)}", *[f"v{local.other(v)}_{s}" for s in SIDES]]
                if k > 1:
                    left = of(local.other(v)).distinct()
                j = on_grid(left, cell, u, reach).join(on_grid(right, cell, new).hint("merge"), ["cx", "cy"]).filter(reference_cell(u, new, cell, reach)).drop("cx", "cy")
                if k > 1:
                    pairs = j.filter(PREDICATES[pred].holds(new, u, params)).withColumnsRenamed({c: f"of_{c}" for c in via})
                    same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"of_{c}")) for c in via])
                    # Into a stated number of parts: small ones would be put together, and what they give is many times larger.
                    parts = max(int(rects.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * rects.sparkSession.sparkContext.defaultParallelism)
                    done, pairs = done.withColumn("__u", F.xxhash64(*via)), pairs.withColumn("__of", F.xxhash64(*[f"of_{c}" for c in via]))
                    j = done.repartition(parts, "__u").join(pairs.repartition(parts, "__of").hint("merge"), (F.col("__u") == F.col("__of")) & same).drop("__u", "__of", *[f"of_{c}" for c in via])
            else:
                if right.limit(NESTED_LIMIT + 1).count() > NESTED_LIMIT:
                    raise ValueError(f"variable {v} has no local edge to earlier ones and too many objects for a nested loop")
                j = done.crossJoin(F.broadcast(right))  # of a checked size
            for e in links:
                if e is local and k > 1:
                    continue
                pred, params = directed(e, v)
                j = j.filter(PREDICATES[pred].holds(new, box(f"v{e.other(v)}_"), params))
        if q.distinct_objects:
            for u in bound:
                if q.dataset(u) == q.dataset(v):
                    j = j.filter(F.col(f"v{u}") != F.col(f"v{v}"))
        done = j
    return done.select(*[f"v{v}" for v in range(1, q.n + 1)])


def interval_join(a: DataFrame, b: DataFrame, key: str, start: str, end: str, bucket: int) -> DataFrame:
    """a rows whose [start, end] meets b's, for equal `key`; numbers only. Buckets bound what a key has to compare."""
    at = lambda c: F.floor(c / bucket).cast("long")
    wide = lambda d: d.withColumn("bucket", F.explode(F.sequence(at(F.col(start)), at(F.col(end)))))
    x = wide(a).select(*[F.col(c).alias(f"a_{c}") for c in a.columns], "bucket")
    y = wide(b).select(*[F.col(c).alias(f"b_{c}") for c in b.columns], "bucket")
    meet = (F.col(f"a_{start}") <= F.col(f"b_{end}")) & (F.col(f"b_{start}") <= F.col(f"a_{end}"))
    once = F.col("bucket") == at(F.greatest(F.col(f"a_{start}"), F.col(f"b_{start}")))
    return x.join(y, (F.col(f"a_{key}") == F.col(f"b_{key}")) & (x["bucket"] == y["bucket"])).drop(y["bucket"]).filter(meet & once).drop("bucket")


def as_of_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left rows with the right value of the latest right row at or before them, per key: a union and one running window, no pairs."""
    from pyspark.sql.window import Window

    both = left.select(*left.columns, F.lit(None).cast(right.schema[value].dataType).alias("__value"), F.lit(1).alias("__left")).unionByName(
        right.select(F.col(key), F.col(at), F.col(value).alias("__value"), F.lit(0).alias("__left")), allowMissingColumns=True
    )
    w = Window.partitionBy(key).orderBy(at, "__left").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(f"last_{value}", F.last("__value", ignorenulls=True).over(w)).filter("__left = 1").drop("__value", "__left")
