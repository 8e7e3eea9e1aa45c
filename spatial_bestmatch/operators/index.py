"""Packed trees: bulk-loaded level by level, as a DataFrame of nodes; the same tree as `tree.PackedTree`."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import PREDICATES, SIDES, Box, box
from ..session import settled
from ..sources.rects import ranked
from .tree import BITS

NODE = ("level", "node_id", "parent_id", *SIDES, "n_entries")


def curve(cx: Column, cy: Column) -> Column:
    """Bits of both cell numbers in turn, from the lowest, those of y first."""
    out = F.lit(0).cast("long")
    for k in range(BITS):
        for a, c in enumerate((cy, cx)):
            out = out + F.shiftleft(F.shiftright(c, k).bitwiseAND(F.lit(1)), 2 * k + a)
    return out


def along_curve(rects: DataFrame) -> DataFrame:
    """rects with `at`, the place along the curve of centres: places are dealt out range by range, no window spans the set."""
    x, y = F.col("xl") + F.col("xu"), F.col("yl") + F.col("yu")
    ends = rects.agg(F.min(x).alias("x0"), F.max(x).alias("x1"), F.min(y).alias("y0"), F.max(y).alias("y1"))
    cell = lambda c, a: F.floor((c - F.col(f"{a}0")) / F.when(F.col(f"{a}1") > F.col(f"{a}0"), F.col(f"{a}1") - F.col(f"{a}0")).otherwise(1.0) * (2**BITS - 1)).cast("long")
    keyed = rects.crossJoin(F.broadcast(ends)).withColumn("curve", curve(cell(x, "x"), cell(y, "y"))).drop("x0", "x1", "y0", "y1")  # one row
    return ranked(keyed, [], ["curve", "obj_id"], "at").drop("curve")


def build_tree(rects: DataFrame, fanout: int = 64) -> DataFrame:
    """Nodes of one dataset's tree, its objects at level 0: (level, node_id, parent_id, sides, n_entries). A node's parent is its
    own number along the curve over the fanout, so each level is one aggregation of the level below."""
    entries = settled(along_curve(rects).select("at", F.col("obj_id").alias("id"), *SIDES, F.lit(1).alias("n")))
    n, level, out = entries.count(), 0, None
    while True:
        top = n <= 1 and level > 0
        parent = F.lit(-1).cast("long") if top else F.floor(F.col("at") / fanout)
        own = entries.select(F.lit(level).alias("level"), F.col("id").alias("node_id"), parent.alias("parent_id"), *SIDES, F.col("n").cast("int").alias("n_entries"))
        out = own if out is None else out.unionByName(own)
        if top or not n:
            return out
        entries = settled(entries.groupBy(F.floor(F.col("at") / fanout).alias("at")).agg(F.min("xl").alias("xl"), F.min("yl").alias("yl"), F.max("xu").alias("xu"), F.max("yu").alias("yu"), F.count("*").alias("n")).withColumn("id", F.col("at")))
        n, level = -(-n // fanout), level + 1


def window_walk(nodes: DataFrame, window: tuple[float, float, float, float], pred: str = "overlap") -> DataFrame:
    """Ids of objects that meet the window, from the root down: a semi-join for each level."""
    p, w = PREDICATES[pred], Box(*(F.lit(float(x)) for x in window))
    top = nodes.agg(F.max("level")).first()[0]
    if top is None:
        return nodes.select(F.col("node_id").alias("obj_id")).limit(0)
    open_ids = nodes.filter((F.col("level") == top) & p.may_hold(box(), w)).select("node_id")
    for level in range(top - 1, -1, -1):
        test = p.holds(box(), w) if level == 0 else p.may_hold(box(), w)
        open_ids = nodes.filter((F.col("level") == level) & test).join(open_ids.select(F.col("node_id").alias("parent_id")), "parent_id", "left_semi").select("node_id")
    return open_ids.select(F.col("node_id").alias("obj_id"))
