"""Spatial predicates, as Spark columns, as SQL text and over NumPy arrays.

Each has a leaf test between two objects and a node test that is necessary for any object under the node. `local`
predicates hold only within a bounded reach of the window (0, or `eps`), so a grid can serve them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

SIDES = ("xl", "yl", "xu", "yu")


@dataclass(frozen=True)
class Box:
    """Four sides of any kind that compares: columns, arrays or SQL text."""

    xl: object
    yl: object
    xu: object
    yu: object


def box(prefix: str = "") -> Box:
    return Box(*(F.col(prefix + s) for s in SIDES))


def of_struct(c: Column) -> Box:
    return Box(*(c[s] for s in SIDES))


def of_array(a: np.ndarray) -> Box:
    """Last axis: xl, yl, xu, yu."""
    return Box(a[..., 0], a[..., 1], a[..., 2], a[..., 3])


def _overlap(a, b, p):
    return (a.xl <= b.xu) & (b.xl <= a.xu) & (a.yl <= b.yu) & (b.yl <= a.yu)


def _inside(a, b, p):
    return (a.xl >= b.xl) & (a.xu <= b.xu) & (a.yl >= b.yl) & (a.yu <= b.yu)


def _contains(a, b, p):
    return _inside(b, a, p)


def _northeast(a, b, p):
    return (a.xl >= b.xu) & (a.yl >= b.yu)


def _southwest(a, b, p):
    return _northeast(b, a, p)


def _northwest(a, b, p):
    return (a.xu <= b.xl) & (a.yl >= b.yu)


def _southeast(a, b, p):
    return _northwest(b, a, p)


def _near(a, b, p):
    gap = np.maximum if isinstance(a.xl, np.ndarray) or isinstance(b.xl, np.ndarray) else lambda x, y: F.greatest(x, F.lit(y))
    dx = gap(gap2(a.xl - b.xu, b.xl - a.xu), 0.0)
    dy = gap(gap2(a.yl - b.yu, b.yl - a.yu), 0.0)
    return dx * dx + dy * dy <= p.get("eps", 0.0) ** 2


def gap2(x, y):
    return np.maximum(x, y) if isinstance(x, np.ndarray) else F.greatest(x, y)


def _crosses(a, b, p):
    return _overlap(a, b, p) & ~_inside(a, b, p) & ~_contains(a, b, p)


def _node_northeast(n, w, p):
    return (n.xu >= w.xu) & (n.yu >= w.yu)


def _node_southwest(n, w, p):
    return (n.xl <= w.xl) & (n.yl <= w.yl)


def _node_northwest(n, w, p):
    return (n.xl <= w.xl) & (n.yu >= w.yu)


def _node_southeast(n, w, p):
    return (n.xu >= w.xu) & (n.yl <= w.yl)


@dataclass(frozen=True)
class Predicate:
    name: str
    leaf: Callable
    node: Callable
    local: bool
    inverse: str

    def holds(self, a, b, params: dict[str, float] | None = None):
        return self.leaf(a, b, params or {})

    def may_hold(self, node, window, params: dict[str, float] | None = None):
        return self.node(node, window, params or {})

    def reach(self, params: dict[str, float] | None = None) -> float:
        """By how much a window is widened before the grid looks for candidates."""
        return (params or {}).get("eps", 0.0)


PREDICATES = {
    p.name: p
    for p in (
        Predicate("overlap", _overlap, _overlap, True, "overlap"),
        Predicate("inside", _inside, _overlap, True, "contains"),
        Predicate("contains", _contains, _contains, True, "inside"),
        Predicate("near", _near, _near, True, "near"),
        Predicate("crosses", _crosses, _overlap, True, "crosses"),
        Predicate("northeast", _northeast, _node_northeast, False, "southwest"),
        Predicate("southwest", _southwest, _node_southwest, False, "northeast"),
        Predicate("northwest", _northwest, _node_northwest, False, "southeast"),
        Predicate("southeast", _southeast, _node_southeast, False, "northwest"),
    )
}


Sides = tuple[float, float, float, float]


def holds_one(pred: str, a: Sides, b: Sides, params: dict[str, float] | None = None) -> bool:
    """The leaf test between two rectangles given as plain numbers."""
    apart = (max(a[0] - b[2], b[0] - a[2]), max(a[1] - b[3], b[1] - a[3]))
    within = lambda x, y: x[0] >= y[0] and x[2] <= y[2] and x[1] >= y[1] and x[3] <= y[3]
    if pred == "overlap":
        return apart[0] <= 0 and apart[1] <= 0
    if pred == "near":
        dx, dy = max(apart[0], 0.0), max(apart[1], 0.0)
        return dx * dx + dy * dy <= (params or {}).get("eps", 0.0) ** 2
    if pred == "inside":
        return within(a, b)
    if pred == "contains":
        return within(b, a)
    if pred == "crosses":
        return apart[0] <= 0 and apart[1] <= 0 and not within(a, b) and not within(b, a)
    east, west, north, south = a[0] >= b[2], a[2] <= b[0], a[1] >= b[3], a[3] <= b[1]
    return {"northeast": east and north, "southwest": west and south, "northwest": west and north, "southeast": east and south}[pred]


def kd_overlap(a: Column, b: Column, lo: str = "lo", hi: str = "hi") -> Column:
    """Closed overlap of boxes with array sides, on all axes."""
    return F.forall(F.arrays_zip(a[lo].alias("al"), a[hi].alias("ah"), b[lo].alias("bl"), b[hi].alias("bh")), lambda x: (x["al"] <= x["bh"]) & (x["bl"] <= x["ah"]))


def kd_overlap_count(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], among: Iterable[tuple[int, np.ndarray | None]]) -> int:
    """Pairs of `kd_overlap` over NumPy: sides (lo, hi) are rows x axes. Box k of a meets b's rows from among[k][0] on, as far as a mask
    over all of them allows. Sides are compared by their ranks among b's: these are exact, and small."""
    (a_lo, a_hi), (b_lo, b_hi) = a, b
    kind = np.uint16 if len(b_lo) < 1 << 16 else np.uint32
    tests = []
    for axis in range(b_lo.shape[1]):
        low, high = np.sort(b_lo[:, axis]), np.sort(b_hi[:, axis])
        own = np.searchsorted(high, b_hi[:, axis]), np.searchsorted(low, b_lo[:, axis])
        bounds = np.searchsorted(high, a_lo[:, axis]), np.searchsorted(low, a_hi[:, axis], "right")
        tests.append([x.astype(kind) for x in (*own, *bounds)])
    total, met, one = 0, np.empty(len(b_lo), bool), np.empty(len(b_lo), bool)
    for k, (first, mask) in enumerate(among):
        found, test = met[first:], one[first:]
        found[:] = True if mask is None else mask[first:]
        for high, low, least, most in tests:
            found &= np.greater_equal(high[first:], least[k], out=test)
            found &= np.less(low[first:], most[k], out=test)
        total += int(np.count_nonzero(found))
    return total


def sql(pred: str, a: str, b: str, params: dict[str, float] | None = None) -> str:
    """The leaf test between aliases a and b."""
    p = params or {}
    overlap = f"({a}.xl <= {b}.xu AND {b}.xl <= {a}.xu AND {a}.yl <= {b}.yu AND {b}.yl <= {a}.yu)"
    inside = lambda x, y: f"({x}.xl >= {y}.xl AND {x}.xu <= {y}.xu AND {x}.yl >= {y}.yl AND {x}.yu <= {y}.yu)"
    if pred == "overlap":
        return overlap
    if pred == "inside":
        return inside(a, b)
    if pred == "contains":
        return inside(b, a)
    if pred == "crosses":
        return f"({overlap} AND NOT {inside(a, b)} AND NOT {inside(b, a)})"
    if pred == "northeast":
        return f"({a}.xl >= {b}.xu AND {a}.yl >= {b}.yu)"
    if pred == "southwest":
        return f"({b}.xl >= {a}.xu AND {b}.yl >= {a}.yu)"
    if pred == "northwest":
        return f"({a}.xu <= {b}.xl AND {a}.yl >= {b}.yu)"
    if pred == "southeast":
        return f"({b}.xu <= {a}.xl AND {b}.yl >= {a}.yu)"
    if pred == "near":
        d = lambda s, t: f"greatest({a}.{s} - {b}.{t}, {b}.{s} - {a}.{t}, 0.0)"
        return f"({d('xl', 'xu')} * {d('xl', 'xu')} + {d('yl', 'yu')} * {d('yl', 'yu')} <= {p.get('eps', 0.0) ** 2!r})"
    raise KeyError(pred)
