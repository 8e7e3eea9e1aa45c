"""Packed trees as arrays, for the searches inside a task.

Objects lie along a space-filling curve, and every `fanout` of them, and of the nodes of each level, share a parent, so a
node's entries need no pointers. `operators.index` builds the same tree as a DataFrame. A walk for the best value visits
entries by how many windows they meet, most first, and leaves out what cannot beat the best object so far; of equally good
objects it finds the one of least position, for which nodes keep the least position under them.
"""

from __future__ import annotations

from collections.abc import Callable, Collection

import numpy as np

from ..functions.predicates import Predicate, of_array

FANOUT, BITS = 8, 16
Window = tuple[float, float, float, float]


def interleaved(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Bits of y at even places, of x at odd ones."""
    out = np.zeros(len(x), np.int64)
    for k in range(BITS):
        out |= (y >> k & 1) << 2 * k | (x >> k & 1) << 2 * k + 1
    return out


def curve_order(rects: np.ndarray) -> np.ndarray:
    """Positions of the rectangles by their centres along the curve, equal ones by position."""
    if not len(rects):
        return np.zeros(0, np.int64)
    both = []
    for a in (0, 1):
        c = rects[:, a] + rects[:, a + 2]
        low, wide = c.min(), c.max() - c.min()
        both.append(np.floor((c - low) / (wide if wide > 0 else 1.0) * (2**BITS - 1)).astype(np.int64))
    return np.argsort(interleaved(*both), kind="stable")


class PackedTree:
    """`order` lays the objects out as given in place of along the curve."""

    def __init__(self, rects: np.ndarray, fanout: int = FANOUT, order: np.ndarray | None = None):
        self.fanout = fanout
        self.object = curve_order(rects) if order is None else order
        entries, least = rects[self.object].reshape(-1, 4), self.object
        self.levels, self.least = [], []
        while True:
            self.levels.append(np.ascontiguousarray(entries, float))
            self.least.append(least)
            if len(entries) <= fanout:
                break
            first = np.arange(0, len(entries), fanout)
            entries = np.hstack([np.minimum.reduceat(entries[:, :2], first, axis=0), np.maximum.reduceat(entries[:, 2:], first, axis=0)])
            least = np.minimum.reduceat(least, first)
        self.flat = [memoryview(x.reshape(-1)) for x in self.levels]
        self.low = [memoryview(np.ascontiguousarray(x, np.int64)) for x in self.least]

    @property
    def height(self) -> int:
        return len(self.levels)

    def best_one(self, windows: list[Window], more_than: float = 0.0, taken: Collection[int] = (), penalty: Callable[[int], float] | None = None) -> tuple[int, float, int, int]:
        """(object or -1, its worth, nodes visited, nodes left out) for one set of windows to overlap: conditions met less
        the penalty, above `more_than`."""
        fanout, flat, low = self.fanout, self.flat, self.low
        best, most, visited, pruned = -1, float(more_than), 0, 0

        def visit(level: int, first: int, last: int) -> None:
            nonlocal best, most, visited, pruned
            visited += 1
            x, own, found = flat[level][4 * first : 4 * last].tolist(), low[level], []
            for k in range(last - first):
                xl, yl, xu, yu = x[4 * k : 4 * k + 4]
                met = 0
                for a, b, c, d in windows:
                    if xl <= c and a <= xu and yl <= d and b <= yu:
                        met += 1
                if met:
                    found.append((-met, first + k))
            found.sort()
            for met, at in found:
                if -met < most or (-met == most and not -1 < own[at] < best):
                    pruned += level > 0
                elif level:
                    visit(level - 1, at * fanout, min(at * fanout + fanout, len(low[level - 1])))
                elif own[at] not in taken:
                    worth = -met - penalty(own[at]) if penalty else -met
                    if worth > most or (worth == most and own[at] < best):
                        best, most = own[at], worth

        top = self.height - 1
        visit(top, 0, len(low[top]))
        return best, most, visited, pruned

    def near_one(self, window: Window) -> list[int]:
        """Objects that overlap the window."""
        a, b, c, d = window
        out, todo = [], [(self.height - 1, 0, len(self.low[-1]))]
        while todo:
            level, first, last = todo.pop()
            x = self.flat[level][4 * first : 4 * last].tolist()
            for k in range(last - first):
                xl, yl, xu, yu = x[4 * k : 4 * k + 4]
                if xl <= c and a <= xu and yl <= d and b <= yu:
                    at = first + k
                    if level:
                        todo.append((level - 1, at * self.fanout, min(at * self.fanout + self.fanout, len(self.low[level - 1]))))
                    else:
                        out.append(self.low[0][at])
        return out

    def _children(self, level: int, row: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        first = at * self.fanout
        n = np.minimum(self.fanout, len(self.levels[level - 1]) - first)
        return np.repeat(row, n), np.repeat(first, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)

    def meeting(self, w: np.ndarray, p: Predicate, params: dict[str, float]) -> tuple[np.ndarray, np.ndarray]:
        """(window, object) of all pairs with `object p window`, level by level."""
        n = len(self.levels[-1])
        row, at = np.repeat(np.arange(len(w)), n), np.tile(np.arange(n), len(w))
        for level in range(self.height - 1, -1, -1):
            test = p.may_hold if level else p.holds
            ok = test(of_array(self.levels[level][at]), of_array(w[row]), params)
            row, at = row[ok], at[ok]
            if level:
                row, at = self._children(level, row, at)
        return row, self.object[at]

    def best(self, windows: list[tuple[Predicate, dict[str, float], np.ndarray]], more_than: np.ndarray | None = None, worth: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None, allowed: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None, rng: np.random.Generator | None = None) -> tuple[np.ndarray, np.ndarray, int, int]:
        """(object or -1, its worth, nodes visited, nodes left out) for each row of the windows, all rows in step. Each round
        opens, for every row, the nodes that meet most windows among its open entries; a row ends when the top entries are
        objects alone. Of equal ones the least position or, with `rng`, any. worth(row, object) is taken off the conditions
        met, allowed(row, object) rules objects out, and only what exceeds `more_than` counts."""
        m = len(windows[0][2]) if windows else 0
        best, top, visited, pruned = np.full(m, -1), np.full(m, -np.inf), 0, 0
        floor = np.full(m, -np.inf) if more_than is None else more_than

        def opened(level: int, row: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, ...]:
            met = np.zeros(len(at), np.int64)
            entries = of_array(self.levels[level][at])
            for p, params, w in windows:
                met += (p.may_hold if level else p.holds)(entries, of_array(w[row]), params)
            keep = met > 0
            if level == 0 and allowed is not None:
                keep &= allowed(row, self.object[at])
            row, at, up = row[keep], at[keep], met[keep].astype(float)
            if level == 0 and worth is not None:
                up -= worth(row, self.object[at])
            keep = up > floor[row]
            if level:
                nonlocal pruned
                pruned += int((~keep).sum())
            return row[keep], np.full(int(keep.sum()), level), at[keep], up[keep]

        n = len(self.levels[-1])
        pool = opened(self.height - 1, np.repeat(np.arange(m), n), np.tile(np.arange(n), m))
        while len(pool[0]):
            row, level, at, up = pool
            most = np.full(m, -np.inf)
            np.maximum.at(most, row, up)
            first = up == most[row]
            to_open = first & (level > 0)
            busy = np.zeros(m, bool)
            busy[row[to_open]] = True
            ended = first & ~to_open & ~busy[row]
            r, o = row[ended], self.object[at[ended]]
            if rng is not None:
                mixed = rng.permutation(len(r))
                r, o = r[mixed], o[mixed]
                best[r] = o
            else:
                best[r] = np.iinfo(np.int64).max
                np.minimum.at(best, r, o)
            top[r] = up[ended]
            over = np.isfinite(top)
            pruned += int((over[row] & (level > 0)).sum())
            visited += int(to_open.sum())
            stay = ~to_open & ~over[row]
            parts = [tuple(x[stay] for x in pool)]
            for k in np.unique(level[to_open]):
                own = to_open & (level == k)
                parts.append(opened(int(k) - 1, *self._children(int(k), row[own], at[own])))
            pool = tuple(np.concatenate(x) for x in zip(*parts, strict=True))
        return best, top, visited, pruned
