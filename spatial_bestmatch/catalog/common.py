"""Fixtures that queries and their SQL share."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import SCALE, draw_sql
from ..functions.predicates import SIDES
from ..operators.joins import directed
from ..plans.estimate import density_for, extent_for
from ..query import QueryGraph
from ..session import table
from ..sources import rects as R

KEYS = {"region": "r_regionkey", "nation": "n_nationkey", "supplier": "s_suppkey", "customer": "c_custkey", "part": "p_partkey", "orders": "o_orderkey"}
OVERLAP = "{a}.xl <= {b}.xu AND {b}.xl <= {a}.xu AND {a}.yl <= {b}.yu AND {b}.yl <= {a}.yu"


@dataclass(frozen=True)
class Uniform:
    """n salts of a whole table's keys, at the density that expects so many exact solutions of a chain or clique of `of`
    variables (n by default)."""

    table: str
    n: int
    kind: str = "chain"
    solutions: float = 1.0
    of: int = 0

    @property
    def variables(self) -> int:
        return self.of or self.n

    def size(self, spark: SparkSession, sf_dir: str) -> int:
        return table(spark, sf_dir, self.table).count()

    def density(self, size: int) -> float:
        return density_for(self.kind, self.variables, size, self.solutions)

    def rects(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        size = self.size(spark, sf_dir)
        return R.uniform(table(spark, sf_dir, self.table), KEYS[self.table], self.n, size, self.density(size))

    def centres(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """The rectangles without their extent: the same for any shape and number of solutions."""
        return R.uniform(table(spark, sf_dir, self.table), KEYS[self.table], self.n, self.size(spark, sf_dir), 0.0)

    def half(self, size: int) -> float:
        """By how much each side of a rectangle lies outside its centre."""
        return extent_for(self.density(size), size) / 2

    def cell(self, spark: SparkSession, sf_dir: str) -> float:
        size = self.size(spark, sf_dir)
        return max(2 * extent_for(self.density(size), size), (4 / size) ** 0.5)

    @property
    def density_sql(self) -> str:
        k, s = self.variables, float(self.solutions)
        return f"pow({s!r} / (nn * {float(k * k)!r}), {1 / (k - 1)!r})" if self.kind == "clique" else f"0.25 * pow({s!r} / nn, {1 / (k - 1)!r})"

    @property
    def cte(self) -> str:
        """`ext` (nn, d, r) and `rects`."""
        key = KEYS[self.table]
        x, y = (f"{draw_sql('g.dataset', f't.{key}', digits_from=1 + 7 * a)} / {float(SCALE)!r}" for a in (0, 1))
        return (
            f"cnt AS (SELECT count(*) AS nn FROM {self.table}), dens AS (SELECT nn, {self.density_sql} AS d FROM cnt), ext AS (SELECT nn, d, sqrt(d / nn) AS r FROM dens), "
            f"rects AS (SELECT CAST(g.dataset AS INTEGER) AS dataset, CAST(t.{key} AS BIGINT) AS obj_id, CAST(t.{key} AS BIGINT) AS pos, {x} - r / 2 AS xl, {y} - r / 2 AS yl, {x} + r / 2 AS xu, {y} + r / 2 AS yu "
            f"FROM {self.table} t, ext, (SELECT unnest(range(0, {self.n})) AS dataset) g)"
        )


def rounded(df: DataFrame, *names: str, digits: int = 6) -> DataFrame:
    return df.withColumns({n: F.round(F.col(n), digits) for n in names})


def rounded_sql(alias: str = "", names: tuple[str, ...] = SIDES, digits: int = 6) -> str:
    p = f"{alias}." if alias else ""
    return ", ".join(f"round({p}{n}, {digits}) AS {n}" for n in names)


def seeds_sql(q: QueryGraph, m: int, seed: int = 0) -> str:
    """CTE `s0`: (sol_id, var, obj_id, sides) of m random solutions; equal dataset sizes."""
    pos = f"{draw_sql(str(seed), '0', chr(39) + 'seed' + chr(39), 'm.sol_id', 'v.var')} % (SELECT nn FROM cnt)"
    pairs = ", ".join(f"({v}, {q.dataset(v)})" for v in range(1, q.n + 1))
    return f"s0 AS (SELECT m.sol_id, v.var, r.obj_id, r.xl, r.yl, r.xu, r.yu FROM (SELECT unnest(range(0, {m})) AS sol_id) m, (VALUES {pairs}) v(var, dataset) JOIN rects r ON r.dataset = v.dataset AND r.pos = {pos})"


def edges_sql(q: QueryGraph) -> str:
    """CTEs `edges` and `dirs` (v, u, dataset of v)."""
    e = ", ".join(f"({x.i}, {x.j})" for x in q.edges)
    d = ", ".join(f"({v}, {x.other(v)}, {q.dataset(v)})" for x in q.edges for v in (x.i, x.j))
    return f"edges AS (SELECT * FROM (VALUES {e}) t(i, j)), dirs AS (SELECT * FROM (VALUES {d}) t(v, u, dataset))"


def conflicts_sql(state: str, out: str) -> str:
    """CTEs `{out}_t` (edge tests) and `{out}` (sol_id, var, sat, vio)."""
    return (
        f"{out}_t AS (SELECT a.sol_id, e.i, e.j, ({OVERLAP.format(a='a', b='b')}) AS ok FROM edges e JOIN {state} a ON a.var = e.i JOIN {state} b ON b.var = e.j AND b.sol_id = a.sol_id), "
        f"{out} AS (SELECT sol_id, var, CAST(sum(CASE WHEN ok THEN 1 ELSE 0 END) AS INTEGER) AS sat, CAST(sum(CASE WHEN ok THEN 0 ELSE 1 END) AS INTEGER) AS vio FROM (SELECT sol_id, i AS var, ok FROM {out}_t UNION ALL SELECT sol_id, j, ok FROM {out}_t) GROUP BY sol_id, var)"
    )


def candidates_sql(state: str, out: str) -> str:
    """CTE (sol_id, var, obj_id, sides, n): objects that meet windows, with how many."""
    return f"{out} AS (SELECT w.sol_id, d.v AS var, r.obj_id, r.xl, r.yl, r.xu, r.yu, CAST(count(*) AS INTEGER) AS n FROM dirs d JOIN {state} w ON w.var = d.u JOIN rects r ON r.dataset = d.dataset AND {OVERLAP.format(a='r', b='w')} GROUP BY ALL)"


def step_sql(before: str, after: str, fallback: bool = True) -> str:
    """One bulk local-search move."""
    c, k = f"{after}_c", f"{after}_k"
    order = "vio DESC, sat, var"
    only = "" if fallback else f" JOIN (SELECT sol_id, var FROM {c} QUALIFY row_number() OVER (PARTITION BY sol_id ORDER BY {order}) = 1) f USING (sol_id, var)"
    return (
        f"{conflicts_sql(before, c)}, {candidates_sql(before, k)}, "
        f"{after}_b AS (SELECT * FROM {k} QUALIFY row_number() OVER (PARTITION BY sol_id, var ORDER BY n DESC, obj_id) = 1), "
        f"{after}_p AS (SELECT b.*, c.sat, c.vio FROM {after}_b b JOIN {c} c USING (sol_id, var){only} WHERE c.vio > 0 AND b.n > c.sat QUALIFY row_number() OVER (PARTITION BY b.sol_id ORDER BY c.vio DESC, c.sat, b.var) = 1), "
        f"{after} AS (SELECT s.sol_id, s.var, coalesce(p.obj_id, s.obj_id) AS obj_id, coalesce(p.xl, s.xl) AS xl, coalesce(p.yl, s.yl) AS yl, coalesce(p.xu, s.xu) AS xu, coalesce(p.yu, s.yu) AS yu FROM {before} s LEFT JOIN {after}_p p ON p.sol_id = s.sol_id AND p.var = s.var)"
    )


def tuples_sql(q: QueryGraph) -> str:
    """Exact tuples of an overlap query over `rects`."""
    order = [1]
    while len(order) < q.n:
        order.append(next(v for v in range(1, q.n + 1) if v not in order and any(e.other(v) in order for e in q.incident(v))))
    text = f"(SELECT * FROM rects WHERE dataset = {q.dataset(order[0])}) t{order[0]}"
    for k, v in enumerate(order[1:], 1):
        tests = [OVERLAP.format(a=f"t{v}", b=f"t{e.other(v)}") for e in q.incident(v) if e.other(v) in order[:k]]
        if q.distinct_objects:
            tests += [f"t{v}.obj_id <> t{u}.obj_id" for u in order[:k] if q.dataset(u) == q.dataset(v)]
        text += f" JOIN (SELECT * FROM rects WHERE dataset = {q.dataset(v)}) t{v} ON {' AND '.join(tests)}"
    return f"SELECT {', '.join(f't{v}.obj_id AS v{v}' for v in range(1, q.n + 1))} FROM {text}"


def cost_sql(q: QueryGraph, alias: str = "t") -> str:
    return " + ".join(f"CASE WHEN {OVERLAP.format(a=f'{alias}{e.i}', b=f'{alias}{e.j}')} THEN 0 ELSE 1 END" for e in q.edges)


def brute_sql(q: QueryGraph) -> str:
    """(cost, tuples) over all tuples of small `rects`."""
    src = ", ".join(f"(SELECT * FROM rects WHERE dataset = {q.dataset(v)}) t{v}" for v in range(1, q.n + 1))
    return f"SELECT CAST({cost_sql(q)} AS INTEGER) AS cost, count(*) AS tuples FROM {src} GROUP BY 1"


def facts(spark: SparkSession, **checks: bool) -> DataFrame:
    return spark.createDataFrame([(k, bool(v)) for k, v in checks.items()], "fact string, holds boolean")


def facts_sql(*names: str) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"('{n}', true)" for n in names) + ") t(fact, holds)"


def inverse(q: QueryGraph) -> list[tuple[int, int, str]]:
    return [(v, e.other(v), directed(e, v)[0]) for e in q.edges for v in (e.i, e.j)]
