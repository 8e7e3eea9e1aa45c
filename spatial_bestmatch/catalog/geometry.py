"""Rectangles, windows, trees, grids, exact joins and estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import predicates as P
from ..functions.predicates import SIDES
from ..operators import index, joins, probe
from ..plans import estimate as E
from ..query import QueryGraph, chain, clique, cycle, star, tree
from ..session import table
from ..sources import rects as R
from .common import OVERLAP, Uniform, facts, facts_sql, rounded, rounded_sql, tuples_sql

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return keep


SETS = Uniform("orders", 3)
PARTS = Uniform("part", 2, solutions=100.0)
ALL = f"dataset, obj_id, pos, {rounded_sql()}"


@register("uniform_rects", f"WITH {SETS.cte} SELECT {ALL} FROM rects")
def uniform_rects(spark: SparkSession, sf: str) -> DataFrame:
    return rounded(SETS.rects(spark, sf), *SIDES)


@register("category_rects", f"SELECT {ALL} FROM ({R.by_category_sql('part', 'p_partkey', 'p_brand', 0.5)})")
def category_rects(spark, sf):
    return rounded(R.by_category(table(spark, sf, "part"), "p_partkey", F.col("p_brand"), 0.5), *SIDES)


for _name in ("orders", "events", "embeddings"):

    def _natural(spark, sf, name=_name):
        return rounded(R.natural(spark, sf, name), *SIDES, digits=9)

    register(f"natural_rects_{_name}", f"SELECT dataset, obj_id, pos, {rounded_sql(digits=9)} FROM ({R.natural_sql(_name)})")(_natural)


@register("natural_rects_lineitem", f"SELECT {rounded_sql(digits=9)} FROM ({R.natural_sql('lineitem')})")
def natural_rects_lineitem(spark, sf):
    return rounded(R.natural(spark, sf, "lineitem").select(*SIDES), *SIDES, digits=9)


@register("kd_rects", "SELECT vec_id AS obj_id, k, round(CAST(embedding[k] AS DOUBLE) - 0.02, 6) AS lo, round(CAST(embedding[k] AS DOUBLE) + 0.02, 6) AS hi FROM embeddings, (SELECT CAST(unnest(range(1, 5)) AS INTEGER) AS k)")
def kd_rects(spark, sf):
    b = R.kd_boxes(table(spark, sf, "embeddings"), 4)
    flat = b.select("obj_id", F.posexplode(F.arrays_zip("lo", "hi")).alias("k", "x"))
    return rounded(flat.select("obj_id", (F.col("k") + 1).alias("k"), F.col("x.lo").alias("lo"), F.col("x.hi").alias("hi")), "lo", "hi")


KD = "CAST(embedding[1] AS DOUBLE) AS v1, CAST(embedding[2] AS DOUBLE) AS v2"


@register("kd_overlap_counts", f"WITH b AS (SELECT vec_id, {KD} FROM embeddings) SELECT a.vec_id AS obj_id, count(*) AS partners FROM b a JOIN b c ON a.v1 - 0.02 <= c.v1 + 0.02 AND c.v1 - 0.02 <= a.v1 + 0.02 AND a.v2 - 0.02 <= c.v2 + 0.02 AND c.v2 - 0.02 <= a.v2 + 0.02 AND a.vec_id <> c.vec_id GROUP BY 1")
def kd_overlap_counts(spark, sf):
    """Boxes of two dimensions by the grid on the first two axes, array test on all."""
    b = R.kd_boxes(table(spark, sf, "embeddings"), 2)
    flat = b.select("obj_id", *[F.get(c, F.lit(k)).alias(n) for n, c, k in (("xl", "lo", 0), ("yl", "lo", 1), ("xu", "hi", 0), ("yu", "hi", 1))])
    pairs = joins.spatial_join(flat, flat, 0.08).filter(F.col("a_id") != F.col("b_id"))
    return pairs.groupBy(F.col("a_id").alias("obj_id")).agg(F.count("*").alias("partners"))


@register("normalise_rects", f"WITH r AS ({R.natural_sql('orders')}), b AS (SELECT min(xl) x0, min(yl) y0, max(xu) x1, max(yu) y1 FROM r) SELECT obj_id, round((xl - x0) / (x1 - x0), 6) AS xl, round((yl - y0) / (y1 - y0), 6) AS yl, round((xu - x0) / (x1 - x0), 6) AS xu, round((yu - y0) / (y1 - y0), 6) AS yu FROM r, b")
def normalise_rects(spark, sf):
    return rounded(R.normalised(R.natural(spark, sf, "orders")).select("obj_id", *SIDES), *SIDES)


@register("rescale_density", f"WITH r AS ({R.natural_sql('orders')}), a AS (SELECT sqrt(0.5 / sum((xu - xl) * (yu - yl))) / 2 AS f FROM r) SELECT obj_id, round((xl + xu) / 2 - (xu - xl) * f, 6) AS xl, round((yl + yu) / 2 - (yu - yl) * f, 6) AS yl, round((xl + xu) / 2 + (xu - xl) * f, 6) AS xu, round((yl + yu) / 2 + (yu - yl) * f, 6) AS yu FROM r, a")
def rescale_density(spark, sf):
    return rounded(R.rescaled(R.natural(spark, sf, "orders"), 0.5).select("obj_id", *SIDES), *SIDES)


@register("planted_rects", f"WITH {SETS.cte} SELECT dataset, obj_id, round((xl + xu) / 2, 6) AS cx, round((yl + yu) / 2, 6) AS cy FROM (SELECT dataset, obj_id, CASE WHEN obj_id = 0 THEN 0.5 - (xu - xl) / 2 ELSE xl END AS xl, CASE WHEN obj_id = 0 THEN 0.5 - (yu - yl) / 2 ELSE yl END AS yl, CASE WHEN obj_id = 0 THEN 0.5 + (xu - xl) / 2 ELSE xu END AS xu, CASE WHEN obj_id = 0 THEN 0.5 + (yu - yl) / 2 ELSE yu END AS yu FROM rects)")
def planted_rects(spark, sf):
    p = R.planted(SETS.rects(spark, sf))
    return p.select("dataset", "obj_id", F.round((F.col("xl") + F.col("xu")) / 2, 6).alias("cx"), F.round((F.col("yl") + F.col("yu")) / 2, 6).alias("cy"))


@register("dense_pos", "SELECT dataset, obj_id, pos FROM (" + R.by_category_sql("orders", "o_orderkey", "o_orderpriority", 0.5) + ")")
def dense_pos(spark, sf):
    return R.dense_pos(R.by_category(table(spark, sf, "orders"), "o_orderkey", F.col("o_orderpriority"), 0.5)).select("dataset", "obj_id", "pos")


_STATS = "count(*) AS n_objects, round(avg(xu - xl), 6) AS ext_x, round(avg(yu - yl), 6) AS ext_y, round(sum((xu - xl) * (yu - yl)), 4) AS density"
_NAMED = [("orders", 0), ("events", 1), ("embeddings", 2)]


@register("dataset_stats", "SELECT dataset, " + _STATS + " FROM (" + " UNION ALL ".join(R.natural_sql(n, d) for n, d in _NAMED) + ") GROUP BY dataset")
def dataset_stats(spark, sf):
    every = R.natural(spark, sf, "orders", 0).unionByName(R.natural(spark, sf, "events", 1)).unionByName(R.natural(spark, sf, "embeddings", 2))
    s = R.dataset_stats(every)
    return rounded(rounded(s, "ext_x", "ext_y"), "density", digits=4)


@register("validate_rects", "SELECT dataset, count(*) AS n_objects, bool_and(xl <= xu AND yl <= yu) AS valid FROM (" + " UNION ALL ".join(R.natural_sql(n, d) for n, d in _NAMED) + ") GROUP BY dataset")
def validate_rects(spark, sf):
    return R.validity(R.natural(spark, sf, "orders", 0).unionByName(R.natural(spark, sf, "events", 1)).unionByName(R.natural(spark, sf, "embeddings", 2)))


WINDOW = (0.3, 0.3, 0.7, 0.6)
_WIN = "(SELECT 0.3 AS xl, 0.3 AS yl, 0.7 AS xu, 0.6 AS yu)"
for _pred, _params in (("overlap", {}), ("inside", {}), ("contains", {}), ("northeast", {}), ("southwest", {}), ("northwest", {}), ("southeast", {}), ("near", {"eps": 0.05}), ("crosses", {})):

    def _window(spark, sf, pred=_pred, params=_params):
        return probe.window_query(SETS.rects(spark, sf), WINDOW, pred, params).select("dataset", "obj_id")

    register("window_query_static" if _pred == "overlap" else f"window_query_{_pred}", f"WITH {SETS.cte} SELECT a.dataset, a.obj_id FROM rects a, {_WIN} w WHERE {P.sql(_pred, 'a', 'w', _params)}")(_window)


@register("tree_invariants", facts_sql("children inside parents", "counts add up", "one root", "all objects at the leaves"))
def tree_invariants(spark, sf):
    own = PARTS.rects(spark, sf).filter("dataset = 0")
    n = index.build_tree(own, 16).cache()
    top = n.agg(F.max("level")).first()[0]
    parent = n.select(F.col("node_id").alias("parent_id"), (F.col("level") - 1).alias("level"), *[F.col(s).alias(f"p_{s}") for s in SIDES], F.col("n_entries").alias("p_n"))
    j = n.filter(F.col("level") < top).join(parent, ["parent_id", "level"], "left")
    inside = j.agg(F.bool_and(F.coalesce((F.col("xl") >= F.col("p_xl")) & (F.col("yl") >= F.col("p_yl")) & (F.col("xu") <= F.col("p_xu")) & (F.col("yu") <= F.col("p_yu")), F.lit(False)))).first()[0]
    sums = j.groupBy("parent_id", "level").agg(F.count("*").alias("n"), F.first("p_n").alias("p")).agg(F.bool_and(F.col("n") == F.col("p"))).first()[0]
    return facts(spark, **{"children inside parents": inside, "counts add up": sums, "one root": n.filter(F.col("level") == top).count() == 1, "all objects at the leaves": n.filter("level = 0").count() == own.count()})


def _curve_sql(fanout: int) -> str:
    """CTEs up to `placed` (place, sides) of dataset 0 along the curve, and `levels`."""
    cell = lambda a: f"CAST(floor(({a}l + {a}u - (SELECT min({a}l + {a}u) FROM own)) / CASE WHEN (SELECT max({a}l + {a}u) - min({a}l + {a}u) FROM own) > 0 THEN (SELECT max({a}l + {a}u) - min({a}l + {a}u) FROM own) ELSE 1 END * 65535) AS BIGINT)"
    bits = " + ".join(f"((({c} >> {k}) & 1) << {2 * k + a})" for k in range(16) for a, c in enumerate(("cy", "cx")))
    return (
        f"own AS (SELECT * FROM rects WHERE dataset = 0), cells AS (SELECT *, {cell('x')} AS cx, {cell('y')} AS cy FROM own), "
        f"placed AS (SELECT *, row_number() OVER (ORDER BY {bits}, obj_id) - 1 AS place FROM cells), "
        f"levels AS (SELECT CAST(l AS INTEGER) AS level, CAST(pow({fanout}, l) AS BIGINT) AS span, CAST(pow({fanout}, greatest(l - 1, 0)) AS BIGINT) AS below FROM (SELECT unnest(range(0, 9)) AS l) WHERE l <= 1 OR pow({fanout}, l - 1) < (SELECT count(*) FROM own))"
    )


@register(
    "tree_nodes",
    f"WITH {PARTS.cte}, {_curve_sql(16)}, each AS (SELECT *, place // span AS node, CASE WHEN level = 0 THEN obj_id ELSE place // below END AS entry FROM placed, levels) SELECT level, CASE WHEN level = 0 THEN min(obj_id) ELSE node END AS node_id, CASE WHEN level > 0 AND span >= (SELECT count(*) FROM own) THEN -1 ELSE node // 16 END AS parent_id, round(min(xl), 6) AS xl, round(min(yl), 6) AS yl, round(max(xu), 6) AS xu, round(max(yu), 6) AS yu, CAST(count(DISTINCT entry) AS INTEGER) AS n_entries FROM each GROUP BY level, span, node",
)
def tree_nodes(spark, sf):
    return rounded(index.build_tree(PARTS.rects(spark, sf).filter("dataset = 0"), 16), *SIDES)


@register("tree_same_in_task", facts_sql("levels", "nodes"))
def tree_same_in_task(spark, sf):
    """The array tree of the searches has the same nodes as the bulk-loaded one."""
    import numpy as np

    from ..operators import search
    from ..operators.tree import PackedTree

    own = PARTS.rects(spark, sf).filter("dataset = 0")
    data = search.collected(own, QueryGraph(1, ()))
    array = PackedTree(data[0][1], 8)
    rows = index.build_tree(own, 8).filter("level > 0").orderBy("level", "node_id").collect()  # nodes of a small table
    same = True
    for level in range(1, array.height):
        at = np.array([[r[s] for s in SIDES] for r in rows if r["level"] == level])
        same &= at.shape == array.levels[level].shape and bool(np.allclose(at, array.levels[level]))
    return facts(spark, **{"levels": len({r["level"] for r in rows}) in (array.height, array.height - 1), "nodes": same})


@register("tree_window_walk", f"WITH {PARTS.cte} SELECT a.obj_id FROM rects a, {_WIN} w WHERE a.dataset = 0 AND {P.sql('overlap', 'a', 'w')}")
def tree_window_walk(spark, sf):
    return index.window_walk(index.build_tree(PARTS.rects(spark, sf).filter("dataset = 0"), 16).cache(), WINDOW)


@register("grid_cells", f"WITH {SETS.cte} SELECT dataset, obj_id, CAST(cx AS INTEGER) AS cx, CAST(cy AS INTEGER) AS cy FROM (SELECT *, unnest(range(CAST(floor(yl / 0.05) AS BIGINT), CAST(floor(yu / 0.05) AS BIGINT) + 1)) AS cy FROM (SELECT *, unnest(range(CAST(floor(xl / 0.05) AS BIGINT), CAST(floor(xu / 0.05) AS BIGINT) + 1)) AS cx FROM rects))")
def grid_cells(spark, sf):
    return joins.on_grid(SETS.rects(spark, sf), 0.05).select("dataset", "obj_id", "cx", "cy")


def _two(spark, sf, fixture=PARTS):
    r = fixture.rects(spark, sf)
    return r.filter("dataset = 0"), r.filter("dataset = 1"), fixture.cell(spark, sf)


_AB = f"WITH {PARTS.cte}, a AS (SELECT * FROM rects WHERE dataset = 0), b AS (SELECT * FROM rects WHERE dataset = 1) "


@register("pairwise_join", f"{_AB} SELECT a.obj_id AS a_id, b.obj_id AS b_id FROM a JOIN b ON {OVERLAP.format(a='a', b='b')}")
def pairwise_join(spark, sf):
    a, b, cell = _two(spark, sf)
    return joins.spatial_join(a, b, cell).select("a_id", "b_id")


for _pred, _params in (("near", {"eps": 0.01}), ("inside", {}), ("contains", {}), ("crosses", {})):
    _W = "b2 AS (SELECT obj_id, xl - 0.01 AS xl, yl - 0.01 AS yl, xu + 0.01 AS xu, yu + 0.01 AS yu FROM b)"

    def _pair(spark, sf, pred=_pred, params=_params):
        a, b, cell = _two(spark, sf)
        wide = b.select("obj_id", *[(F.col(s) + (-0.01 if s in ("xl", "yl") else 0.01)).alias(s) for s in SIDES])
        cell = max(cell, 0.02)  # windows are as wide, and would be listed under very many of smaller cells
        if pred == "contains":
            return joins.spatial_join(wide, a, cell, pred, params).select(F.col("b_id").alias("a_id"), F.col("a_id").alias("b_id"))
        return joins.spatial_join(a, wide, cell, pred, params).select("a_id", "b_id")

    _test = P.sql("contains", "b2", "a") if _pred == "contains" else P.sql(_pred, "a", "b2", _params)
    register(f"pairwise_join_{_pred}", f"{_AB}, {_W} SELECT a.obj_id AS a_id, b2.obj_id AS b_id FROM a JOIN b2 ON {_test}")(_pair)


SUPPLIERS = Uniform("supplier", 2, solutions=100.0)


@register("pairwise_join_northeast", f"WITH {SUPPLIERS.cte} SELECT a.obj_id AS a_id, b.obj_id AS b_id FROM (SELECT * FROM rects WHERE dataset = 0) a JOIN (SELECT * FROM rects WHERE dataset = 1) b ON {P.sql('northeast', 'a', 'b')}")
def pairwise_join_northeast(spark, sf):
    a, b, cell = _two(spark, sf, SUPPLIERS)
    return joins.spatial_join(a, b, cell, "northeast").select("a_id", "b_id")


@register("spatial_semi", f"{_AB} SELECT obj_id FROM a WHERE EXISTS (SELECT 1 FROM b WHERE {OVERLAP.format(a='a', b='b')})")
def spatial_semi(spark, sf):
    return joins.spatial_semi(*_two(spark, sf)).select("obj_id")


@register("spatial_anti", f"{_AB} SELECT obj_id FROM a WHERE NOT EXISTS (SELECT 1 FROM b WHERE {OVERLAP.format(a='a', b='b')})")
def spatial_anti(spark, sf):
    return joins.spatial_anti(*_two(spark, sf)).select("obj_id")


@register("spatial_left_outer", f"{_AB} SELECT a.obj_id, b.obj_id AS b_id FROM a LEFT JOIN b ON {OVERLAP.format(a='a', b='b')}")
def spatial_left_outer(spark, sf):
    return joins.spatial_left_outer(*_two(spark, sf))


for _name, _q, _kind in (
    ("chain3", chain(3), "chain"),
    ("chain4", chain(4), "chain"),
    ("chain5", chain(5), "chain"),
    ("clique3", clique(3), "clique"),
    ("clique4", clique(4), "clique"),
    ("cycle4", cycle(4), "chain"),
    ("star4", star(4), "chain"),
    ("tree5", tree([1, 1, 2, 2]), "chain"),
):
    _u = Uniform("customer", _q.n, _kind, 100.0)

    def _multi(spark, sf, q=_q, u=_u):
        return joins.multiway_join(u.rects(spark, sf), q, u.cell(spark, sf))

    register(f"multiway_{_name}", f"WITH {_u.cte} {tuples_sql(_q)}")(_multi)

TRIPLES = QueryGraph(3, chain(3).edges, (0, 0, 0), True)


@register("self_join_triples", f"WITH rects AS ({R.natural_sql('events')}) {tuples_sql(TRIPLES)}")
def self_join_triples(spark, sf):
    r = R.natural(spark, sf, "events")
    return joins.multiway_join(r, TRIPLES, 0.005)


# Estimates.

_PAIR = Uniform("part", 2, solutions=100.0)


@register("pair_selectivity", f"WITH {_PAIR.cte} SELECT round(pow(2 * r, 2), 8) AS selectivity, round(nn * nn * pow(2 * r, 2), 4) AS expected_pairs FROM ext")
def pair_selectivity(spark, sf):
    s = R.collected_stats(_PAIR.rects(spark, sf))
    sel = E.pair_selectivity(s[0], s[1])
    return spark.createDataFrame([(round(sel, 8), round(s[0].n_objects * s[1].n_objects * sel, 4))], "selectivity double, expected_pairs double")


@register("estimate_report", f"WITH {_PAIR.cte}, c AS (SELECT count(*) AS actual FROM (SELECT * FROM rects WHERE dataset = 0) a JOIN (SELECT * FROM rects WHERE dataset = 1) b ON {OVERLAP.format(a='a', b='b')}) SELECT actual, round(nn * nn * pow(2 * r, 2), 2) AS expected, actual BETWEEN 0.7 * nn * nn * pow(2 * r, 2) AND 1.3 * nn * nn * pow(2 * r, 2) AS close FROM ext, c")
def estimate_report(spark, sf):
    a, b, cell = _two(spark, sf, _PAIR)
    n = joins.spatial_join(a, b, cell).count()
    u = _PAIR
    size = u.size(spark, sf)
    want = size * size * (2 * E.extent_for(u.density(size), size)) ** 2
    return spark.createDataFrame([(n, round(want, 2), 0.7 * want <= n <= 1.3 * want)], "actual long, expected double, close boolean")


for _kind, _per in (("chain", "nn * pow(4.0, n - 1) * pow(d, n - 1)"), ("clique", "nn * n * n * pow(d, n - 1)")):

    def _expected(spark, sf, kind=_kind):
        size = table(spark, sf, "orders").count()
        rows = [(n, round(E.expected_uniform(kind, n, size, 0.05), 6)) for n in (2, 3, 5, 10, 15)]
        return spark.createDataFrame(rows, "n int, expected double")

    register(f"expected_{_kind}", f"SELECT CAST(n AS INTEGER) AS n, round({_per}, 6) AS expected FROM (SELECT CAST(count(*) AS DOUBLE) AS nn FROM orders), (SELECT 0.05 AS d), (SELECT unnest([2, 3, 5, 10, 15]) AS n)")(_expected)


@register(
    "expected_general_n",
    "WITH k AS (SELECT o_orderpriority AS c, count(*) AS m, dense_rank() OVER (ORDER BY o_orderpriority) AS v FROM orders GROUP BY 1), e AS (SELECT v, m, sqrt(0.02 / m) AS r FROM k) "
    "SELECT round((SELECT exp(sum(ln(m))) FROM e) * (SELECT exp(sum(ln(pow(a.r + b.r, 2)))) FROM e a JOIN e b ON b.v = a.v + 1), 2) AS chain, "
    "round((SELECT exp(sum(ln(m))) FROM e) * pow((SELECT sum(exp((SELECT sum(ln(r)) FROM e) - ln(r))) FROM e), 2), 2) AS clique",
)
def expected_general_n(spark, sf):
    s = R.collected_stats(R.by_category(table(spark, sf, "orders"), "o_orderkey", F.col("o_orderpriority"), 0.02))
    return spark.createDataFrame([(round(E.expected_acyclic(s, chain(5)), 2), round(E.expected_clique(s, clique(5)), 2))], "chain double, clique double")


@register("expected_mixed", "WITH e AS (SELECT count(*) AS m, sqrt(0.05 / count(*)) AS r FROM orders) SELECT round(pow(m, 4) * pow(3 * r * r, 2) * pow(2 * r, 2), 4) AS expected, CAST(NULL AS DOUBLE) AS cycle4 FROM e")
def expected_mixed(spark, sf):
    """A triangle with a tail, and a cycle of four, which the formulae do not cover."""
    size = table(spark, sf, "orders").count()
    r = E.extent_for(0.05, size)
    s = [E.DatasetStats(k, size, r, r, 0.05) for k in range(4)]
    q = QueryGraph(4, clique(3).edges + (chain(4).edges[2],))
    return spark.createDataFrame([(round(E.expected_mixed(s, q), 4), E.expected_mixed(s, cycle(4)))], "expected double, cycle4 double")


@register(
    "density_table",
    "WITH m AS (SELECT CAST(count(DISTINCT o_orderkey) AS DOUBLE) AS m FROM orders) SELECT CAST(n AS INTEGER) AS n, round(0.25 * pow(1.0 / m, 1.0 / (n - 1)), 8) AS chain_density, round(pow(1.0 / (m * n * n), 1.0 / (n - 1)), 8) AS clique_density, round(sqrt(0.25 * pow(1.0 / m, 1.0 / (n - 1)) / m), 8) AS chain_extent FROM m, (SELECT unnest([5, 10, 15, 20, 25]) AS n)",
)
def density_table(spark, sf):
    """For sets of as many objects as there are orders."""
    m = table(spark, sf, "orders").agg(F.countDistinct("o_orderkey")).first()[0]
    rows = [(n, round(E.density_for("chain", n, m), 8), round(E.density_for("clique", n, m), 8), round(E.extent_for(E.density_for("chain", n, m), m), 8)) for n in (5, 10, 15, 20, 25)]
    return spark.createDataFrame(rows, "n int, chain_density double, clique_density double, chain_extent double")


@register("problem_bits", "SELECT round(sum(log2(m)), 6) AS bits FROM (SELECT count(*) AS m FROM part GROUP BY p_brand)")
def problem_bits(spark, sf):
    sizes = table(spark, sf, "part").groupBy("p_brand").agg(F.count("*").alias("m"))
    return sizes.agg(F.round(F.sum(F.log2("m")), 6).alias("bits"))


@register("default_params", "SELECT round(1e-10 * s, 14) AS lam, CAST(greatest(1, round(0.05 * s)) AS INTEGER) AS opponents, CAST(greatest(1, round(10 * s)) AS INTEGER) AS crossover_every, CAST(greatest(1, round(100 * s)) AS INTEGER) AS population FROM (SELECT sum(log2(m)) AS s FROM (SELECT count(*) AS m FROM orders GROUP BY o_orderpriority))")
def default_params(spark, sf):
    sizes = [r["m"] for r in table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count("*").alias("m")).collect()]
    p = E.default_params(E.problem_bits(sizes))
    return spark.createDataFrame([(round(p.lam, 14), p.tournament, p.crossover_every, p.population)], "lam double, opponents int, crossover_every int, population int")


@register("hard_region", "SELECT CAST(n AS INTEGER) AS n, CASE WHEN e < 1 THEN 'over-constrained' WHEN e <= 10 THEN 'hard' ELSE 'under-constrained' END AS region FROM (SELECT n, nn * pow(4.0, n - 1) * pow(0.03, n - 1) AS e FROM (SELECT CAST(count(*) AS DOUBLE) AS nn FROM orders), (SELECT unnest([2, 3, 4, 5, 6, 8, 10]) AS n))")
def hard_region(spark, sf):
    size = table(spark, sf, "orders").count()
    return spark.createDataFrame([(n, E.constrainedness(E.expected_uniform("chain", n, size, 0.03))) for n in (2, 3, 4, 5, 6, 8, 10)], "n int, region string")
