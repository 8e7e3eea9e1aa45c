"""Rectangles derived from the given tables, and their checks and statistics.

Common schema: dataset INT, obj_id BIGINT, pos BIGINT (dense rank in the dataset), xl, yl, xu, yu DOUBLE.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..functions.draws import SCALE, draw, draw_sql
from ..plans.estimate import DatasetStats, extent_for
from ..session import table

SCHEMA = "dataset int, obj_id long, pos long, xl double, yl double, xu double, yu double"
COLUMNS = ("dataset", "obj_id", "pos", "xl", "yl", "xu", "yu")


def uniform(keys: DataFrame, key: str, n_datasets: int, n_objects: int, density: float, first_salt: int = 0) -> DataFrame:
    """n datasets of uniform squares, one for each salt, over keys 0..n_objects-1 of a table."""
    r = extent_for(density, n_objects)
    base = keys.filter(F.col(key) < n_objects).select(F.col(key).cast("long").alias("obj_id"))
    df = base.withColumn("dataset", F.explode(F.sequence(F.lit(first_salt), F.lit(first_salt + n_datasets - 1)))).withColumn("dataset", F.col("dataset").cast("int"))
    x, y = (draw(F.col("dataset"), F.col("obj_id"), digits_from=1 + 7 * a) / F.lit(float(SCALE)) for a in (0, 1))
    return df.select("dataset", "obj_id", F.col("obj_id").alias("pos"), (x - r / 2).alias("xl"), (y - r / 2).alias("yl"), (x + r / 2).alias("xu"), (y + r / 2).alias("yu"))


def uniform_sql(table_name: str, key: str, n_datasets: int, n_objects: int, density: float, first_salt: int = 0) -> str:
    r = extent_for(density, n_objects)
    x, y = (f"{draw_sql('d.dataset', f't.{key}', digits_from=1 + 7 * a)} / {float(SCALE)!r}" for a in (0, 1))
    return (
        f"SELECT CAST(d.dataset AS INTEGER) AS dataset, CAST(t.{key} AS BIGINT) AS obj_id, CAST(t.{key} AS BIGINT) AS pos, {x} - {r / 2!r} AS xl, {y} - {r / 2!r} AS yl, {x} + {r / 2!r} AS xu, {y} + {r / 2!r} AS yu "
        f"FROM {table_name} t, (SELECT unnest(range({first_salt}, {first_salt + n_datasets})) AS dataset) d WHERE t.{key} < {n_objects}"
    )


def by_category(df: DataFrame, key: str, category: Column, density: float) -> DataFrame:
    """One dataset for each value of a category, in sorted order; squares from the key under salt 0; pos is the rank by key.
    The extent gives each dataset the density asked for, whatever its size."""
    own = df.select(F.col(key).cast("long").alias("obj_id"), category.cast("string").alias("category"))
    names = own.groupBy("category").agg(F.count("*").alias("n"))
    numbered = names.withColumn("dataset", (F.row_number().over(Window.orderBy("category")) - 1).cast("int"))  # a row for each category
    own = own.join(F.broadcast(numbered), "category")
    own = ranked(own.drop("category"), ["dataset"], ["obj_id"], "pos")
    x, y = (draw(0, F.col("obj_id"), digits_from=1 + 7 * a) / F.lit(float(SCALE)) for a in (0, 1))
    half = F.sqrt(F.lit(density) / F.col("n")) / 2
    return own.select("dataset", "obj_id", "pos", (x - half).alias("xl"), (y - half).alias("yl"), (x + half).alias("xu"), (y + half).alias("yu"))


def by_category_sql(table_name: str, key: str, category: str, density: float) -> str:
    x, y = (f"{draw_sql('0', 'obj_id', digits_from=1 + 7 * a)} / {float(SCALE)!r}" for a in (0, 1))
    half = f"sqrt({density!r} / n) / 2"
    return (
        f"SELECT dataset, obj_id, CAST(row_number() OVER (PARTITION BY dataset ORDER BY obj_id) - 1 AS BIGINT) AS pos, {x} - {half} AS xl, {y} - {half} AS yl, {x} + {half} AS xu, {y} + {half} AS yu "
        f"FROM (SELECT CAST({key} AS BIGINT) AS obj_id, CAST(dense_rank() OVER (ORDER BY CAST({category} AS VARCHAR)) - 1 AS INTEGER) AS dataset, count(*) OVER (PARTITION BY CAST({category} AS VARCHAR)) AS n FROM {table_name})"
    )


DAY = 86_400_000_000


def days(c: Column) -> Column:
    """Days since 1970 of a timestamp without zone, with microseconds."""
    return F.unix_micros(c.cast("timestamp")) / F.lit(float(DAY))


NATURAL = {
    "orders": dict(key="o_orderkey", x=lambda: days(F.col("o_orderdate")), w=lambda: 1 + F.pmod(F.col("o_custkey"), F.lit(30)), xs=2500.0, y=lambda: F.col("o_totalprice"), h=lambda: F.col("o_totalprice") * 0.05, ys=525000.0),
    "lineitem": dict(key=None, x=lambda: days(F.col("l_shipdate")), w=lambda: F.col("l_quantity"), xs=2600.0, y=lambda: F.col("l_extendedprice") * (1 - F.col("l_discount")), h=lambda: F.col("l_extendedprice") * (F.col("l_discount") + F.col("l_tax")), ys=115000.0),
    "events": dict(key="event_id", x=lambda: days(F.col("ts")), w=lambda: F.col("value") / 1440.0, xs=30.0, y=lambda: F.col("user_id").cast("double"), h=lambda: F.lit(1.0), ys=1000.0),
    "embeddings": dict(key="vec_id", x=lambda: F.get("embedding", F.lit(0)).cast("double") - 0.02, w=lambda: F.lit(0.04), xs=1.0, y=lambda: F.get("embedding", F.lit(1)).cast("double") - 0.02, h=lambda: F.lit(0.04), ys=1.0),
}
_EPOCH = "epoch_us({}) / 86400000000.0"
NATURAL_SQL = {
    "orders": ("o_orderkey", _EPOCH.format("o_orderdate"), "(1 + o_custkey % 30)", 2500.0, "o_totalprice", "o_totalprice * 0.05", 525000.0),
    "events": ("event_id", _EPOCH.format("ts"), "value / 1440.0", 30.0, "CAST(user_id AS DOUBLE)", "1.0", 1000.0),
    "embeddings": ("vec_id", "CAST(embedding[1] AS DOUBLE) - 0.02", "0.04", 1.0, "CAST(embedding[2] AS DOUBLE) - 0.02", "0.04", 1.0),
    "lineitem": (None, _EPOCH.format("l_shipdate"), "l_quantity", 2600.0, "l_extendedprice * (1 - l_discount)", "l_extendedprice * (l_discount + l_tax)", 115000.0),
}


def natural(spark: SparkSession, sf_dir: str, name: str, dataset: int = 0) -> DataFrame:
    """Time by amount rectangles of a table's own columns (embeddings: two coordinates, widened). `lineitem` has no unique
    key: its id comes from a hash of the row's columns."""
    f = NATURAL[name]
    df = table(spark, sf_dir, name)
    key = F.col(f["key"]).cast("long") if f["key"] else F.xxhash64(*df.columns)
    xl, yl = f["x"]() / F.lit(f["xs"]), f["y"]() / F.lit(f["ys"])
    return df.select(F.lit(dataset).cast("int").alias("dataset"), key.alias("obj_id"), key.alias("pos"), xl.alias("xl"), yl.alias("yl"), (xl + f["w"]() / F.lit(f["xs"])).alias("xu"), (yl + f["h"]() / F.lit(f["ys"])).alias("yu"))


def natural_sql(name: str, dataset: int = 0) -> str:
    key, x, w, xs, y, h, ys = NATURAL_SQL[name]
    own = f"CAST({key} AS BIGINT)" if key else "CAST(0 AS BIGINT)"
    return f"SELECT CAST({dataset} AS INTEGER) AS dataset, {own} AS obj_id, {own} AS pos, ({x}) / {xs!r} AS xl, ({y}) / {ys!r} AS yl, ({x}) / {xs!r} + ({w}) / {xs!r} AS xu, ({y}) / {ys!r} + ({h}) / {ys!r} AS yu FROM {name}"


def kd_boxes(embeddings: DataFrame, k: int, half: float = 0.02) -> DataFrame:
    """(obj_id, lo, hi): boxes about the first k coordinates."""
    first = F.transform(F.slice("embedding", 1, k), lambda x: x.cast("double"))
    return embeddings.select(F.col("vec_id").cast("long").alias("obj_id"), F.transform(first, lambda x: x - half).alias("lo"), F.transform(first, lambda x: x + half).alias("hi"))


def normalised(rects: DataFrame) -> DataFrame:
    """Scaled by the scalar bounds of all rectangles to the unit workspace."""
    b = rects.agg(F.min("xl").alias("x0"), F.min("yl").alias("y0"), F.max("xu").alias("x1"), F.max("yu").alias("y1"))
    j = rects.crossJoin(F.broadcast(b))  # one row
    sx, sy = F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")
    return j.select("dataset", "obj_id", "pos", ((F.col("xl") - F.col("x0")) / sx).alias("xl"), ((F.col("yl") - F.col("y0")) / sy).alias("yl"), ((F.col("xu") - F.col("x0")) / sx).alias("xu"), ((F.col("yu") - F.col("y0")) / sy).alias("yu"))


def rescaled(rects: DataFrame, density: float) -> DataFrame:
    """Extents multiplied about the centres so that each dataset has the density."""
    now = rects.groupBy("dataset").agg(F.sum((F.col("xu") - F.col("xl")) * (F.col("yu") - F.col("yl"))).alias("area"))
    f = F.sqrt(F.lit(density) / F.col("area")) / 2
    cx, cy = (F.col("xl") + F.col("xu")) / 2, (F.col("yl") + F.col("yu")) / 2
    w, h = (F.col("xu") - F.col("xl")) * f, (F.col("yu") - F.col("yl")) * f
    return rects.join(F.broadcast(now), "dataset").select("dataset", "obj_id", "pos", (cx - w).alias("xl"), (cy - h).alias("yl"), (cx + w).alias("xu"), (cy + h).alias("yu"))


def planted(rects: DataFrame, obj_id: int = 0, x: float = 0.5, y: float = 0.5) -> DataFrame:
    """Object `obj_id` of each dataset is moved onto one centre, so they form an exact tuple."""
    own = F.col("obj_id") == obj_id
    w, h = (F.col("xu") - F.col("xl")) / 2, (F.col("yu") - F.col("yl")) / 2
    put = lambda at, half, side, old: F.when(own, at + side * half).otherwise(F.col(old)).alias(old)
    return rects.select("dataset", "obj_id", "pos", put(x, w, -1, "xl"), put(y, h, -1, "yl"), put(x, w, 1, "xu"), put(y, h, 1, "yu"))


def ranked(df: DataFrame, within: list[str], by: list[str], name: str) -> DataFrame:
    """df with `name`, the rank from 0 by the columns `by` within groups, without a window over a whole group: range partitions
    are counted, the counts (a row for each group and partition) give offsets, and ranks run inside a partition."""
    spread = _settled(df.repartitionByRange(*within, *by).withColumn("part", F.spark_partition_id()))
    counts = spread.groupBy(*within, "part").agg(F.count("*").alias("n"))
    before = Window.partitionBy(*within).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = counts.withColumn("offset", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    inside = F.row_number().over(Window.partitionBy(*within, "part").orderBy(*by)) - 1
    return spread.withColumn("inside", inside).join(F.broadcast(offsets), [*within, "part"]).withColumn(name, (F.col("inside") + F.col("offset")).cast("long")).drop("inside", "offset", "part")


def dense_pos(rects: DataFrame) -> DataFrame:
    """pos as the rank of obj_id within its dataset."""
    return ranked(rects.drop("pos"), ["dataset"], ["obj_id"], "pos").select(*COLUMNS)


def _settled(df: DataFrame) -> DataFrame:
    from ..session import settled

    return settled(df)


def validity(rects: DataFrame) -> DataFrame:
    """Per dataset: rows, and whether all sides are there, finite and in order."""
    fine = F.lit(True)
    for s in ("xl", "yl", "xu", "yu"):
        fine = fine & F.col(s).isNotNull() & ~F.isnan(s) & (F.abs(F.col(s)) < float("inf"))
    fine = F.coalesce(fine & (F.col("xl") <= F.col("xu")) & (F.col("yl") <= F.col("yu")), F.lit(False))
    return rects.groupBy("dataset").agg(F.count("*").alias("n_objects"), F.bool_and(fine).alias("valid"))


def validated(rects: DataFrame) -> DataFrame:
    """The same rectangles; raises if a side is missing, not finite or out of order."""
    bad = validity(rects).filter(~F.col("valid")).limit(1).collect()
    if bad:
        raise ValueError(f"dataset {bad[0]['dataset']} has invalid rectangles")
    return rects


def dataset_stats(rects: DataFrame) -> DataFrame:
    """A row for each dataset: objects, mean extents, density."""
    w, h = F.col("xu") - F.col("xl"), F.col("yu") - F.col("yl")
    return rects.groupBy("dataset").agg(F.count("*").alias("n_objects"), F.avg(w).alias("ext_x"), F.avg(h).alias("ext_y"), F.sum(w * h).alias("density"))


def collected_stats(rects: DataFrame) -> list[DatasetStats]:
    return [DatasetStats(r["dataset"], r["n_objects"], r["ext_x"], r["ext_y"], r["density"]) for r in dataset_stats(rects).orderBy("dataset").collect()]


def from_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """(dataset, obj_id, xl, yl, xu, yu) tuples, for small fixtures."""
    at: dict[int, int] = {}
    full = []
    for d, o, *sides in rows:
        full.append((d, o, at.get(d, 0), *map(float, sides)))
        at[d] = at.get(d, 0) + 1
    return spark.createDataFrame(full, T._parse_datatype_string(SCHEMA))
