"""Rectangles on disk: one folder for each dataset and coarse tile, ordered by a Z key so that row groups can be skipped."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TILES = 8


def spread_bits(c: Column) -> Column:
    """The low 16 bits of a BIGINT with a gap after each."""
    for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
        c = c.bitwiseOR(F.shiftleft(c, shift)).bitwiseAND(F.lit(mask))
    return c


def z_key(x: Column, y: Column) -> Column:
    """Interleaved cell numbers of a point in the unit square."""
    at = lambda c: F.greatest(F.lit(0), F.least(F.lit(65535), F.floor(c * 65536))).cast("long")
    return spread_bits(at(x)).bitwiseOR(F.shiftleft(spread_bits(at(y)), 1))


def write_tiled(rects: DataFrame, path: str, tiles: int = TILES) -> None:
    cx, cy = (F.col("xl") + F.col("xu")) / 2, (F.col("yl") + F.col("yu")) / 2
    at = lambda c: F.greatest(F.lit(0), F.least(F.lit(tiles - 1), F.floor(c * tiles)))
    tiled = rects.withColumn("tile", (at(cx) * tiles + at(cy)).cast("int")).withColumn("z", z_key(cx, cy))
    tiled.repartition("dataset", "tile").sortWithinPartitions("dataset", "tile", "z").drop("z").write.partitionBy("dataset", "tile").parquet(path)


def read_tiled(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def tile_table(spark: SparkSession, path: str) -> DataFrame:
    """(dataset, tile, n, sides): the top level of the index, a row for each tile."""
    return read_tiled(spark, path).groupBy("dataset", "tile").agg(F.count("*").alias("n"), F.min("xl").alias("xl"), F.min("yl").alias("yl"), F.max("xu").alias("xu"), F.max("yu").alias("yu"))


def write_bucketed(pairs: DataFrame, name: str, buckets: int, *keys: str) -> None:
    """Overlap lists as a bucketed table, so probes join without moving them."""
    pairs.write.bucketBy(buckets, *keys).sortBy(*keys).mode("overwrite").saveAsTable(name)
