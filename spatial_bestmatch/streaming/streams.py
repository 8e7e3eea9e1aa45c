"""Structured Streaming around the methods: windows over event boxes, joins with static windows, an anytime best answer."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..session import scratch_path, table


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files, with `ts` as the watermark column."""
    schema = table(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir) if not _is_folder(spark, sf_dir) else spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet")
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "30 days")


def _is_folder(spark: SparkSession, sf_dir: str) -> bool:
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()


def run_available(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything that is there now, to Parquet in the shared folder, and read back. In complete and update mode the last
    batch of a key counts, so a batch number is kept."""
    spark = stream.sparkSession
    out, state = scratch_path(spark, "stream"), scratch_path(spark, "state")
    schema = stream.schema

    def keep(batch: DataFrame, number: int) -> None:
        if mode == "complete":
            batch.write.mode("overwrite").parquet(out)
        else:
            batch.withColumn("batch", F.lit(number)).write.mode("append").parquet(out)

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    full = schema if mode == "complete" else schema.simpleString()[7:-1] + ",batch:int"
    return spark.read.schema(full).parquet(out) if mode == "complete" else spark.read.parquet(out)


def tumbling(events: DataFrame, length: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", length), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(events: DataFrame, length: str = "2 days", slide: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", length, slide)).agg(F.count("*").alias("n"))


def session_boxes(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Time by value box of each user's sessions."""
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"), F.min("ts").alias("xl"), F.max("ts").alias("xu"), F.min("value").alias("yl"), F.max("value").alias("yu"))


def in_static_windows(events: DataFrame, windows: DataFrame) -> DataFrame:
    """Events inside given (w, x0, x1, y0, y1) boxes; the windows are few and broadcast."""
    x = F.unix_micros("ts") / F.lit(86_400_000_000.0)
    return events.withColumn("x", x).join(F.broadcast(windows), F.col("x").between(F.col("x0"), F.col("x1")) & F.col("value").between(F.col("y0"), F.col("y1"))).select("w", "event_id")


def interval_pairs(events: DataFrame, first: str, second: str, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: an event of one type and a later one of another type of the same user."""
    a = events.filter(F.col("event_type") == first).select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts"))
    b = events.filter(F.col("event_type") == second).select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts"))
    return a.join(b, (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {within}"))).select("a_id", "b_id")


def deduplicated(events: DataFrame, *keys: str) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(list(keys)).select(*keys)


def best_so_far(results: DataFrame) -> DataFrame:
    """(query, best, seen): the best similarity of each query's results so far, kept in state and given out when it rises."""

    def keep(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best, seen = state.get if state.exists else (-1.0, 0)
        before = best
        for pdf in batches:
            seen += len(pdf)
            best = max(best, float(pdf["similarity"].max()))
        state.update((best, seen))
        if best > before:
            yield pd.DataFrame({"query": [key[0]], "best": [best], "seen": [seen]})

    return results.groupBy("query").applyInPandasWithState(keep, "query string, best double, seen long", "best double, seen long", "update", GroupStateTimeout.NoTimeout)
