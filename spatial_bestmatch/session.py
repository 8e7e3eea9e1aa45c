"""Session defaults and table loading."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def session(name: str = "best-effort matching", **conf: str) -> SparkSession:
    """A session with adaptive execution on; settings given by the caller win."""
    base = {"spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true", "spark.sql.session.timeZone": "UTC"}
    builder = SparkSession.builder.appName(name)
    for k, v in (base | conf).items():
        builder = builder.config(k, v)
    return builder.getOrCreate()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Temporary views of the given tables (all of them by default)."""
    for n in names or TABLES:
        table(spark, sf_dir, n).createOrReplaceTempView(n)


def scratch_path(spark: SparkSession, *parts: str) -> str:
    """A new path in the shared checkpoint folder. Where the session names none, a folder of this machine serves in local mode;
    a cluster has to name one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            base = current.get()
        elif re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            base = tempfile.mkdtemp(prefix="matching_")
            spark.sparkContext.setCheckpointDir(base)
        else:
            raise RuntimeError("name a shared folder in spark.checkpoint.dir")
    return "/".join([base.rstrip("/"), "matching", uuid.uuid4().hex, *parts])


def settled(df: DataFrame) -> DataFrame:
    """Written once in the shared folder and read back: cuts lineage and survives lost executors."""
    path = scratch_path(df.sparkSession)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def released(*tables: DataFrame | None) -> None:
    """Deletes what `settled` wrote for these tables; nothing may read them any more."""
    for df in tables:
        path = getattr(df, "_scratch", None)
        if path is not None:
            spark = df.sparkSession
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(where, True)
