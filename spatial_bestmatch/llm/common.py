"""Shared plumbing of the text operators: inputs, scratch tables in the shared folder, Arrow map steps."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows and bytes of one Arrow batch; long texts are bounded by the bytes.
BATCH_ROWS, BATCH_BYTES = 1 << 15, 8 << 20


def load_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that a text operator reads, under fixed names; a null text is empty."""
    return docs.select(docs[id_col].cast("long").alias("doc_id"), F.coalesce(docs[text_col].cast("string"), F.lit("")).alias("text"))


def scratch_dir(spark: SparkSession) -> str:
    """A new path under the session's shared checkpoint folder. Only where none is set, and only in local mode, a folder of
    this machine serves; a cluster has to name one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            base = current.get()
        elif re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            base = tempfile.mkdtemp(prefix="scratch_")
            spark.sparkContext.setCheckpointDir(base)
        else:
            raise RuntimeError("name a shared folder in spark.checkpoint.dir")
    return f"{base.rstrip('/')}/scratch/{uuid.uuid4().hex}"


def materialise(df: DataFrame, compression: str = "snappy", clean: bool = False) -> DataFrame:
    """Write once as Parquet in the shared folder and read back: cuts lineage, survives lost executors. With `clean`, what the writing
    shuffled is deleted with its end."""
    spark = df.sparkSession
    path = scratch_dir(spark)
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    if clean:
        spark.conf.set(name, "true")
    try:
        df.write.option("compression", compression).parquet(path)
    finally:
        if clean:
            spark.conf.unset(name) if before is None else spark.conf.set(name, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def release(*tables: DataFrame) -> None:
    """Deletes what `materialise` wrote for these tables; nothing may read them any more."""
    for df in tables:
        path = getattr(df, "_scratch", None)
        if path is not None:
            jvm = df.sparkSession._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(where, True)


_held: dict[tuple, object] = {}


def worker_cache(key: tuple, make: Callable[[], object]) -> object:
    """What a Python worker keeps between tasks, for one operator at a time: workers outlive a stage, and the next operator
    should not find the last one's memory still taken."""
    if key not in _held:
        _held.clear()
        _held[key] = make()
    return _held[key]


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str) -> DataFrame:
    """`fn` on each Arrow batch of `df`."""
    spark = df.sparkSession
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                out = fn(batch)
                if out is not None and out.num_rows:
                    yield out

    return df.mapInArrow(run, schema)
