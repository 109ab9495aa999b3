"""Small helpers every operator of this subpackage shares."""

from __future__ import annotations

import gc
import os
import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: When release() was last called.
_released = [0.0]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def doc_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Exactly (doc_id, text): extra or clashing columns of the input go, a null text reads as empty."""
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text")
    )


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, shared by all machines; one is set here only where none is and all run on one (tests)."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        shared = spark.conf.get("spark.checkpoint.dir", None)
        if not shared and not context.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(shared or os.path.join(spark.conf.get("spark.sql.warehouse.dir"), "checkpoints"))
    return context._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage in the shared folder of spark.checkpoint.dir, and now and then let go of what nothing refers to."""
    checkpoint_folder(df.sparkSession)
    done = df.checkpoint(eager=True)
    context = df.sparkSession.sparkContext
    del df
    if not context.master.startswith("local[") or time.monotonic() - _released[0] > 1:
        release(context)
    return done


def some(df: DataFrame) -> bool:
    return bool(df.limit(1).count())


@contextmanager
def written(df: DataFrame) -> Iterator[DataFrame]:
    """df as a compressed table in the shared checkpoint folder, deleted at the end of the block."""
    spark = df.sparkSession
    path = os.path.join(checkpoint_folder(spark), f"table-{uuid.uuid4().hex}")
    df.write.option("compression", "zstd").parquet(path)
    try:
        yield spark.read.parquet(path)
    finally:
        deleted(spark, path)


def deleted(spark: SparkSession, path: str) -> None:
    context = spark.sparkContext
    place = context._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(context._jsc.hadoopConfiguration()).delete(place, True)


def release(context: SparkContext) -> None:
    """Have Spark's cleaner delete shuffles and checkpoints that nothing refers to any more; it acts on the driver's garbage collections."""
    gc.collect()
    context._jvm.System.gc()
    _released[0] = time.monotonic()


@contextmanager
def arrow_batches(spark: SparkSession, rows: int) -> Iterator[None]:
    """For jobs run inside, at most this many rows in an Arrow batch: bounds memory where rows are long."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)
