"""Cutting lineage in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; a folder of its own is set only where none is configured (tests, one machine)."""
    context = spark.sparkContext
    found = context._jsc.sc().getCheckpointDir()
    if found.isDefined():
        return found.get()
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = tempfile.mkdtemp(prefix="fragcost-checkpoint-")
    context.setCheckpointDir(path)
    return path


def cut(df: DataFrame) -> DataFrame:
    """Writes ``df`` to the checkpoint folder now and reads it from there: later steps survive lost executors."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def store(df: DataFrame) -> DataFrame:
    """Like ``cut`` for large rows: a compressed Parquet table in the checkpoint folder, deleted when the driver ends."""
    spark = df.sparkSession
    path = f"{ensure_checkpoint_dir(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Lets Spark's cleaner remove shuffle files and checkpoints that nothing refers to any more, between the rounds of a loop."""
    import ctypes
    import gc

    gc.collect()
    spark.sparkContext._jvm.System.gc()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


@contextmanager
def _set(spark: SparkSession, key: str, value: int) -> Iterator[None]:
    before = spark.conf.get(key)
    spark.conf.set(key, str(value))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def arrow_rows(spark: SparkSession, rows: int):
    """Smaller Arrow batches for the jobs run inside, where rows hold whole texts; the session's own number comes back afterwards."""
    return _set(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", rows)


def arrow_bytes(spark: SparkSession, most: int = 4 << 20):
    """Arrow batches of about ``most`` bytes at most for the jobs run inside: those of texts get smaller, those of narrow rows stay as they are."""
    return _set(spark, "spark.sql.execution.arrow.maxBytesPerBatch", most)
