"""Scratch tables in the folder that all executors share.

Long plans are cut by writing a table and reading it again: lost executors then cost a re-read and not a re-run, and
nothing lives in one machine's folder.  The folder is the session's ``spark.checkpoint.dir``; only where that is
unset on a local master (tests, notebooks) is a temporary one made and set; on a cluster that is an error.
"""

from __future__ import annotations

import atexit
import ctypes
import gc
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_LEFT: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The shared scratch root, without a trailing slash."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = found.get() if found.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="lexbridge-"))
        found = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return found.rstrip("/")


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a path through Spark's own file system layer."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def small_batches(spark: SparkSession, rows: int = 2000) -> None:
    """Lower the session's rows per Arrow batch, if larger: whole texts make batches of tens of MB otherwise."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > rows:
        spark.conf.set(key, rows)


def settle(spark: SparkSession) -> None:
    """Give the driver's freed memory back between the steps of a long job.

    Each step leaves plans, generated classes and freed pages behind, which neither the JVM nor Python returns before
    their heaps are full; a collection drops the classes and, with them, the shuffle files of tables no longer held.
    """
    gc.collect()
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)
    spark.sparkContext._jvm.java.lang.System.gc()


class Scratch:
    """Tables written once and read back; ``drop`` removes those no longer needed, the rest go at exit."""

    def __init__(self, spark: SparkSession, label: str = "work"):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/lexbridge/{label}-{uuid.uuid4().hex}"
        _LEFT.append((spark, self.root))

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def table(self, df: DataFrame, name: str) -> DataFrame:
        df.write.mode("overwrite").option("compression", "zstd").parquet(self.path(name))
        return self.read(name, df.schema)

    def read(self, name: str, schema) -> DataFrame:
        return self.spark.read.schema(schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names:
            drop_path(self.spark, self.path(name))


@atexit.register
def _drop_left() -> None:
    for spark, root in _LEFT:
        try:
            drop_path(spark, root)
        except Exception:  # the JVM may be gone already
            return
