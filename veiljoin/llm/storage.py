"""Shared scratch tables: cut lineage into files that every executor can read.

The folder is the one the cluster names in ``spark.checkpoint.dir``.  Only where
that setting is absent (tests, a laptop) a temporary folder is used.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Runtime setting: a finished query's shuffle files go at once, not when their last reference is collected.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """URI of the folder that the driver and all executors share."""
    own = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if own:
        return own.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir names no folder that the driver and all executors share")
    made = "file://" + tempfile.mkdtemp(prefix="veiljoin-")
    spark.sparkContext.setCheckpointDir(made)
    return made


@contextmanager
def shuffles_cleaned(spark: SparkSession) -> Iterator[None]:
    """Queries that end inside leave no shuffle files: what they wrote replaces them."""
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)


class Scratch:
    """A private folder below the shared one; removed when the driver ends."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        atexit.register(self._forget)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def table(self, df: DataFrame, name: str, tasks: int | None = None) -> DataFrame:
        """Write ``df`` once and return a scan of it: lost executors recompute nothing before it.

        ``tasks`` bounds the files of a table whose size is known to be small.
        """
        where = self.path(name)
        df = df.coalesce(max(1, tasks)) if tasks is not None else df
        with shuffles_cleaned(self.spark):
            df.write.mode("overwrite").parquet(where)
        return self.spark.read.schema(df.schema).parquet(where)

    def drop(self, name: str = "") -> None:
        jvm = self.spark._jvm
        where = jvm.org.apache.hadoop.fs.Path(self.path(name) if name else self.root)
        where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)

    def _forget(self) -> None:
        try:
            if self.spark.sparkContext._jsc is not None:
                self.drop()
        except Exception:  # the session is already gone; the cluster's own expiry removes the folder
            pass
