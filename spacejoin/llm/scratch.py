"""Intermediate tables in the shared folder of the cluster.

Every cut of a lineage is a Parquet table below ``spark.checkpoint.dir``, so a
lost executor costs a re-read and never a lost block. Only where that setting
is missing and everything runs on one machine (unit tests) a local folder takes its
place; on a cluster that is an error.
"""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = spark.sparkContext.getCheckpointDir()
    if not root and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return (root or f"file://{tempfile.gettempdir()}/spacejoin-scratch").rstrip("/")


BATCH_BYTES = 4 << 20  # of a batch on its way to Python
_BATCH_KEY = "spark.sql.execution.arrow.maxBytesPerBatch"


@contextlib.contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Plans made inside pass batches of some ``BATCH_BYTES`` to Python, or less where the session says so.

    A batch of 10,000 texts is held twice on both sides of the pipe, by every task of an executor.
    """
    before = spark.conf.get(_BATCH_KEY)
    limit = spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch()
    spark.conf.set(_BATCH_KEY, str(min(limit, BATCH_BYTES) if limit > 0 else BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.set(_BATCH_KEY, before)


class Scratch:
    """One folder of intermediate tables; ``drop`` deletes those that are no longer read."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.path = f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"
        self._n = 0

    def save(self, df: DataFrame, name: str, **options: str) -> DataFrame:
        """Write ``df`` and return a reader of the written table (same schema)."""
        self._n += 1
        path = f"{self.path}/{self._n:02d}-{name}"
        with small_batches(self.spark):
            df.write.parquet(path, **options)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str | None = None) -> None:
        """Delete all tables, or those called ``name``."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        top = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = top.getFileSystem(conf)
        if name is None:
            fs.delete(top, True)
        elif fs.exists(top):
            for status in fs.listStatus(top):
                if status.getPath().getName().endswith(f"-{name}"):
                    fs.delete(status.getPath(), True)
