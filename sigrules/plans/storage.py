"""Intermediate tables in the folder that the driver and all executors share.

Long loops cut their lineage by writing a table and reading it back, so a lost
executor costs one re-read and never a re-run of earlier levels.
"""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: bytes of an Arrow batch between Spark and its Python workers, where less than what is set
BATCH_BYTES = 4 << 20
BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"

_made: list[tuple[SparkSession, str]] = []


def shared_root(spark: SparkSession) -> str:
    """The shared folder: ``spark.checkpoint.dir`` where set, a temp folder else (local masters only)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isDefined():
            root = known.get()
        elif not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        else:
            root = "file://" + tempfile.mkdtemp(prefix="sigrules-")
            spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    """A new path under the shared folder; removed when the driver ends."""
    path = f"{shared_root(spark)}/sigrules/{label}-{uuid.uuid4().hex}"
    if not _made:
        atexit.register(_clean)
    _made.append((spark, path))
    return path


@contextmanager
def small_batches(spark: SparkSession):
    """Jobs inside send Python small batches: a batch stands several times in an executor's memory, in and outside of its heap, for each task."""
    was = spark.conf.get(BATCH)
    size = int(spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(was))
    if 0 < size <= BATCH_BYTES:
        yield
        return
    spark.conf.set(BATCH, str(BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.set(BATCH, was)


def materialize(df: DataFrame, label: str, settle: bool = False) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and return the read-back table.

    ``settle`` has the driver collect its garbage then, upon which Spark deletes the shuffle
    files of plans that are done; else these stay on all executors until it happens to.
    """
    spark = df.sparkSession
    path = fresh_path(spark, label)
    with small_batches(spark):
        df.write.parquet(path)
    if settle:
        spark.sparkContext._jvm.System.gc()
    return spark.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _clean() -> None:
    for spark, path in _made:
        try:
            drop_path(spark, path)
        except Exception:  # the JVM may be gone already
            return
