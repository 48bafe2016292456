"""Places that driver and executors share, and tables that cut lineage there."""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

BATCH_BYTES, BATCH_MOST = "spark.sql.execution.arrow.maxBytesPerBatch", "4m"
DROP_SHUFFLE_FILES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared folder (spark.checkpoint.dir); a temporary one where it is unset in local mode, as in tests."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"


def bounded_batches(spark: SparkSession) -> None:
    """From now on Arrow batches of the session hold BATCH_MOST at most, a row aside, unless it has a bound already."""
    if spark.conf.get(BATCH_BYTES, None) is None:
        spark.conf.set(BATCH_BYTES, BATCH_MOST)


@contextlib.contextmanager
def dropping_shuffle_files(spark: SparkSession):
    """Within, Spark drops a query's shuffle files when it ends: for plans that are run once and written."""
    before = spark.conf.get(DROP_SHUFFLE_FILES, None)
    spark.conf.set(DROP_SHUFFLE_FILES, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(DROP_SHUFFLE_FILES)
        else:
            spark.conf.set(DROP_SHUFFLE_FILES, before)


def materialise(df: DataFrame, label: str, with_path: bool = False):
    """Write df once to the shared folder and read it back: the result survives lost executors and is computed once."""
    spark = df.sparkSession
    path, schema = shared_path(spark, label), df.schema
    with dropping_shuffle_files(spark):
        df.write.parquet(path)
    stored = spark.read.schema(schema).parquet(path)
    return (stored, path) if with_path else stored


def children(spark: SparkSession, path: str) -> list[str]:
    """Names of what lies in a folder; none if there is no such folder."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = target.getFileSystem(spark._jsc.hadoopConfiguration())
    return [x.getPath().getName() for x in files.listStatus(target)] if files.exists(target) else []


def discard(spark: SparkSession, path: str) -> None:
    """Delete a path of the shared folder."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
