"""Intermediate results on storage that every executor shares.

Lineage is cut with Parquet tables in the folder that the session names in
``spark.checkpoint.dir``.  Unlike block-manager checkpoints these survive the
loss of any executor.  Only where the setting is absent and the session is
local (a laptop, a test) is a temporary folder of this machine used, and the
setting then filled in; on a cluster its absence is an error, since executors
would each write to a disk of their own.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_KEY = "spark.checkpoint.dir"


def root(spark: SparkSession) -> str:
    """The shared folder of the session."""
    found = spark.sparkContext.getConf().get(_KEY) or spark.conf.get(_KEY, None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError(f"{_KEY} must name a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="superstep-")
        spark.conf.set(_KEY, found)
    return found.rstrip("/")


def fresh(spark: SparkSession, name: str) -> str:
    """A path nothing was written to yet; it is deleted when the driver's JVM ends."""
    path = f"{root(spark)}/superstep/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    hadoop_path = jvm.org.apache.hadoop.fs.Path(path)
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    fs = hadoop_path.getFileSystem(conf)
    fs.deleteOnExit(hadoop_path)
    return path


def folder(spark: SparkSession, path: str) -> None:
    """Make an empty folder, for a stream that starts before its first file."""
    hadoop_path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop_path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(hadoop_path)


def delete(spark: SparkSession, path: str) -> None:
    """Remove a scratch path whose readers are finished."""
    hadoop_path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop_path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop_path, True)


def materialize(df: DataFrame, name: str = "cut", codec: str = "zstd", path: str | None = None) -> DataFrame:
    """Compute ``df`` once, write it to the shared folder (under ``path`` if given) and return a scan of it."""
    spark = df.sparkSession
    path = path or fresh(spark, name)
    df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def empty_like(spark: SparkSession, ddl: str) -> DataFrame:
    return spark.createDataFrame([], ddl)
