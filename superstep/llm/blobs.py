"""Binary files through Spark's own writers and readers.

Executors may share no file system with Python, so files are written and read
by Spark: the text sink writes a row's bytes unchanged and ends the row with a
line feed, and the ``binaryFile`` source reads files back.  Formats stored this
way therefore state their own length, or end in a byte that the sink supplies.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write(rows: DataFrame, column: str, path: str, rows_in_file: int = 0) -> None:
    """Files of the rows' bytes in order, each row followed by a line feed.

    A partition that has rows makes one file, or one for every ``rows_in_file`` of its rows.
    """
    out = rows.select(F.col(column).cast("string").alias("value")).write.option("compression", "none")
    out.option("maxRecordsPerFile", rows_in_file).text(path)


def ranges(spark: SparkSession, path: str):
    """A function of (file, offset, length) that fetches a range of a file under ``path``, on the driver."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def fetch(file: str, offset: int, length: int) -> bytes:
        stream = fs.open(jvm.org.apache.hadoop.fs.Path(at, file))
        try:
            stream.seek(offset)
            return bytes(jvm.org.apache.commons.io.IOUtils.toByteArray(stream, length)) if length else b""
        finally:
            stream.close()

    return fetch


def read(spark: SparkSession, path: str) -> DataFrame:
    """``file_no`` (the partition that wrote the file), ``file`` and ``content``."""
    return (
        spark.read.format("binaryFile")
        .option("pathGlobFilter", "part-*")
        .load(path)
        .select(
            F.regexp_extract(F.col("path"), r"/part-(\d+)-[^/]*$", 1).cast("int").alias("file_no"),
            F.regexp_extract(F.col("path"), r"([^/]+)$", 1).alias("file"),
            "content",
        )
    )
