"""Edges on disk, partitioned by bucket of their source, for graphs that memory does not hold.

A late round of a workset loop touches few vertices.  The buckets of the
working set (at most as many small numbers as there are buckets) become a
partition filter, so files of cold buckets are not opened.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import scratch


class EdgeStore:
    def __init__(self, spark: SparkSession, path: str, buckets: int):
        self.spark, self.path, self.buckets = spark, path, buckets
        self.opened: list[int] = []  # buckets read in each call

    @classmethod
    def write(cls, edges: DataFrame, buckets: int = 16, path: str | None = None) -> "EdgeStore":
        spark = edges.sparkSession
        path = path or scratch.fresh(spark, "edge-store")
        placed = edges.withColumn("bucket", F.pmod(F.col("src"), F.lit(buckets)).cast("int"))
        placed.repartition(buckets, "bucket").sortWithinPartitions("bucket", "src").write.partitionBy("bucket").parquet(path)
        return cls(spark, path, buckets)

    def touching(self, frontier: DataFrame, key: str = "vid") -> DataFrame:
        """Edges of the buckets that the working set is in."""
        hot = [r.b for r in frontier.select(F.pmod(F.col(key), F.lit(self.buckets)).cast("int").alias("b")).distinct().collect()]
        self.opened.append(len(hot))
        return self.spark.read.parquet(self.path).where(F.col("bucket").isin(hot) if hot else F.lit(False)).drop("bucket")
