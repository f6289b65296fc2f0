"""File sources and sinks: round trips through formats, edge lists, bucketed tables, rounds as partitions."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..algorithms import components
from ..graph.build import Graph


def round_trip(df: DataFrame, kind: str, by: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder in a format and read it back with its own schema."""
    path = scratch.fresh(df.sparkSession, kind)
    writer = df.write.format(kind)
    (writer.partitionBy(by) if by else writer).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).load(path).select(*df.columns)


def edge_list(edges: DataFrame) -> DataFrame:
    """Edges as lines ``src dst``, written and parsed; a line that does not parse is dropped."""
    spark = edges.sparkSession
    path = scratch.fresh(spark, "edge-list")
    edges.select(F.concat_ws(" ", F.col("src").cast("string"), F.col("dst").cast("string")).alias("value")).write.text(path)
    parts = F.split(F.trim("value"), r"\s+")
    parsed = spark.read.text(path).select(F.get(parts, F.lit(0)).try_cast("long").alias("src"), F.get(parts, F.lit(1)).try_cast("long").alias("dst"))
    return parsed.where("src IS NOT NULL AND dst IS NOT NULL")


def bucketed_edges(edges: DataFrame, buckets: int) -> DataFrame:
    """Edges as a table bucketed and sorted by source: joins and groups on it need no exchange."""
    name = f"superstep_edges_{uuid.uuid4().hex}"
    edges.write.bucketBy(buckets, "src").sortBy("src").saveAsTable(name)
    return edges.sparkSession.table(name)


def write_rounds(graph: Graph) -> DataFrame:
    """Deltas of a components loop as ``round=k`` partitions; the changes of each round, counted from the files."""
    spark = graph.edges.sparkSession
    path = scratch.fresh(spark, "rounds")

    def keep(number: int, delta: DataFrame) -> None:
        delta.write.mode("overwrite").parquet(f"{path}/round={number}")

    components.workset_general(graph.vertices, graph.edges, contract_after=None, on_round=keep)
    return spark.read.parquet(path).groupBy(F.col("round").cast("int").alias("round")).agg(F.count(F.lit(1)).alias("changes"))
