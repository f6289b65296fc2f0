"""Input tables, pinned schemas and sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Schemas for readers that cannot infer (streams).
SCHEMAS = {
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}

#: Separates the two sides of a bipartite graph.
OFF = 1_000_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Bytes that one partition of a loop's state or static input should hold.
PARTITION_BYTES = 64 << 20


def partitions_for(size: int | None, width: int = 24, target: int = PARTITION_BYTES, least: int = 4) -> int:
    """Partitions of a loop: a fixed number for state and static inputs, from rows and bytes a row."""
    if size is None:
        return least
    return max(least, -(-size * width // target))
