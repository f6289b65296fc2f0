"""Rounds kept on shared storage, and the last complete one read back.

A round's tables are written first and then named by a manifest file of its
own, so a manifest never names a round that is not whole, and none is ever
overwritten.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save_round(path: str, number: int, **tables: DataFrame) -> None:
    spark = next(iter(tables.values())).sparkSession
    for name, df in tables.items():
        df.write.mode("overwrite").parquet(f"{path}/round={number}/{name}")
    row = json.dumps({"round": number, "tables": sorted(tables)})
    spark.createDataFrame([(row,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest/round={number}")


def resume_tables(spark: SparkSession, path: str) -> tuple[dict[str, DataFrame], int]:
    """The tables and the number of the last complete round under ``path``."""
    found = [json.loads(r.value) for r in spark.read.option("recursiveFileLookup", "true").text(f"{path}/manifest").select(F.col("value")).collect()]  # a row a round
    last = max(found, key=lambda m: m["round"])
    return {name: spark.read.parquet(f"{path}/round={last['round']}/{name}") for name in last["tables"]}, last["round"]


def resume(spark: SparkSession, path: str) -> tuple[DataFrame, int]:
    """The state and number of the last complete round; pass both on (``first_round``) to the loop that wrote them."""
    tables, number = resume_tables(spark, path)
    return tables["state"], number
