"""`events` as a file stream and the run of a streaming query to its end."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import scratch
from ..catalog import SCHEMAS, table


def split_days(spark: SparkSession, sf_dir: str, *, repeat_day: int | None = None, late_day: int | None = None, close: bool = False) -> list[DataFrame]:
    """`events` in order of time, in parts: the days before the tenth, then the others.

    ``repeat_day`` adds that day once more, ``late_day`` adds rows of that day last, ``close`` a row in the far future.
    """
    events = table(spark, sf_dir, "events").withColumn("day", F.dayofmonth("ts"))
    columns = [c for c in events.columns if c != "day"]
    parts = [events.where("day < 10"), events.where("day >= 10")]
    if repeat_day is not None:
        parts.append(events.where(F.col("day") == repeat_day))
    if late_day is not None:
        parts.append(events.where(F.col("day") == late_day))
    if close:
        parts.append(events.limit(1).withColumn("ts", F.lit("2030-01-01").cast("timestamp_ntz")))
    return [part.select(*columns) for part in parts]


def read_days(spark: SparkSession, path: str, files: int | None = 1) -> DataFrame:
    """The stream, so many files in each micro-batch (None: all that is new); time zone of the session."""
    reader = spark.readStream.schema(SCHEMAS["events"] + ", part int").option("recursiveFileLookup", "false")
    if files is not None:
        reader = reader.option("maxFilesPerTrigger", files)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).drop("part")


def drain(spark: SparkSession, df: DataFrame, mode: str, feed: Iterable[None] = (None,)) -> DataFrame:
    """Run a query over all that is there; what it put out.

    ``feed`` puts one part into the stream's folder each time it is asked, and the query runs on from its checkpoint
    over just that part: however many files a part has, it is one micro-batch, and no file passes the watermark of another.
    Each micro-batch's output is written to the shared folder; a complete-mode result is the last batch's.
    """
    out, checkpoint = scratch.fresh(spark, "stream-out"), scratch.fresh(spark, "stream-checkpoint")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    name = f"superstep_{uuid.uuid4().hex}"
    for _ in feed:
        query = df.writeStream.outputMode(mode).queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(keep).start()
        query.awaitTermination()
        if query.exception() is not None:
            raise query.exception()
    seen = spark.read.schema(T.StructType([*df.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(out)
    if mode == "complete":
        last = seen.agg(F.max("batch")).first()[0]
        seen = seen.where(F.col("batch") == last)
    return seen.drop("batch")


def run(spark: SparkSession, sf_dir: str, build: Callable[[DataFrame], DataFrame], mode: str, **days) -> DataFrame:
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    path, parts = scratch.fresh(spark, "stream"), split_days(spark, sf_dir, **days)
    scratch.folder(spark, path)

    def feed() -> Iterator[None]:
        for k, part in enumerate(parts):
            part.write.parquet(f"{path}/part={k}")
            yield

    try:
        return drain(spark, build(read_days(spark, path, None)), mode, feed())
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def running_count(stream: DataFrame) -> DataFrame:
    """(user_id, n) after each micro-batch, the count kept in state."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def count(key: tuple, parts, state):
        n = state.get[0] if state.exists else 0
        for rows in parts:
            n += len(rows)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    return stream.groupBy("user_id").applyInPandasWithState(count, "user_id long, n long", "n long", "update", GroupStateTimeout.NoTimeout)
