"""Connected components of an edge stream, incrementally."""

from __future__ import annotations

import itertools

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import scratch
from ..catalog import OFF
from ..graph import build
from ..iterate.workset import propagate
from . import sessions


class Components:
    """Labels and edges seen so far; each batch of edges starts a loop whose working set is the batch's ends."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.edges: DataFrame | None = None
        self.labels: DataFrame | None = None
        self.work: list[int] = []  # entries consumed by each batch's loop

    def add(self, batch: DataFrame) -> None:
        new = build.symmetrize(batch.select("src", "dst"))
        ends = build.endpoints(new)
        edges = new if self.edges is None else self.edges.unionByName(new).distinct()
        self.edges = scratch.materialize(edges, "stream-edges")
        if self.labels is None:
            known = ends.select("vid", F.col("vid").alias("cid"), F.lit(True).alias("hot"))
        else:
            touched = ends.select(F.col("vid").alias("_v"))
            joined = self.labels.join(touched, F.col("vid") == F.col("_v"), "full_outer")
            known = joined.select(
                F.coalesce("vid", "_v").alias("vid"), F.coalesce("cid", "_v").alias("cid"), F.col("_v").isNotNull().alias("hot")
            )

        def propose(frontier, ctx):
            return ctx.follow("edges", frontier).groupBy(F.col("dst").alias("vid")).agg(F.min("cid").alias("cid"))

        done = propagate(known, "vid", propose, lambda old, new: new["cid"] < old["cid"], static={"edges": (self.edges, ("src",))}, check=False)
        self.work.append(int(sum(done.log.series("consumed"))))
        self.labels = scratch.materialize(done.df.select("vid", "cid"), "stream-labels")


def _edges_of(events: DataFrame) -> DataFrame:
    chosen = events.where((F.col("event_type") == "purchase") & (F.col("ts") < F.lit("2024-01-03").cast("timestamp")))
    return chosen.select(F.col("user_id").alias("src"), (F.get_json_object("props", "$.k").cast("long") + F.lit(OFF).cast("long")).alias("dst"))


def components_of_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(vid, cid) when the stream of purchases has been read, in batches of half a day."""
    events = build.table(spark, sf_dir, "events").where(F.col("ts") < F.lit("2024-01-03").cast("timestamp_ntz"))
    path, kept = scratch.fresh(spark, "stream"), Components(spark)
    for k in range(4):
        half = F.floor((F.unix_seconds(F.col("ts").cast("timestamp")) - 1_704_067_200) / 43_200) == k
        events.where(half).write.parquet(f"{path}/part={k}")
    stream = _edges_of(sessions.read_days(spark, path))

    def step(batch: DataFrame, number: int) -> None:
        if not batch.isEmpty():
            kept.add(batch)

    query = stream.writeStream.option("checkpointLocation", scratch.fresh(spark, "stream-checkpoint")).trigger(availableNow=True).foreachBatch(step).start()
    query.awaitTermination()
    return kept.labels


def _lowest(key: tuple, parts, state):
    """Keep the lowest label of a vertex; put it out when it fell."""
    best = state.get[0] if state.exists else None
    low = min((int(rows["cid"].min()) for rows in parts if len(rows)), default=None)
    if low is not None and (best is None or low < best):
        state.update((low,))
        yield pd.DataFrame({"vid": [key[0]], "cid": [low]})
    else:
        if not state.exists and low is not None:
            state.update((low,))
        yield pd.DataFrame({"vid": pd.Series(dtype="int64"), "cid": pd.Series(dtype="int64")})


def components_by_state_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rounds as runs of one streaming query over a feedback folder: state survives in its checkpoint.

    A round's working set is a file of offers; the state store holds the lowest label by vertex and puts out
    just the entries that fell, from which the next file of offers is made.
    """
    from pyspark.sql.streaming.state import GroupStateTimeout

    graph = build.g2(spark, sf_dir)
    edges = scratch.materialize(graph.edges, "edges")
    path, checkpoint, out = (scratch.fresh(spark, n) for n in ("offers", "offers-checkpoint", "labels"))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    try:
        graph.vertices.select("vid", F.col("vid").alias("cid")).write.parquet(f"{path}/round=0")
        for number in itertools.count():
            stream = spark.readStream.schema("vid long, cid long, round int").parquet(path).select("vid", "cid")
            fell = stream.groupBy("vid").applyInPandasWithState(_lowest, "vid long, cid long", "cid long", "update", GroupStateTimeout.NoTimeout)

            def keep(batch: DataFrame, k: int, number: int = number) -> None:
                batch.write.mode("append").parquet(f"{out}/round={number}")

            query = fell.writeStream.outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(keep).start()
            query.awaitTermination()
            delta = spark.read.schema("vid long, cid long").parquet(f"{out}/round={number}")
            if delta.isEmpty():
                break
            offers = delta.join(edges, delta.vid == edges.src).groupBy(F.col("dst").alias("vid")).agg(F.min("cid").alias("cid"))
            offers.write.parquet(f"{path}/round={number + 1}")
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    return spark.read.schema("vid long, cid long, round int").parquet(out).groupBy("vid").agg(F.min("cid").alias("cid"))
