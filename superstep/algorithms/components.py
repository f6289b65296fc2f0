"""Connected components in the forms that can be compared: bulk, workset, contraction, naive."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Unchanged
from ..iterate.driver import LoopResult
from ..iterate.workset import propagate, workset_iterate
from ..sources.edge_store import EdgeStore
from .contract import contract


#: Rounds of a label loop before the labels that are left are contracted: a chain takes one round for each hop.
ROUNDS = 200


def _finished(done: LoopResult, edges: DataFrame, options: dict) -> LoopResult:
    """``done``, or where the loop was cut at ``contract_after`` its labels contracted along the edges that still join two of them."""
    if done.stopped_by != "max_rounds" or "max_rounds" in options or "until" in options:
        return done
    labels = done.df.select("vid", "cid")
    ties = edges.join(labels.select(F.col("vid").alias("src"), F.col("cid").alias("_a")), "src").join(labels.select(F.col("vid").alias("dst"), F.col("cid").alias("_b")), "dst")
    least = contract(ties.select(F.col("_a").alias("src"), F.col("_b").alias("dst"))).select(F.col("vid").alias("_c"), F.col("cid").alias("_low"))
    more = [F.lit(False).alias(c) for c in done.df.columns if c == "hot"]
    done.df = labels.join(least, F.col("cid") == F.col("_c"), "left").select("vid", F.coalesce("_low", "cid").alias("cid"), *more)
    done.stopped_by = "contracted"
    return done


def _initial(vertices: DataFrame) -> DataFrame:
    return vertices.select("vid", F.col("vid").alias("cid"))


def _least(sent: DataFrame) -> DataFrame:
    """The lowest label that each vertex is offered by its neighbours."""
    return sent.groupBy(F.col("dst").alias("vid")).agg(F.min("cid").alias("cid"))


def _along(labels: DataFrame, edges: DataFrame) -> DataFrame:
    return labels.join(edges, labels.vid == edges.src)


def workset(vertices: DataFrame, edges: DataFrame, *, contract_after: int | None = ROUNDS, **options) -> LoopResult:
    """Only vertices whose label fell in the last round offer it on.

    Labels that are not final after ``contract_after`` rounds are contracted; with None every round is run, for its measures.
    """
    done = propagate(
        _initial(vertices),
        "vid",
        lambda frontier, ctx: _least(ctx.follow("edges", frontier)),
        lambda old, new: new["cid"] < old["cid"],
        static={"edges": (edges.select("src", "dst"), ("src",))},
        **{"max_rounds": contract_after} | options,
    )
    return _finished(done, edges, options)


def workset_pruned(vertices: DataFrame, edges: DataFrame, buckets: int = 16, **options) -> tuple[LoopResult, EdgeStore]:
    """The same with edges on disk: each round opens only the buckets of its working set."""
    store = EdgeStore.write(edges.select("src", "dst"), buckets)
    done = propagate(
        _initial(vertices), "vid", lambda frontier, ctx: _least(_along(frontier, store.touching(frontier))), lambda old, new: new["cid"] < old["cid"], **options
    )
    return done, store


def workset_general(vertices: DataFrame, edges: DataFrame, store: str = "rewrite", *, contract_after: int | None = ROUNDS, **options) -> LoopResult:
    """The same through the general operator: delta and working set are one dataset, evaluated once."""

    def step(ctx: Context) -> DataFrame:
        offers = _least(ctx.follow("edges", ctx.frontier)).withColumnRenamed("cid", "offer")
        known = ctx.lookup(offers.select("vid"))
        return offers.join(known.hint("merge"), "vid").where("offer < cid").select("vid", F.col("offer").alias("cid"))

    start = _initial(vertices)
    done = workset_iterate(start, start, ["vid"], step, store=store, static={"edges": (edges.select("src", "dst"), ("src",))}, **{"max_rounds": contract_after} | options)
    return _finished(done, edges, options)


def bulk(vertices: DataFrame, edges: DataFrame, *, contract_after: int | None = ROUNDS, **options) -> LoopResult:
    """Every vertex offers its label every round."""

    def step(now: DataFrame, ctx: Context) -> DataFrame:
        offers = _least(ctx.follow("edges", now)).select(F.col("vid").alias("_v"), F.col("cid").alias("_offer"))
        return now.join(offers.hint("merge"), now.vid == F.col("_v"), "left").select("vid", F.least("cid", "_offer").alias("cid"), F.col("cid").alias("_was"))

    done = bulk_iterate(
        _initial(vertices),
        step,
        until=Unchanged(),
        key=("vid",),
        static={"edges": (edges.select("src", "dst"), ("src",))},
        measures={"changes": F.sum((F.col("cid") != F.col("_was")).cast("int"))},
        **{"max_rounds": contract_after} | options,
    )
    return _finished(done, edges, options)


def contracted(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """By star contraction: few rounds for long diameters."""
    found = contract(edges)
    return vertices.join(found, "vid", "left").select("vid", F.coalesce("cid", "vid").alias("cid"))


def naive(vertices: DataFrame, edges: DataFrame) -> tuple[DataFrame, int]:
    """Baseline: the loop is outside the system.  Each round is a separate job that reads everything and writes everything."""
    spark = vertices.sparkSession
    folder = scratch.fresh(spark, "naive")
    _initial(vertices).write.parquet(f"{folder}/state-0")
    edges.select("src", "dst").write.parquet(f"{folder}/edges")
    for number in itertools.count(1):
        labels, arcs = spark.read.parquet(f"{folder}/state-{number - 1}"), spark.read.parquet(f"{folder}/edges")
        offers = labels.join(arcs, labels.vid == arcs.src).groupBy(F.col("dst").alias("vid")).agg(F.min("cid").alias("offer"))
        labels.join(offers, "vid", "left").select("vid", F.least("cid", "offer").alias("cid"), F.col("cid").alias("was")).write.parquet(f"{folder}/state-{number}")
        if spark.read.parquet(f"{folder}/state-{number}").where("cid <> was").isEmpty():
            break
    return spark.read.parquet(f"{folder}/state-{number}").select("vid", "cid"), number


def sizes(components: DataFrame) -> DataFrame:
    return components.groupBy("cid").agg(F.count(F.lit(1)).alias("size"))


MODES = {"workset": workset, "bulk": bulk}


def connected_components(vertices: DataFrame, edges: DataFrame, mode: str = "workset", **options) -> DataFrame:
    """(vid, cid): the smallest vertex of each vertex's component.  Edges hold both directions."""
    if mode == "contract":
        return contracted(vertices, edges)
    return MODES[mode](vertices, edges, **options).df.select("vid", "cid")
