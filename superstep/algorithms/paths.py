"""Shortest paths by relaxation: workset, bulk, several sources, parents, bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Condition, Unchanged
from ..iterate.driver import LoopResult
from ..iterate.workset import propagate


class NegativeCycle(RuntimeError):
    """Distances still fell after as many rounds as there are vertices."""


def _limit(edges: DataFrame, sources: DataFrame, weight: str | None, max_rounds: int | None) -> int | None:
    """None without negative weights, where every loop ends; else the rounds after which only a negative cycle goes on."""
    if max_rounds is not None or weight is None or edges.where(F.col(weight) < 0).isEmpty():
        return max_rounds
    return edges.select("dst").unionByName(sources.select(F.col("vid").alias("dst"))).distinct().count() + 1


def _arcs(edges: DataFrame, weight: str | None) -> DataFrame:
    return edges.select("src", "dst", (F.col(weight) if weight else F.lit(1.0)).cast("double").alias("w"))


def shortest_paths(
    edges: DataFrame,
    sources: DataFrame,
    weight: str | None = None,
    *,
    parents: bool = False,
    max_hops: int | None = None,
    max_cost: float | None = None,
    max_rounds: int | None = None,
    until: Condition | None = None,
    **options,
) -> LoopResult:
    """(vid, dist[, parent]) of what ``sources`` (vid) reach; vertices out of reach are absent.

    Entries are inserted when first reached and lowered when a shorter way is found; equal ways are
    settled by the lowest parent.  Working set: the vertices whose distance fell in the last round.
    """
    extra = ["parent"] if parents else []
    start = sources.select("vid", F.lit(0.0).alias("dist"), *[F.lit(None).cast("long").alias(c) for c in extra]).distinct()

    def propose(frontier: DataFrame, ctx: Context) -> DataFrame:
        sent = ctx.follow("edges", frontier)
        way = sent.select(F.col("dst").alias("_to"), (F.col("dist") + F.col("w")).alias("_d"), F.col("vid").alias("_via"))
        if max_cost is not None:
            way = way.where(F.col("_d") <= max_cost)
        if not parents:
            return way.groupBy(F.col("_to").alias("vid")).agg(F.min("_d").alias("dist"))
        best = way.groupBy(F.col("_to").alias("vid")).agg(F.min(F.struct("_d", "_via")).alias("_b"))
        return best.select("vid", F.col("_b._d").alias("dist"), F.col("_b._via").alias("parent"))

    def accept(old, new):
        better = old["dist"].isNull() | (new["dist"] < old["dist"])
        if parents:  # the lowest parent of equally short ways
            better = better | ((new["dist"] == old["dist"]) & (new["parent"] < old["parent"]))
        return better

    rounds = max_hops if max_hops is not None else _limit(edges, sources, weight, max_rounds)
    result = propagate(start, "vid", propose, accept, insert=True, static={"edges": (_arcs(edges, weight), ("src",))}, max_rounds=rounds, until=until, **options)
    if max_hops is None and until is None and result.stopped_by == "max_rounds":
        raise NegativeCycle(f"no end after {rounds} rounds")
    result.df = result.df.select("vid", "dist", *extra)
    return result


def shortest_paths_bulk(vertices: DataFrame, edges: DataFrame, sources: DataFrame, weight: str | None = None, *, max_rounds: int | None = None, **options) -> LoopResult:
    """All arcs are relaxed every round."""
    inf = float("inf")
    seeds = sources.select(F.col("vid").alias("_s")).distinct()
    start = vertices.join(seeds, F.col("vid") == F.col("_s"), "left").select("vid", F.when(F.col("_s").isNotNull(), 0.0).otherwise(inf).alias("dist"))

    def step(now: DataFrame, ctx: Context) -> DataFrame:
        got = ctx.follow("edges", now).groupBy(F.col("dst").alias("_to")).agg(F.min(F.col("dist") + F.col("w")).alias("_d"))
        return now.join(got.hint("merge"), F.col("vid") == F.col("_to"), "left").select("vid", F.least("dist", "_d").alias("dist"), F.col("dist").alias("_was"))

    result = bulk_iterate(
        start, step, until=Unchanged(), max_rounds=(rounds := _limit(edges, sources, weight, max_rounds)), key=("vid",), static={"edges": (_arcs(edges, weight), ("src",))},
        measures={"changes": F.sum((F.col("dist") != F.col("_was")).cast("int"))}, **options,
    )
    if result.stopped_by == "max_rounds":
        raise NegativeCycle(f"no end after {rounds} rounds")
    result.df = result.df.where(F.col("dist") < inf)
    return result


def multi_source(edges: DataFrame, sources: DataFrame, weight: str | None = None, *, max_rounds: int | None = None, **options) -> LoopResult:
    """(src, vid, dist) from each source: the loop's key is the pair, carried as one struct."""
    start = sources.select(F.struct(F.col("vid").alias("s"), F.col("vid").alias("v")).alias("at"), F.lit(0.0).alias("dist")).distinct()

    def propose(frontier: DataFrame, ctx: Context) -> DataFrame:
        arcs = ctx.static["edges"]
        sent = frontier.join(arcs, F.col("at.v") == arcs.src)
        key = F.struct(F.col("at.s").alias("s"), F.col("dst").alias("v"))
        return sent.groupBy(key.alias("at")).agg(F.min(F.col("dist") + F.col("w")).alias("dist"))

    result = propagate(start, "at", propose, lambda old, new: old["dist"].isNull() | (new["dist"] < old["dist"]), insert=True, static={"edges": (_arcs(edges, weight), ("src",))}, max_rounds=(rounds := _limit(edges, sources, weight, max_rounds)), **options)
    if "until" not in options and result.stopped_by == "max_rounds":
        raise NegativeCycle(f"no end after {rounds} rounds")
    result.df = result.df.select(F.col("at.s").alias("src"), F.col("at.v").alias("vid"), "dist")
    return result


def reach(edges: DataFrame, sources: DataFrame, hops: int, **options) -> DataFrame:
    """(vid, hops) of what is at most so many arcs away."""
    return shortest_paths(edges, sources, max_hops=hops, **options).df.select("vid", F.col("dist").cast("long").alias("hops"))


def path_to(paths: DataFrame, target: int, max_length: int = 10_000) -> list[int]:
    """The vertices on the way to a target, from a result with parents: one lookup a step."""
    way, at = [], target
    while at is not None and len(way) < max_length:
        row = paths.where(F.col("vid") == at).select("parent").first()
        if row is None:
            return []
        way.append(at)
        at = row.parent
    return way[::-1]


def eccentricity(paths: DataFrame) -> DataFrame:
    """One row: how many vertices are reached, the greatest distance and the sum of all."""
    return paths.agg(F.count(F.lit(1)).alias("reached"), F.max("dist").alias("max_dist"), F.sum("dist").alias("sum_dist"))
