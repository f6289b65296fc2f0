"""PageRank: bulk power iteration, and residual pushes as a workset loop."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Condition, Rounds
from ..iterate.driver import LoopResult, RoundLog
from ..iterate.workset import workset_iterate

DAMPING = 0.85


def links(edges: DataFrame, weight: str | None = None) -> DataFrame:
    """src, dst and the share of the source's rank that the arc carries; invariant in all loops."""
    w = F.col(weight) if weight else F.lit(1.0)
    total = edges.groupBy(F.col("src").alias("_s")).agg(F.sum(w).alias("_total"))
    return edges.join(total, F.col("src") == F.col("_s")).select("src", "dst", (w / F.col("_total")).alias("share"))


def pagerank(
    vertices: DataFrame,
    edges: DataFrame,
    *,
    damping: float = DAMPING,
    until: Condition | None = None,
    max_rounds: int = 100,
    dangling: str = "spread",
    weight: str | None = None,
    personalize: DataFrame | None = None,
    **options,
) -> LoopResult:
    """(vid, rank).  ``dangling``: vertices without arcs spread their rank over all (``spread``), keep it (``self``) or lose it (``drop``).

    ``personalize`` is a table (vid, p) of teleport probabilities that sum to 1, uniform if absent.
    """
    if dangling not in ("spread", "self", "drop"):
        raise ValueError("dangling is spread, self or drop")
    n = vertices.count()
    if not n:
        return LoopResult(vertices.select("vid", F.lit(0.0).alias("rank")), RoundLog(), "Empty")
    sources = edges.select(F.col("src").alias("_src")).distinct()
    nodes = vertices.select("vid").join(sources, F.col("vid") == F.col("_src"), "left")
    if personalize is None:
        base = nodes.select("vid", F.lit(1.0 / n).alias("p"), F.col("_src").isNull().alias("dangling"))
    else:
        given = personalize.select(F.col("vid").alias("_pv"), F.col("p").alias("_p"))
        base = nodes.join(given, F.col("vid") == F.col("_pv"), "left").select("vid", F.coalesce("_p", F.lit(0.0)).alias("p"), F.col("_src").isNull().alias("dangling"))
    initial = base.select("vid", F.col("p").alias("rank"), "p", "dangling")

    def step(now: DataFrame, ctx: Context) -> DataFrame:
        got = ctx.follow("links", now.select("vid", "rank")).groupBy(F.col("dst").alias("_to")).agg(F.sum(F.col("rank") * F.col("share")).alias("_in"))
        joined = now.join(got.hint("merge"), F.col("vid") == F.col("_to"), "left")
        flow = F.coalesce("_in", F.lit(0.0))
        if dangling == "self":
            flow = flow + F.when(F.col("dangling"), F.col("rank")).otherwise(0.0)
        if dangling == "spread":
            lost = now.agg(F.coalesce(F.sum(F.when(F.col("dangling"), F.col("rank"))), F.lit(0.0)).alias("_lost"))  # one row
            joined = joined.join(F.broadcast(lost))
            flow = flow + F.col("_lost") * F.col("p")
        return joined.select("vid", ((1 - damping) * F.col("p") + damping * flow).alias("rank"), "p", "dangling", F.col("rank").alias("_was"))

    result = bulk_iterate(
        initial,
        step,
        until=until or Rounds(20),
        max_rounds=max_rounds,
        key=("vid",),
        static={"links": (links(edges, weight), ("src",))},
        measures={"l1": F.sum(F.abs(F.col("rank") - F.col("_was"))), "mass": F.sum("rank")},
        **options,
    )
    result.df = result.df.select("vid", "rank")
    return result


def pagerank_workset(vertices: DataFrame, edges: DataFrame, *, damping: float = DAMPING, eps: float = 1e-9, dangling: str = "drop", max_rounds: int | None = None, **options) -> LoopResult:
    """Residual form: a vertex absorbs its residual when that is at least ``eps`` and pushes its share on.

    Working set (vid, res) and state (vid, rank) differ.  Residuals below ``eps`` wait in the working
    set; the loop ends when none is left above it.  The error in L1 is at most n * eps / (1 - damping).
    """
    if dangling not in ("drop", "self"):
        raise ValueError("the residual form pushes locally: dangling is drop or self")
    n = vertices.count()
    arcs = links(edges)
    if dangling == "self":
        sources = edges.select(F.col("src").alias("_s")).distinct()
        ends = vertices.join(sources, F.col("vid") == F.col("_s"), "left_anti").select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.lit(1.0).alias("share"))
        arcs = arcs.unionByName(ends)
    state0 = vertices.select("vid", F.lit(0.0).alias("rank"))
    frontier0 = vertices.select("vid", F.lit((1 - damping) / max(1, n)).alias("res"))

    def step(ctx: Context):
        pending = ctx.frontier
        active = pending.where(F.abs("res") >= eps)
        pushed = ctx.follow("links", active).select(F.col("dst").alias("vid"), (damping * F.col("res") * F.col("share")).alias("res"))
        following = pushed.unionByName(pending.where(F.abs("res") < eps)).groupBy("vid").agg(F.sum("res").alias("res"))
        return active.select("vid", F.col("res").alias("rank")), following

    return workset_iterate(state0, frontier0, ["vid"], step, merge="sum", static={"links": (arcs, ("src",))}, max_rounds=max_rounds, active=F.abs("res") >= eps, **options)


def top(ranks: DataFrame, k: int) -> DataFrame:
    return ranks.orderBy(F.desc("rank"), "vid").limit(k)
