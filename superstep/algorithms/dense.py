"""Densely connected subgraphs: k-core, k-truss, densest subgraph, communities."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Empty, Unchanged
from ..iterate.driver import LoopResult, RoundLog, cut
from ..iterate.workset import workset_iterate


def degrees(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    d = edges.groupBy(F.col("src").alias("_v")).agg(F.count(F.lit(1)).alias("_d"))
    return vertices.join(d, F.col("vid") == F.col("_v"), "left").select("vid", F.coalesce("_d", F.lit(0)).cast("long").alias("deg"))


def k_core(vertices: DataFrame, edges: DataFrame, k: int, **options) -> LoopResult:
    """(vid, deg) of the largest subgraph in which everyone has k neighbours.

    Peeling as a workset loop whose working set is not the delta: the state holds the remaining
    degrees, the working set the vertices removed in the last round, and deltas are lowered degrees
    and tombstones.
    """
    start = degrees(vertices, edges)
    gone = start.where(F.col("deg") < k).select("vid")
    alive = start.where(F.col("deg") >= k)

    def step(ctx: Context):
        loss = ctx.follow("edges", ctx.frontier).groupBy(F.col("dst").alias("_v")).agg(F.count(F.lit(1)).alias("_loss"))
        near = ctx.lookup(loss.select(F.col("_v").alias("vid")))
        hit = near.join(loss.hint("merge"), F.col("vid") == F.col("_v")).select("vid", (F.col("deg") - F.col("_loss")).cast("long").alias("deg"))
        delta = hit.withColumn("_drop", F.col("deg") < k)
        return delta, delta.where("_drop").select("vid")

    return workset_iterate(alive, gone, ["vid"], step, until=Empty(), static={"edges": (edges.select("src", "dst"), ("src",))}, **options)


def core_numbers(vertices: DataFrame, edges: DataFrame, max_k: int = 10_000, **options) -> DataFrame:
    """(vid, core): one peeling loop after another, each starting from the survivors of the one before."""
    nodes, arcs, found, k = vertices.select("vid"), edges.select("src", "dst"), None, 1
    while k <= max_k:
        members = cut(k_core(nodes, arcs, k, **options).df.select("vid"))
        left = nodes.join(members, "vid", "left_anti").select("vid", F.lit(k - 1).alias("core"))
        left = cut(left)
        found = left if found is None else found.unionByName(left)
        if members.isEmpty():
            break
        arcs = cut(
            arcs.join(members.select(F.col("vid").alias("src")), "src", "left_semi").join(members.select(F.col("vid").alias("dst")), "dst", "left_semi").select("src", "dst")
        )
        nodes, k = members, k + 1
    return found


def oriented(edges: DataFrame) -> DataFrame:
    """Each undirected edge once, from the end of lower degree: no vertex has more than sqrt(2 E) arcs out."""
    d = edges.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    a = d.select(F.col("src").alias("_a"), F.col("deg").alias("_da"))
    b = d.select(F.col("src").alias("_b"), F.col("deg").alias("_db"))
    ranked = edges.select("src", "dst").join(a, F.col("src") == F.col("_a")).join(b, F.col("dst") == F.col("_b"))
    return ranked.where((F.col("_da") < F.col("_db")) | ((F.col("_da") == F.col("_db")) & (F.col("src") < F.col("dst")))).select("src", "dst")


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c) with a < b < c: wedges of the oriented graph that close."""
    arcs = oriented(edges)
    other = arcs.select(F.col("src").alias("_s"), F.col("dst").alias("_w"))
    wedges = arcs.join(other, F.col("src") == F.col("_s")).where("dst < _w").select("src", F.col("dst").alias("u"), F.col("_w").alias("v"))
    closing = edges.where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"))
    three = F.sort_array(F.array("src", "u", "v"))
    return wedges.join(closing, ["u", "v"], "left_semi").select(three[0].alias("a"), three[1].alias("b"), three[2].alias("c"))


def _sides():
    """The three edges of a triangle."""
    side = lambda x, y: F.struct(F.col(x).alias("src"), F.col(y).alias("dst"))
    return F.array(side("a", "b"), side("a", "c"), side("b", "c"))


def supports(edges: DataFrame, tri: DataFrame | None = None) -> DataFrame:
    """(src, dst, sup), src < dst: triangles that each edge is in."""
    tri = triangles(edges) if tri is None else tri
    sides = F.explode(_sides())
    counted = tri.select(sides.alias("e")).groupBy(F.col("e.src").alias("_s"), F.col("e.dst").alias("_d")).agg(F.count(F.lit(1)).alias("_n"))
    return edges.where("src < dst").join(counted, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d")), "left").select("src", "dst", F.coalesce("_n", F.lit(0)).cast("long").alias("sup"))


def k_truss(edges: DataFrame, k: int, **options) -> LoopResult:
    """(src, dst, sup): the largest subgraph in which every edge is in k - 2 triangles.

    Triangles are listed once and are the loop's invariant; a round takes the support of a removed
    edge's triangles from their other edges, each triangle once, in the round its first edge goes.
    """
    tri = cut(triangles(edges)).withColumn("t", F.struct("a", "b", "c"))
    start = supports(edges, tri)
    sides = F.explode(_sides())
    incidence = tri.select("t", sides.alias("e")).select(F.col("e.src").alias("src"), F.col("e.dst").alias("dst"), "t")

    def step(ctx: Context):
        removed = ctx.frontier.select(F.col("src").alias("_s"), F.col("dst").alias("_d"))
        inc, state = ctx.static["incidence"], ctx.state
        broken = inc.join(removed, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d"))).select("t").distinct()
        # a triangle was whole before this round if its edges are in the state or fell just now
        present = state.select("src", "dst").unionByName(ctx.frontier.select("src", "dst"))
        whole = broken.join(inc, "t").join(present, ["src", "dst"]).groupBy("t").agg(F.count(F.lit(1)).alias("_n")).where("_n = 3").select("t")
        loss = whole.join(inc, "t").groupBy(F.col("src").alias("_s"), F.col("dst").alias("_d")).agg(F.count(F.lit(1)).alias("_loss"))
        hit = state.join(loss, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d"))).select("src", "dst", (F.col("sup") - F.col("_loss")).cast("long").alias("sup"))
        delta = hit.withColumn("_drop", F.col("sup") < k - 2)
        return delta, delta.where("_drop").select("src", "dst")

    return workset_iterate(
        start.where(F.col("sup") >= k - 2), start.where(F.col("sup") < k - 2).select("src", "dst"), ["src", "dst"], step,
        static={"incidence": (incidence, ("src", "dst"))}, **options,
    )


def densest_subgraph(
    vertices: DataFrame, edges: DataFrame | None, eps: float = 0.1, max_rounds: int | None = None, degrees_among: Callable[[DataFrame], DataFrame] | None = None, **options
) -> tuple[DataFrame, float, RoundLog]:
    """(vid) of a subgraph at least 1 / (2 (1 + eps)) as dense as the densest, its density, and the rounds.

    Each round drops everyone whose degree is at most 2 (1 + eps) times the density (edges by vertices).
    The state keeps the round in which a vertex fell; the best round's survivors are the answer.
    A vertex may stand for ``m`` alike; ``degrees_among`` then takes the place of the edges: from who is
    left (vid, m) to degrees (_v, _d).
    """
    start = vertices.select("vid", *(["m"] if "m" in vertices.columns else []), F.lit(0).alias("fell"))
    m = F.col("m") if "m" in vertices.columns else F.lit(1)
    best = {"density": -1.0, "round": 0}

    def step(now: DataFrame, ctx: Context) -> DataFrame:
        alive = now.where("fell = 0")
        if degrees_among is not None:
            deg = degrees_among(alive)
        else:
            arcs, alive = ctx.static["edges"], alive.select("vid")
            left = arcs.join(alive.select(F.col("vid").alias("src")), "src", "left_semi").join(alive.select(F.col("vid").alias("dst")), "dst", "left_semi")
            deg = left.groupBy(F.col("src").alias("_v")).agg(F.count(F.lit(1)).alias("_d"))
        with_deg = now.join(deg, F.col("vid") == F.col("_v"), "left").withColumn("_d", F.when(F.col("fell") == 0, F.coalesce("_d", F.lit(0)))).withColumn("_m", F.when(F.col("fell") == 0, m))
        stats = with_deg.agg((F.sum(F.col("_m") * F.col("_d")) / 2 / F.sum("_m")).alias("_rho"))
        falls = (F.col("fell") == 0) & (F.col("_d") <= 2 * (1 + eps) * F.col("_rho"))
        return with_deg.join(F.broadcast(stats)).select(*[c for c in start.columns if c != "fell"], F.when(falls, F.lit(ctx.round)).otherwise(F.col("fell")).alias("fell"), "_rho", "_d", "_m")

    result = bulk_iterate(
        start, step, until=_AllFell(), max_rounds=max_rounds, key=("vid",), static={} if edges is None else {"edges": (edges.select("src", "dst"), ("src",))},
        measures={"density": F.max("_rho"), "vertices": F.sum("_m"), "frontier": F.sum(F.when(F.col("fell") == 0, m).otherwise(0))}, **options,
    )
    for r in result.log.rounds:
        if r.metrics["density"] > best["density"] + 1e-12:
            best = {"density": r.metrics["density"], "round": r.number}
    members = result.df.where((F.col("fell") == 0) | (F.col("fell") >= best["round"])).select("vid")
    return members, max(0.0, best["density"]), result.log


class _AllFell(Empty):
    pass


def label_propagation(vertices: DataFrame, edges: DataFrame, rounds: int = 5, **options) -> LoopResult:
    """(vid, label): each takes the most frequent label among its neighbours, the lowest of several."""

    def step(now: DataFrame, ctx: Context) -> DataFrame:
        votes = ctx.follow("edges", now).groupBy("dst", "label").agg(F.count(F.lit(1)).alias("_n"))
        won = votes.groupBy(F.col("dst").alias("_v")).agg(F.max(F.struct("_n", (-F.col("label")).alias("_l"))).alias("_w")).select("_v", (-F.col("_w._l")).alias("_new"))
        return now.join(won, F.col("vid") == F.col("_v"), "left").select("vid", F.coalesce("_new", "label").alias("label"), F.col("label").alias("_was"))

    return bulk_iterate(
        vertices.select("vid", F.col("vid").alias("label")), step, until=Unchanged(), max_rounds=rounds, key=("vid",),
        static={"edges": (edges.select("src", "dst"), ("src",))}, measures={"changes": F.sum((F.col("label") != F.col("_was")).cast("int"))}, **options,
    )


def clustering(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """(vid, triangles, coefficient): closed share of each vertex's pairs of neighbours."""
    corner = triangles(edges).select(F.explode(F.array("a", "b", "c")).alias("_v")).groupBy("_v").agg(F.count(F.lit(1)).alias("_t"))
    deg = degrees(vertices, edges)
    pairs = F.col("deg") * (F.col("deg") - 1) / 2
    t = F.coalesce("_t", F.lit(0)).cast("long")
    return deg.join(corner, F.col("vid") == F.col("_v"), "left").select("vid", t.alias("triangles"), F.when(pairs > 0, t / pairs).otherwise(0.0).alias("coefficient"))


