"""Loop programs written with the operators: analysed, optimised, then run.

A program's inputs are counted once, before it is planned.  Each round it is
planned again with the size of its working set, and joins take another
strategy when that makes another one cheaper.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..flow import operators as flow
from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Condition
from ..iterate.driver import LoopResult
from ..iterate.workset import workset_iterate
from .analysis import Plan, analyse, hints, measure, reassociate, topological


def _cached(plan: Plan) -> dict:
    return {f"n{n.id}": (flow.lower(n), plan.layout.get(n.id, ())) for n in plan.cached}


@dataclass
class WorksetProgram:
    """``delta`` and ``following`` are graphs over the markers ``state`` and ``frontier``.  The same node for both is evaluated once."""

    state: flow.Node
    frontier: flow.Node
    delta: flow.Node
    following: flow.Node
    key: tuple[str, ...]
    merge: str = "replace"
    strategies: list[dict[str, str]] = field(default_factory=list)  # of each round's matches, in the last run

    def _roots(self) -> tuple[flow.Node, ...]:
        return (self.delta,) if self.delta is self.following else (self.delta, self.following)

    def optimized(self, rounds: float = 10) -> "WorksetProgram":
        """The program with chains of static matches pushed out of the loop, where that is cheaper."""
        measure(*self._roots())
        new = reassociate(self._roots(), rounds)
        return WorksetProgram(self.state, self.frontier, new[0], new[-1], self.key, self.merge)

    def plan(self, **options) -> Plan:
        measure(*self._roots())
        return analyse(*self._roots(), **options)

    def run(self, *, partitions: int | None = None, store: str = "rewrite", hoist: bool = True, max_rounds: int | None = None, until: Condition | None = None, **options) -> LoopResult:
        chosen = {"executors": partitions or 4, "hoist": hoist, "store": store}
        plan = self.plan(**chosen)
        self.strategies.clear()

        def step(ctx: Context):
            now = self.plan(**chosen, rows_of={self.frontier.id: float(ctx.last["frontier"])})
            self.strategies.append({c.node.name: c.strategy for c in now.nodes if c.node.op == "match"})
            bound = {self.state.id: ctx.state, self.frontier.id: ctx.frontier} | {n.id: ctx.static[f"n{n.id}"] for n in plan.cached}
            seen: dict[int, DataFrame] = {}
            delta = flow.lower(self.delta, bound, hints(now), seen)
            return delta if self.delta is self.following else (delta, flow.lower(self.following, bound, hints(now), seen))

        result = workset_iterate(self.state.data, self.frontier.data, list(self.key), step, merge=self.merge, store=store, static=_cached(plan), hoisted=hoist, partitions=partitions, max_rounds=max_rounds, until=until, **options)
        result.plan = plan
        return result


@dataclass
class BulkProgram:
    """``following`` is a graph over the marker ``partial``; ``measures`` are aggregates over its result."""

    partial: flow.Node
    following: flow.Node
    key: tuple[str, ...] = ()
    measures: dict[str, Column] = field(default_factory=dict)

    def optimized(self, rounds: float = 10) -> "BulkProgram":
        measure(self.following)
        return BulkProgram(self.partial, reassociate((self.following,), rounds)[0], self.key, self.measures)

    def plan(self, **options) -> Plan:
        measure(self.following)
        return analyse(self.following, **options)

    def run(self, *, until: Condition, partitions: int | None = None, hoist: bool = True, measures=None, max_rounds: int | None = None, **options) -> LoopResult:
        plan = self.plan(executors=partitions or 4, hoist=hoist)
        chosen = hints(plan)

        def step(now: DataFrame, ctx: Context) -> DataFrame:
            bound = {self.partial.id: now} | {n.id: ctx.static[f"n{n.id}"] for n in plan.cached}
            return flow.lower(self.following, bound, chosen)

        result = bulk_iterate(self.partial.data, step, until=until, key=self.key, static=_cached(plan), measures=measures or self.measures or None, partitions=partitions, hoisted=hoist, max_rounds=max_rounds, **options)
        result.plan = plan
        return result


Program = WorksetProgram | BulkProgram


def inputs(program: Program) -> list[str]:
    """Names of what a program reads."""
    roots = program._roots() if isinstance(program, WorksetProgram) else (program.following,)
    return [n.name for n in topological(roots) if n.op in ("source", "state", "frontier")]


def _rows(rows: tuple[float, float] | None) -> tuple[float | None, float | None]:
    return rows if rows is not None else (None, None)


def components_program(vertices: DataFrame, edges: DataFrame, rows: tuple[float, float] | None = None) -> WorksetProgram:
    """Connected components with match, argmin and conditional emit.  ``rows`` (vertices, edges) saves counting them."""
    of_vertices, of_edges = _rows(rows)
    start = vertices.select("vid", F.col("vid").alias("cid"))
    known = flow.state(start, ["vid"], of_vertices)
    changed = flow.frontier(start, of_vertices)
    arcs = flow.source(edges.select("src", "dst"), "edges", of_edges)
    offers = flow.match(changed, arcs, ("vid", "src"), [F.col("r_dst").alias("vid"), F.col("l_cid").alias("cid")], name="offers")
    least = offers.min_by(["vid"], "cid", name="least offer")
    delta = flow.match(least, known, ("vid", "vid"), [F.col("l_vid").alias("vid"), F.col("l_cid").alias("cid")], when=F.col("l_cid") < F.col("r_cid"), name="improved", factor=0.5)
    return WorksetProgram(known, changed, delta, delta, ("vid",))


def pagerank_program(vertices: DataFrame, links: DataFrame, n: int, damping: float = 0.85, rows: tuple[float, float] | None = None) -> BulkProgram:
    """PageRank without dangling mass."""
    of_vertices, of_edges = _rows(rows)
    partial = flow.frontier(vertices.select("vid", F.lit(1.0 / max(1, n)).alias("rank")), of_vertices, "ranks").keyed("vid")
    arcs = flow.source(links, "links", of_edges)
    nodes = flow.source(vertices.select("vid"), "vertices", of_vertices).keyed("vid")
    sent = flow.match(partial, arcs, ("vid", "src"), [F.col("r_dst").alias("vid"), (F.col("l_rank") * F.col("r_share")).alias("part")], name="contributions")
    got = flow.cogroup(nodes, sent, ("vid", "vid"), {"present": F.count(F.lit(1))}, {"flow": F.sum("part")}, name="arrivals")
    new = got.map([F.col("vid"), ((1 - damping) / max(1, n) + damping * F.coalesce(F.col("flow"), F.lit(0.0))).alias("rank")], where=F.col("present") > 0, name="new ranks")
    return BulkProgram(partial, new, ("vid",))


def paths_program(edges: DataFrame, sources: DataFrame, weight: str | None = None) -> WorksetProgram:
    """Shortest paths: the delta inserts vertices on their first distance and lowers it later."""
    start = sources.select("vid", F.lit(0.0).alias("dist")).distinct()
    known, changed = flow.state(start, ["vid"]), flow.frontier(start)
    arcs = flow.source(edges.select("src", "dst", (F.col(weight) if weight else F.lit(1.0)).cast("double").alias("w")), "edges")
    ways = flow.match(changed, arcs, ("vid", "src"), [F.col("r_dst").alias("vid"), (F.col("l_dist") + F.col("r_w")).alias("dist")], name="ways")
    least = ways.min_by(["vid"], "dist", name="shortest way")
    better = F.col("r_dist").isNull() | (F.col("l_dist") < F.col("r_dist"))
    delta = flow.match(least, known, ("vid", "vid"), [F.col("l_vid").alias("vid"), F.col("l_dist").alias("dist")], when=better, optional=True, name="improved", factor=0.5)
    return WorksetProgram(known, changed, delta, delta, ("vid",))


def core_program(vertices: DataFrame, edges: DataFrame, k: int) -> WorksetProgram:
    """k-core: the delta lowers degrees and removes vertices, the working set is who was removed."""
    from ..algorithms.dense import degrees

    start = degrees(vertices, edges)
    known = flow.state(start.where(F.col("deg") >= k), ["vid"])
    gone = flow.frontier(start.where(F.col("deg") < k).select("vid"), name="removed")
    arcs = flow.source(edges.select("src", "dst"), "edges")
    told = flow.match(gone, arcs, ("vid", "src"), [F.col("r_dst").alias("vid")], name="neighbours")
    losses = told.reduce(["vid"], name="losses", loss=F.count(F.lit(1)))
    left = F.col("r_deg") - F.col("l_loss")
    delta = flow.match(losses, known, ("vid", "vid"), [F.col("l_vid").alias("vid"), left.cast("long").alias("deg"), (left < k).alias("_drop")], name="lowered")
    following = delta.map([F.col("vid")], where=F.col("_drop"), name="removed now", factor=0.5)
    return WorksetProgram(known, gone, delta, following, ("vid",))


def descent_program(rows: DataFrame, d: int, lr: float, loss: str = "squared") -> BulkProgram:
    """Gradient descent: one model row meets every feature row, and the sums of all make the next one."""
    from ..algorithms.descent import _dot, _slope_and_loss

    spark = rows.sparkSession
    model = flow.frontier(spark.createDataFrame([([0.0] * d,)], "w array<double>"), name="model", single=True)
    data = flow.source(rows.select("x", "y"), "feature rows")
    scored = flow.cross(data, model, [F.col("l_x").alias("x"), F.col("l_y").alias("y"), _dot(F.col("l_x"), F.col("r_w")).alias("s")], name="scores")
    slope, cost = _slope_and_loss(loss, F.col("s"), F.col("y"))
    sums = scored.reduce([], name="gradient", n=F.count(F.lit(1)), c=F.sum(cost), **{f"g{j}": F.sum(slope * F.col("x")[j]) for j in range(d)})
    moved = F.array(*[F.col("l_w")[j] - lr * F.col(f"r_g{j}") / F.col("r_n") for j in range(d)])
    new = flow.cross(model, sums, [moved.alias("w"), (F.col("r_c") / F.col("r_n")).alias("_error")], name="new model")
    return BulkProgram(model, new, (), {"error": F.max("_error")})


def factor_program(ratings: DataFrame, rank: int, lr: float, reg: float = 0.0) -> BulkProgram:
    """Matrix factorization by gradient: factors of rows have even keys (2 id), of columns odd ones."""
    from ..algorithms.factorize import _dot, start_factor

    cells = ratings.select((2 * F.col("u")).alias("u"), (2 * F.col("i") + 1).alias("i"), "y")
    ids = cells.select(F.col("u").alias("key")).unionByName(cells.select(F.col("i").alias("key"))).distinct()
    first = F.array(*[start_factor(F.floor(F.col("key") / 2), j) for j in range(rank)])
    partial = flow.frontier(ids.select("key", first.alias("f")), name="factors").keyed("key")
    rated = flow.source(cells, "ratings")
    rows = flow.match(partial, rated, ("key", "u"), [F.col("r_u").alias("u"), F.col("r_i").alias("i"), F.col("r_y").alias("y"), F.col("l_f").alias("p")], name="with row factors")
    error = F.col("l_y") - _dot(F.col("l_p"), F.col("r_f"), rank)
    both = flow.match(rows, partial, ("i", "key"), [F.col("l_u").alias("u"), F.col("l_i").alias("i"), F.col("l_p").alias("p"), F.col("r_f").alias("q"), error.alias("e")], name="with both factors")
    mine = lambda key, other, name: both.map([F.col(key).alias("key"), F.col("e"), *[(F.col("e") * F.col(other)[j]).alias(f"g{j}") for j in range(rank)]], name=name)
    slopes = flow.union(mine("u", "q", "of rows"), mine("i", "p", "of columns"), name="slopes")
    sums = slopes.reduce(["key"], name="gradient", n=F.count(F.lit(1)), se=F.sum(F.col("e") * F.col("e")), **{f"g{j}": F.sum(f"g{j}") for j in range(rank)})
    moved = F.array(*[F.col("l_f")[j] + lr * (F.col(f"r_g{j}") / F.col("r_n") - reg * F.col("l_f")[j]) for j in range(rank)])
    new = flow.match(partial, sums, ("key", "key"), [F.col("l_key").alias("key"), moved.alias("f"), F.col("r_se").alias("_se"), F.col("r_n").alias("_n")], name="new factors")
    return BulkProgram(partial, new, ("key",), {"rmse": F.sqrt(F.sum("_se") / F.sum("_n"))})
