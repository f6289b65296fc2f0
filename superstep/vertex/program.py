"""Vertex programs: what a vertex holds, says, gathers and becomes.

The hooks return Column expressions, so a program only fills in a fixed
dataflow, and everything that holds for the dataflow (placement, caching,
strategies, monitoring) holds for the program.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph.build import Graph, symmetrize
from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Condition, Rounds
from ..iterate.driver import LoopResult
from ..iterate.workset import propagate
from ..flow import operators as flow
from ..plan.program import BulkProgram, Program, WorksetProgram


class VertexProgram:
    """Base of programs; ``value`` is a vertex's value, ``message`` the combined message."""

    insert = False  # whether a message may wake a vertex that has no value yet
    every_round = False  # whether all vertices speak each round

    def initial(self, vid: Column) -> Column:
        raise NotImplementedError

    def send(self, value: Column, weight: Column, dst: Column) -> Column:
        """The message along an arc."""
        raise NotImplementedError

    def combine(self, message: Column) -> Column:
        """An aggregate of the messages to one vertex."""
        raise NotImplementedError

    def apply(self, value: Column, message: Column) -> Column:
        """The new value.  A vertex whose value stays the same falls silent."""
        raise NotImplementedError

    def aggregates(self) -> dict[str, Column]:
        """Aggregates over all vertices (``vid``, ``value`` and their attributes), taken at the end of each round."""
        return {}

    def apply_with(self, value: Column, message: Column, totals: dict[str, Column]) -> Column:
        """``apply`` of a program that reads the aggregates of the round before."""
        return self.apply(value, message)

    def speaks(self, value: Column) -> Column:
        """Whether an active vertex sends messages."""
        return F.lit(True)

    def wakes(self, value: Column, message: Column) -> Column:
        """Whether the message changes the vertex."""
        return ~self.apply(value, message).eqNullSafe(value)


@dataclass
class MinLabel(VertexProgram):
    """Connected components."""

    def initial(self, vid):
        return vid

    def send(self, value, weight, dst):
        return value

    def combine(self, message):
        return F.min(message)

    def apply(self, value, message):
        return F.least(value, message)

    def wakes(self, value, message):
        return message < value


@dataclass
class Distance(VertexProgram):
    """Shortest paths from the vertices that start with a value."""

    insert = True

    def initial(self, vid):
        return F.lit(0.0)

    def send(self, value, weight, dst):
        return value + weight

    def combine(self, message):
        return F.min(message)

    def apply(self, value, message):
        return F.least(value, message)

    def wakes(self, value, message):
        return value.isNull() | (message < value)


@dataclass
class RankProgram(VertexProgram):
    """PageRank without dangling mass: every vertex speaks in every round; weights are shares."""

    n: int
    damping: float = 0.85
    every_round = True

    def initial(self, vid):
        return F.lit(1.0 / self.n)

    def send(self, value, weight, dst):
        return value * weight

    def combine(self, message):
        return F.sum(message)

    def apply(self, value, message):
        return (1 - self.damping) / self.n + self.damping * F.coalesce(message, F.lit(0.0))


@dataclass
class SpreadRank(RankProgram):
    """PageRank in which vertices without arcs (attribute ``dangling``) spread their rank over all: an aggregate carries it."""

    def aggregates(self):
        return {"lost": F.sum(F.when(F.col("dangling"), F.col("value")).otherwise(0.0))}

    def apply_with(self, value, message, totals):
        return self.apply(value, message) + self.damping * totals["lost"] / self.n


@dataclass
class Threshold(VertexProgram):
    """k-core: value = remaining degree; a vertex that falls below k speaks once, and lowers its neighbours."""

    k: int

    def initial(self, vid):
        raise ValueError("start from degrees")

    def send(self, value, weight, dst):
        return F.lit(1).cast("long")

    def combine(self, message):
        return F.sum(message)

    def apply(self, value, message):
        return value - message

    def speaks(self, value):
        return value < self.k

    def wakes(self, value, message):
        return value >= self.k


def arcs_of(edges: DataFrame, direction: str) -> DataFrame:
    """src, dst, w along which messages go."""
    weighted = edges.select("src", "dst", (F.col("w") if "w" in edges.columns else F.lit(1.0)).cast("double").alias("w"))
    if direction == "out":
        return weighted
    if direction == "in":
        return weighted.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
    if direction == "both":
        return symmetrize(weighted)
    raise ValueError("direction is out, in or both")


def _values(graph: Graph, program: VertexProgram, start: DataFrame | None) -> DataFrame:
    return start if start is not None else graph.vertices.select("vid", program.initial(F.col("vid")).alias("value"))


def dataflow(graph: Graph, program: VertexProgram, *, start: DataFrame | None = None, direction: str = "out") -> Program:
    """The program as a graph of operators: what it is analysed and shown as, and one way to run it."""
    values = _values(graph, program, start).select("vid", "value")
    arcs = flow.source(arcs_of(graph.edges, direction), "arcs")
    speaking = flow.frontier(values, name="values" if program.every_round else "active")
    who = speaking.keyed("vid") if program.every_round else speaking
    said = flow.match(
        who.map([F.col("vid"), F.col("value")], where=program.speaks(F.col("value")), name="speakers"),
        arcs, ("vid", "src"), [F.col("r_dst").alias("vid"), program.send(F.col("l_value"), F.col("r_w"), F.col("r_dst")).alias("m")], name="messages",
    )
    heard = said.reduce(["vid"], name="combined", value=program.combine(F.col("m")))
    if program.every_round:
        new = flow.match(who, heard, ("vid", "vid"), [F.col("l_vid").alias("vid"), program.apply(F.col("l_value"), F.col("r_value")).alias("value"), F.col("l_value").alias("_was")], optional=True, name="new values")
        return BulkProgram(who, new, ("vid",), {"l1": F.sum(F.abs(F.col("value") - F.col("_was")))})
    known = flow.state(values, ["vid"])
    delta = flow.match(
        heard, known, ("vid", "vid"), [F.col("l_vid").alias("vid"), F.coalesce(program.apply(F.col("r_value"), F.col("l_value")), F.col("l_value")).alias("value")],
        when=program.wakes(F.col("r_value"), F.col("l_value")), optional=program.insert, name="changed", factor=0.5,
    )
    return WorksetProgram(known, speaking, delta, delta, ("vid",))


def run(
    graph: Graph,
    program: VertexProgram,
    *,
    start: DataFrame | None = None,
    direction: str = "out",
    attributes: DataFrame | None = None,
    max_rounds: int | None = None,
    until: Condition | None = None,
    through: str = "propagate",
    **options,
) -> LoopResult:
    """(vid, value) when all vertices are silent.  ``start`` (vid, value) replaces the initial values.

    ``through="dataflow"`` runs the program's operator graph (see ``dataflow``); the other way fuses
    state and working set, and has the same result.  ``attributes`` (vid, ...) are constants of the
    vertices that aggregates may read; aggregates are for programs in which all vertices speak.
    """
    if through == "dataflow":
        shown = dataflow(graph, program, start=start, direction=direction)
        more = {"until": until or Rounds(20)} if program.every_round else {"until": until}
        return shown.run(max_rounds=max_rounds, **more, **options)
    arcs = arcs_of(graph.edges, direction)
    values = _values(graph, program, start)

    def messages(speaking: DataFrame, ctx: Context) -> DataFrame:
        sent = ctx.follow("arcs", speaking.where(program.speaks(F.col("value"))))
        said = sent.select(F.col("dst").alias("_to"), program.send(F.col("value"), F.col("w"), F.col("dst")).alias("_m"))
        return said.groupBy(F.col("_to").alias("vid")).agg(program.combine(F.col("_m")).alias("value"))

    static = {"arcs": (arcs, ("src",))}
    totals = program.aggregates()
    if program.every_round:
        extra = []
        if attributes is not None:
            extra = [c for c in attributes.columns if c != "vid"]
            values = values.join(attributes.select("vid", *extra), "vid", "left")
        first = {}
        if totals:
            row = values.agg(*[c.alias(n) for n, c in totals.items()]).first()
            first = {n: float(row[n] or 0) for n in totals}

        def step(now: DataFrame, ctx: Context) -> DataFrame:
            heard = messages(now.select("vid", "value"), ctx).select(F.col("vid").alias("_v"), F.col("value").alias("_m"))
            known = {n: F.lit(ctx.last.get(f"total {n}", first[n])) for n in totals}
            new = program.apply_with(F.col("value"), F.col("_m"), known)
            return now.join(heard.hint("merge"), F.col("vid") == F.col("_v"), "left").select("vid", new.alias("value"), *extra, F.col("value").alias("_was"))

        done = bulk_iterate(
            values, step, until=until or Rounds(20), max_rounds=max_rounds, key=("vid",), static=static,
            measures={"l1": F.sum(F.abs(F.col("value") - F.col("_was"))), **{f"total {n}": c for n, c in totals.items()}}, **options,
        )
        done.df = done.df.select("vid", "value")
        return done
    if totals:
        raise ValueError("aggregates are for programs in which all vertices speak each round")
    return propagate(
        values, "vid", messages,
        lambda old, new: program.wakes(old["value"], new["value"]),
        update=lambda old, new: {"value": program.apply(old["value"], new["value"])},
        insert=program.insert, static=static, max_rounds=max_rounds, until=until, **options,
    )
