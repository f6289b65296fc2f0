"""Vertex programs in opaque Python: arbitrary compute over the list of messages."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.build import Graph
from ..iterate.bulk import Context
from ..iterate.driver import LoopResult
from ..iterate.workset import workset_iterate
from .program import arcs_of


class PandasVertexProgram:
    """``compute(vid, value, messages)`` returns the new value, or None to keep silent.  ``value_type`` is the type of values and messages."""

    value_type = "double"

    def message(self, value: float, weight: float) -> float:
        return value

    def compute(self, vid: int, value: float | None, messages: list[float]) -> float | None:
        raise NotImplementedError


def run(graph: Graph, program: PandasVertexProgram, start: DataFrame, *, direction: str = "out", max_rounds: int | None = None, **options) -> LoopResult:
    """(vid, value); ``start`` gives the first values, all of which speak in the first round."""
    arcs = arcs_of(graph.edges, direction)

    whole = program.value_type in ("long", "bigint", "int")
    of = int if whole else float
    none = pd.DataFrame({"vid": pd.Series(dtype="int64"), "value": pd.Series(dtype="int64" if whole else "float64")})

    def said(batches):
        for rows in batches:
            yield pd.DataFrame({"vid": rows["dst"], "m": [program.message(v, w) for v, w in zip(rows["value"], rows["w"])]})

    def gather(key: tuple, old: pd.DataFrame, heard: pd.DataFrame) -> pd.DataFrame:
        if heard.empty:
            return none
        value = None if old.empty else of(old["value"].iloc[0])
        new = program.compute(int(key[0]), value, heard["m"].tolist())
        return none if new is None else pd.DataFrame({"vid": [key[0]], "value": [of(new)]})

    def step(ctx: Context) -> DataFrame:
        sent = ctx.follow("arcs", ctx.frontier).select("dst", "value", "w").mapInPandas(said, f"vid long, m {program.value_type}")
        # only who is spoken to goes through Python
        near = ctx.lookup(ctx.follow("arcs", ctx.frontier).select(F.col("dst").alias("vid")))
        return near.groupBy("vid").cogroup(sent.groupBy("vid")).applyInPandas(gather, f"vid long, value {program.value_type}")

    return workset_iterate(start, start, ["vid"], step, static={"arcs": (arcs, ("src",))}, max_rounds=max_rounds, **options)
