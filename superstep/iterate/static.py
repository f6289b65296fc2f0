"""Loop-invariant inputs: sized, computed, placed and kept once, before the first round.

How many partitions a loop has follows from the rows and widths of what it
holds.  Inputs that take work are computed under the session's own settings
(adaptive execution on) and counted as they are written; only then are they
placed.  A placed input is a reliable cut with a cached copy on top: rounds read
the copy, and a lost executor's part of it is read again from the cut.

A *hub* is a key with more rows than a few partitions should hold.  Its rows
are kept apart, spread evenly, and met by the few frontier rows of hubs, sent
to every task; there are at most as many hubs as partitions.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .. import scratch
from ..catalog import partitions_for
from .driver import cut, place, release

#: Rows of one key beyond which it is a hub.
HUB_ROWS = 10_000_000

Static = dict[str, tuple[DataFrame, tuple[str, ...]]]


def width(df: DataFrame) -> int:
    """Bytes of a row, about."""
    return 8 + df._jdf.schema().defaultSize()


def sized(df: DataFrame) -> tuple[DataFrame, int]:
    """``df`` and its number of rows.  What takes a shuffle is computed once, to a table, and counted on the way."""
    if "Exchange" not in df._jdf.queryExecution().executedPlan().toString():
        return df, df.count()
    seen = Observation()
    out = scratch.materialize(df.observe(seen, F.count(F.lit(1)).alias("rows")), "sized", "snappy")
    return out, seen.get["rows"]


@dataclass
class Fixed:
    """An input in the loop's layout; ``rest`` is without the hubs' rows."""

    df: DataFrame
    key: tuple[str, ...]
    rest: DataFrame | None = None
    hubs: DataFrame | None = None
    spread: DataFrame | None = None

    def follow(self, frontier: DataFrame, on: str) -> DataFrame:
        """Rows of the frontier with the rows of this input that have their key: no exchange on this side."""
        key = self.key[0]
        if self.hubs is None:
            return frontier.join(self.df.hint("merge"), F.col(on) == self.df[key])
        few = frontier.join(F.broadcast(self.hubs), F.col(on) == F.col("_hub"), "left_semi")
        near = frontier.join(self.rest.hint("merge"), F.col(on) == self.rest[key])
        return near.unionByName(self.spread.join(F.broadcast(few), F.col(on) == self.spread[key]).select(near.columns))

    def release(self) -> None:
        for d in (self.df, self.rest, self.spread):
            release(d)


def hoist(df: DataFrame, partitions: int, *key: str, enabled: bool = True, rows: int | None = None, hub_rows: int | None = None) -> Fixed:
    """``df`` laid out for the loop's joins on ``key``.  ``enabled=False`` leaves it to be recomputed each round (an ablation)."""
    if not enabled:
        return Fixed(df, key)
    if not key:
        return Fixed(cut(df).persist(StorageLevel.MEMORY_AND_DISK), key)
    most = HUB_ROWS if hub_rows is None else hub_rows
    if rows is not None and rows > most:  # else there is none
        hubs = df.groupBy(F.col(key[0]).alias("_hub")).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") > most).select("_hub")
        hubs = scratch.materialize(hubs, "hubs")
        if not hubs.isEmpty():
            met = F.col(key[0]) == F.col("_hub")
            rest = cut(place(df.join(F.broadcast(hubs), met, "left_anti"), partitions, *key)).persist(StorageLevel.MEMORY_AND_DISK)
            spread = cut(df.join(F.broadcast(hubs), met, "left_semi").repartition(partitions)).persist(StorageLevel.MEMORY_AND_DISK)
            return Fixed(rest.unionByName(spread), key, rest, hubs, spread)
    return Fixed(cut(place(df, partitions, *key)).persist(StorageLevel.MEMORY_AND_DISK), key)


@dataclass
class Prepared:
    partitions: int
    inputs: dict[str, tuple[DataFrame, tuple[str, ...], int | None]]
    state: DataFrame

    def hoist(self, enabled: bool, hub_rows: int | None = None) -> dict[str, Fixed]:
        """To be called in the loop's scope."""
        return {n: hoist(d, self.partitions, *k, enabled=enabled, rows=rows, hub_rows=hub_rows) for n, (d, k, rows) in self.inputs.items()}


def prepare(state: DataFrame, static: Static | None, partitions: int | None, enabled: bool = True) -> Prepared:
    """Sizes of what the loop holds, taken outside of its scope; ``partitions`` if given is kept."""
    static = static or {}
    if partitions is not None:
        return Prepared(partitions, {n: (d, k, None) for n, (d, k) in static.items()}, state)
    inputs, needs = {}, []
    for name, (d, k) in static.items():
        ready, rows = sized(d)
        inputs[name] = (ready if enabled else d, k, rows)
        needs.append(partitions_for(rows, width(d)))
    ready, rows = sized(state)
    return Prepared(max([partitions_for(rows, width(state)), *needs]), inputs, ready)
