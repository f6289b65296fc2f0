"""Bulk loops: each round recomputes the whole partial solution from the last one."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame

from .convergence import Condition, Rounds, any_of
from .driver import LoopDriver, LoopResult, RoundLog, cut, cut_measured, place, release, same_schema, scope
from .resume import save_round
from .static import Fixed, Static, prepare


@dataclass
class Context:
    """What a step sees besides its data."""

    round: int
    static: dict[str, DataFrame] = field(default_factory=dict)
    last: dict[str, float] = field(default_factory=dict)  # measures of the round before
    state: DataFrame | None = None
    frontier: DataFrame | None = None
    fixed: dict[str, Fixed] = field(default_factory=dict, repr=False)
    look: Callable[[DataFrame], DataFrame] | None = field(default=None, repr=False)

    def follow(self, name: str, frontier: DataFrame, on: str = "vid") -> DataFrame:
        """``frontier`` joined with the static input ``name`` on its key, hubs spread (see ``static``)."""
        return self.fixed[name].follow(frontier, on)

    def lookup(self, keys: DataFrame) -> DataFrame:
        """The state's entries of just the given keys; base and layers are each restricted where they lie."""
        return self.look(keys) if self.look else self.state.join(keys, keys.columns, "left_semi")


def context(number: int, fixed: dict[str, Fixed], last: dict[str, float], **more) -> Context:
    return Context(number, {n: f.df for n, f in fixed.items()}, last, fixed=fixed, **more)


def bulk_iterate(
    initial: DataFrame,
    step: Callable[[DataFrame, Context], DataFrame],
    *,
    until: Condition,
    max_rounds: int | None = None,
    key: tuple[str, ...] = (),
    static: Static | None = None,
    measures: dict[str, Column] | None = None,
    partitions: int | None = None,
    hoisted: bool = True,
    log: RoundLog | None = None,
    on_round: Callable[[int, DataFrame], None] | None = None,
    checkpoint_to: str | None = None,
    first_round: int = 0,
) -> LoopResult:
    """Iterate ``step`` until a condition holds; only a ``max_rounds`` that the caller gives ends it earlier.

    A step may return helper columns besides the state's; ``measures`` are
    aggregates over the step's whole output, taken in the job that computes it,
    and only the state's columns go on.  ``static`` inputs are given with the
    key they are joined on.  ``partitions`` follows from the sizes if not given.
    With ``checkpoint_to`` each round's result is kept; see ``resume``.
    """
    spark = initial.sparkSession
    columns = initial.columns
    driver = LoopDriver(spark, log)
    driver.number = first_round
    stop = any_of(until, Rounds(max_rounds))
    ready = prepare(initial, static, partitions, hoisted)
    with scope(spark, ready.partitions):
        fixed = ready.hoist(hoisted)
        held = now = cut(place(ready.state, ready.partitions, *key) if key else ready.state)
        while not stop.met(driver.log):
            number = driver.begin()
            last = driver.log.last()
            out = step(now, context(number, fixed, last.metrics if last else {}))
            same_schema(initial, out.select(*[c for c in columns if c in out.columns]), "the step's result")
            new, values = cut_measured(out, **measures) if measures else (cut(out), {})
            release(held)
            held, now = new, new.select(*columns)
            driver.end(**{n: 0.0 if v is None else float(v) for n, v in values.items()})
            if on_round:
                on_round(number, now)
            if checkpoint_to:
                save_round(checkpoint_to, number, state=now)
        driver.finish()
        for d in fixed.values() if hoisted else ():
            d.release()
    return LoopResult(now, driver.log, str(until) if until.met(driver.log) else "max_rounds")
