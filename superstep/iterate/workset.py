"""Workset loops: a keyed state, a working set that drives each round, deltas.

``workset_iterate`` is the general form: a step gets state and working set and
returns the delta and the next working set, which may differ in schema.
``propagate`` is the special case in which the delta is the next working set.
There one job a round yields all that the next one needs.  With the ``rewrite``
store every entry carries a flag that says whether it changed in the last
round, the working set is the flagged entries, and the candidates are merged by
a co-partitioned join into a state that is written whole.  With ``layers`` only
accepted entries are written: candidates look their entries up in base and
layers, and cold entries stay where they are.  Either plan holds nothing that
differs from round to round, so its generated code is compiled once.

Counts, checks and measures are taken in the jobs that compute the rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bulk import Context, context
from .convergence import Condition, Empty, Rounds, any_of
from .driver import LoopDriver, LoopResult, RoundLog, cut, cut_measured, place, release, same_schema, scope
from .resume import resume, save_round
from .state import SolutionSet, cut_unique, looked_up
from .static import Static, prepare

__all__ = ["propagate", "resume", "workset_iterate"]

#: A working set of more rows is never broadcast.
BROADCAST_ROWS = 500_000
#: Entries from which ``store="auto"`` keeps the state in layers.
COLD_ROWS = 2_000_000


def workset_iterate(
    state0: DataFrame,
    frontier0: DataFrame,
    key: list[str],
    step: Callable[[Context], DataFrame | tuple[DataFrame, DataFrame]],
    *,
    merge: str = "replace",
    store: str = "rewrite",
    until: Condition | None = None,
    max_rounds: int | None = None,
    static: Static | None = None,
    partitions: int | None = None,
    hoisted: bool = True,
    log: RoundLog | None = None,
    on_round: Callable[[int, DataFrame], None] | None = None,
    active: Column | None = None,
    checkpoint_to: str | None = None,
    first_round: int = 0,
) -> LoopResult:
    """Iterate until the working set is empty (or ``until``); only a ``max_rounds`` that the caller gives ends it earlier.

    The step reads ``ctx.state``, ``ctx.frontier`` and ``ctx.static`` (or just
    what it needs by ``ctx.lookup(keys)`` and ``ctx.follow(name, frontier)``);
    all are those of the round before, so no round sees its own writes.  If it
    returns one DataFrame, that is delta and next working set, evaluated once.
    ``active`` is a condition on working-set rows: a set without an active row
    is empty.  With ``checkpoint_to`` each round's state and working set are
    kept; ``resume.resume_tables`` reads the last ones back.
    """
    spark = state0.sparkSession
    driver = LoopDriver(spark, log)
    driver.number = first_round
    stop = any_of(Empty(), until or Empty(), Rounds(max_rounds))
    values = [c for c in state0.columns if c not in key]
    ready = prepare(state0, static, partitions, hoisted)
    n = ready.partitions
    alive = F.count(F.lit(1)) if active is None else F.coalesce(F.sum(active.cast("int")), F.lit(0))
    with scope(spark, n):
        fixed = ready.hoist(hoisted)
        state = SolutionSet(ready.state.select(*state0.columns), key, n, store)
        try:
            shared = [k for k in key if k in frontier0.columns]
            frontier, seen = cut_measured(place(frontier0, n, *shared) if shared else frontier0, alive=alive)
            size = seen["alive"]
            owned = frontier
            while size and not stop.met(driver.log):
                number = driver.begin()
                out = step(context(number, fixed, {"frontier": size}, state=state.df, frontier=frontier, look=state.lookup))
                delta, following = out if isinstance(out, tuple) else (out, None)
                same_schema(state0, delta.drop("_drop"), "the delta")
                delta, seen = cut_unique(delta, key, values, merge, "the delta")
                changes, new_size = seen["rows"], seen["rows"]
                if following is None:
                    following = delta.select(*state0.columns)
                    keeper = delta
                else:
                    following, seen = cut_measured(following, alive=alive)
                    new_size, keeper = seen["alive"], following
                before = state.written
                if changes:
                    state.apply(delta, merge, changes, resolved=True)
                driver.end(frontier=new_size, changes=changes, consumed=size, written=state.written - before)
                if on_round:
                    on_round(number, delta.drop("_n"))
                for old in (owned, delta):
                    if old is not keeper and not state.holds(old):
                        release(old)
                frontier, owned, size = following, keeper, new_size
                if checkpoint_to:
                    save_round(checkpoint_to, number, state=state.df, frontier=frontier)
            driver.finish()
            if not state.holds(owned):
                release(owned)
            df = state.close()
        except BaseException:
            state.discard()
            raise
        finally:
            for d in fixed.values() if hoisted else ():
                d.release()
    return LoopResult(df.select(*state0.columns), driver.log, "Empty" if not size else "max_rounds")


def propagate(
    state0: DataFrame,
    key: str,
    propose: Callable[[DataFrame, Context], DataFrame],
    accept: Callable[[dict[str, Column], dict[str, Column]], Column],
    *,
    update: Callable[[dict[str, Column], dict[str, Column]], dict[str, Column]] | None = None,
    insert: bool = False,
    until: Condition | None = None,
    max_rounds: int | None = None,
    static: Static | None = None,
    partitions: int | None = None,
    hoisted: bool = True,
    strategy: str = "merge",
    dense_ratio: float = 0.2,
    store: str = "auto",
    log: RoundLog | None = None,
    checkpoint_to: str | None = None,
    first_round: int = 0,
    check: bool = True,
    measures: dict[str, Column] | None = None,
    hub_rows: int | None = None,
) -> LoopResult:
    """Iterate proposals to neighbours until none is accepted; only a ``max_rounds`` that the caller gives ends it earlier.

    ``propose(frontier, ctx)`` returns one row for each target: the key and the
    proposed values.  ``accept(old, new)`` decides; old values are null for a
    key that the state lacks (``insert``).  ``update`` computes the values that
    are stored, by default the proposed ones.  ``strategy`` is ``merge``,
    ``broadcast`` (the working set is sent to all tasks when it is less than
    ``dense_ratio`` of the state and of ``BROADCAST_ROWS``), ``bulk`` (every entry proposes each round) or
    ``auto`` (bulk while the working set is at least ``dense_ratio`` of the state).
    ``store`` is ``rewrite``, ``layers``, or ``auto``: layers from ``COLD_ROWS`` entries on.
    An initial state may have a boolean ``hot`` that names its first working set
    (all entries without it); the result has ``hot`` too.  ``measures`` are
    aggregates over the state (with layers: over the entries that changed).
    """
    spark = state0.sparkSession
    values = [c for c in state0.columns if c not in (key, "hot")]
    driver = LoopDriver(spark, log)
    driver.number = first_round
    stop = any_of(Empty(), until or Empty(), Rounds(max_rounds))
    ready = prepare(state0, static, partitions, hoisted)
    count = F.count(F.lit(1))
    more = measures or {}
    with scope(spark, ready.partitions):
        fixed = ready.hoist(hoisted, hub_rows)
        flagged = ready.state if "hot" in state0.columns else ready.state.withColumn("hot", F.lit(True))
        flagged = flagged.select(key, *values, "hot")
        hot = F.sum(F.col("hot").cast("int"))
        if check:
            state, seen = cut_unique(flagged, [key], [*values, "hot"], "replace", "the state", ready.partitions, hot=hot)
        else:
            state, seen = cut_measured(place(flagged, ready.partitions, key), rows=count, hot=hot)
        total, size = seen["rows"], seen["hot"] or 0
        rounds = _layered if store == "layers" or (store == "auto" and strategy not in ("auto", "bulk") and total >= COLD_ROWS) else _rewritten
        try:
            state, size = rounds(
                state, total, size, key, values, propose, accept, update, insert, stop, driver, fixed, strategy, dense_ratio, more, checkpoint_to, ready.partitions, state0
            )
            driver.finish()
        finally:
            for d in fixed.values() if hoisted else ():
                d.release()
    return LoopResult(state.drop("_n") if "_n" in state.columns else state, driver.log, "Empty" if not size else "max_rounds")


def _offered(new: DataFrame, key: str, values: list[str]) -> DataFrame:
    return new.select(F.col(key).alias("_key"), *[F.col(v).alias(f"_new_{v}") for v in values])


def _rewritten(state, total, size, key, values, propose, accept, update, insert, stop, driver, fixed, strategy, dense_ratio, more, checkpoint_to, partitions, state0):
    """Rounds that write the whole state, flags and all, in one job each."""
    while size and not stop.met(driver.log):
        number = driver.begin()
        dense = strategy == "bulk" or (strategy == "auto" and size >= dense_ratio * total)
        active = state if dense else state.where("hot")
        frontier = active.select(key, *values)
        if strategy == "broadcast" and size < dense_ratio * max(1, total) and size <= BROADCAST_ROWS:
            frontier = F.broadcast(frontier)
        new = propose(frontier, context(number, fixed, {"frontier": size}, state=state.select(key, *values)))
        same_schema(state0.select(key, *values), new.select(key, *[v for v in values if v in new.columns]), "a proposal")
        offered = _offered(new, key, values)
        joined = state.join(offered.hint("merge"), F.col(key) == F.col("_key"), "left")
        a, b = {v: F.col(v) for v in values}, {v: F.col(f"_new_{v}") for v in values}
        yes = F.col("_key").isNotNull() & F.coalesce(accept(a, b), F.lit(False))
        stored = b if update is None else update(a, b)
        following = joined.select(key, *[F.when(yes, stored[v]).otherwise(F.col(v)).alias(v) for v in values], yes.alias("hot"))
        if insert:  # a refused proposal for an unknown key is no entry
            unknown = offered.join(state.select(key).hint("merge"), F.col("_key") == F.col(key), "left_anti")
            none = {v: F.lit(None).cast(state.schema[v].dataType) for v in values}
            first = b if update is None else update(none, b)
            fresh = unknown.where(F.coalesce(accept(none, b), F.lit(False))).select(F.col("_key").alias(key), *[first[v].alias(v) for v in values], F.lit(True).alias("hot"))
            # both are placed alike, so their union is
            following = following.unionByName(fresh).sortWithinPartitions(key)
        old, before = state, total
        state, seen = cut_measured(following, _total=F.count(F.lit(1)), _changed=F.sum(F.col("hot").cast("int")), **more)
        total, changed = seen["_total"], seen["_changed"] or 0
        release(old)
        driver.end(frontier=changed, changes=changed, consumed=before if dense else size, written=total, **{n: float(seen[n] or 0) for n in more})
        size = changed
        if checkpoint_to:
            save_round(checkpoint_to, number, state=state)
    return state, size


def _layered(state, total, size, key, values, propose, accept, update, insert, stop, driver, fixed, strategy, dense_ratio, more, checkpoint_to, partitions, state0):
    """Rounds that write accepted entries only: a layer each, found again by co-partitioned lookups."""
    frontier = state.where("hot").select(key, *values)
    kept = SolutionSet.around(state.select(key, *values), state, [key], partitions, total)
    owned = None
    while size and not stop.met(driver.log):
        number = driver.begin()
        sent = F.broadcast(frontier) if strategy == "broadcast" and size < dense_ratio * max(1, total) and size <= BROADCAST_ROWS else frontier
        new = propose(sent, context(number, fixed, {"frontier": size}, state=kept.df, look=kept.lookup))
        same_schema(state0.select(key, *values), new.select(key, *[v for v in values if v in new.columns]), "a proposal")
        known = looked_up(kept.parts, [key], values, new, tuple(F.col(v).alias(f"_new_{v}") for v in values))
        a, b = {v: F.col(v) for v in values}, {v: F.col(f"_new_{v}") for v in values}
        yes = F.coalesce(accept(a, b), F.lit(False))
        if not insert:
            yes = yes & F.col("_known")
        stored = b if update is None else update(a, b)
        accepted = known.where(yes).select(key, *[stored[v].alias(v) for v in values], (~F.col("_known")).alias("_fresh")).sortWithinPartitions(key)
        delta, seen = cut_measured(accepted, _changed=F.count(F.lit(1)), _fresh=F.sum(F.col("_fresh").cast("int")), **more)
        changed = seen["_changed"]
        total += seen["_fresh"] or 0
        before = kept.written
        if changed:
            kept.apply(delta.select(key, *values), size=changed, resolved=True, files=delta)
        if not kept.holds(owned):
            release(owned)
        owned = delta
        driver.end(frontier=changed, changes=changed, consumed=size, written=kept.written - before, **{n: float(seen[n] or 0) for n in more})
        frontier, size = delta.select(key, *values), changed
        if checkpoint_to:
            hot = frontier.select(F.col(key).alias("_hot"))
            save_round(checkpoint_to, number, state=kept.df.join(hot, F.col(key) == F.col("_hot"), "left").select(key, *values, F.col("_hot").isNotNull().alias("hot")))
    whole = kept.df
    if size:  # cut short: the last working set stays marked
        hot = frontier.select(F.col(key).alias("_hot"))
        whole = whole.join(hot.hint("merge"), F.col(key) == F.col("_hot"), "left").select(key, *values, F.col("_hot").isNotNull().alias("hot"))
    else:
        whole = whole.select(key, *values, F.lit(False).alias("hot"))
    out = cut(whole)
    kept.discard()
    release(owned)
    return out, size
