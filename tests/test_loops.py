"""Contracts of the loops and of the state."""

import inspect

import pytest
from pyspark.sql import functions as F

from superstep.algorithms import components as cc
from superstep.algorithms import paths
from superstep.iterate import driver
from superstep.iterate.bulk import bulk_iterate
from superstep.iterate.convergence import Deadline, Empty, Rounds, Threshold, Unchanged, all_of, any_of
from superstep.iterate.driver import LoopSchemaError, Round, RoundLog
from superstep.iterate.state import DuplicateKey, SolutionSet
from superstep.iterate.workset import propagate, resume, workset_iterate
from superstep.vertex import program as vx


def kv(spark, rows):
    return spark.createDataFrame(rows, "k long, v long")


def undirected(spark, pairs, vertices=None):
    e = spark.createDataFrame([p for a, b in pairs for p in ((a, b), (b, a))], "src long, dst long")
    ids = sorted(vertices if vertices is not None else {x for p in pairs for x in p})
    return spark.createDataFrame([(v,) for v in ids], "vid long"), e


def test_path_series_and_rounds(spark):
    v, e = undirected(spark, [(k, k + 1) for k in range(7)])
    for done in (cc.workset(v, e), cc.workset_general(v, e), cc.workset_general(v, e, "layers"), cc.bulk(v, e)):
        assert done.log.series("changes") == [7, 6, 5, 4, 3, 2, 1, 0]
        assert {r.vid: r.cid for r in done.df.collect()} == dict.fromkeys(range(8), 0)
    assert cc.workset(v, e).log.status == "finished"


def test_star_and_isolated(spark):
    v, e = undirected(spark, [(5, k) for k in range(5)])
    assert cc.workset(v, e).log.series("changes") == [1, 4, 0]
    v, e = undirected(spark, [(1, 1), (3, 4)], [1, 2, 3, 4])
    e = e.where("src <> dst")
    assert {r.vid: r.cid for r in cc.workset(v, e).df.collect()} == {1: 1, 2: 2, 3: 3, 4: 3}


def test_no_edges_is_one_closing_round(spark):
    v = spark.createDataFrame([(1,), (2,), (3,)], "vid long")
    done = cc.workset(v, spark.createDataFrame([], "src long, dst long"))
    assert done.log.series("changes") == [0] and {r.vid: r.cid for r in done.df.collect()} == {1: 1, 2: 2, 3: 3}


def test_empty_frontier_is_no_round(spark):
    state = kv(spark, [(1, 10)])
    done = workset_iterate(state, kv(spark, []), ["k"], lambda ctx: ctx.frontier)
    assert done.rounds == 0 and [tuple(r) for r in done.df.collect()] == [(1, 10)]


def test_step_runs_once_a_round_and_reads_the_round_before(spark):
    calls = []

    def step(ctx):
        calls.append(ctx.round)
        # every entry takes the largest value of the round before, plus one
        top = ctx.state.agg(F.max("v").alias("m"))
        return ctx.frontier.join(F.broadcast(top)).where("m < 5").select("k", (F.col("m") + 1).alias("v"))

    done = workset_iterate(kv(spark, [(1, 0), (2, 3)]), kv(spark, [(1, 0)]), ["k"], step)
    assert calls == [1, 2, 3] and {r.k: r.v for r in done.df.collect()} == {1: 5, 2: 3}


def test_frontier_may_differ_from_delta_and_tombstones_remove(spark):
    def step(ctx):
        gone = ctx.frontier.select(F.col("n").alias("k"))
        delta = ctx.state.join(gone, "k").withColumn("_drop", F.lit(True))
        return delta, ctx.frontier.where("n < 3").select((F.col("n") + 1).alias("n"))

    start = spark.createDataFrame([(1,)], "n long")
    for store in ("rewrite", "layers", "bucketed"):
        done = workset_iterate(kv(spark, [(k, 0) for k in range(1, 6)]), start, ["k"], step, store=store)
        assert sorted(r.k for r in done.df.collect()) == [4, 5]
        assert done.log.series("frontier") == [1, 1, 0]


@pytest.mark.parametrize("store", ["rewrite", "layers", "bucketed"])
def test_merge_modes(spark, store):
    with driver.scope(spark, 4):
        for merge, want in (("min", {1: 2, 2: 5, 3: 7}), ("max", {1: 9, 2: 8, 3: 7}), ("sum", {1: 11, 2: 13, 3: 7}), ("replace", {1: 2, 2: 8, 3: 7})):
            s = SolutionSet(kv(spark, [(1, 9), (2, 5)]), ["k"], 4, store)
            s.apply(driver.cut(kv(spark, [(1, 2), (2, 8), (3, 7)])), merge)
            assert {r.k: r.v for r in s.close().collect()} == want, merge


def test_duplicates_are_refused_or_resolved(spark):
    with driver.scope(spark, 4):
        with pytest.raises(DuplicateKey):
            SolutionSet(kv(spark, [(1, 1), (1, 2)]), ["k"], 4)
        s = SolutionSet(kv(spark, [(1, 1)]), ["k"], 4)
        with pytest.raises(DuplicateKey):
            s.apply(kv(spark, [(2, 1), (2, 2)]), "replace")
        s.apply(kv(spark, [(2, 4), (2, 3), (1, 5)]), "min")
        assert {r.k: r.v for r in s.df.collect()} == {1: 1, 2: 3}
    with pytest.raises(ValueError):
        SolutionSet(kv(spark, [(None, 1)]), ["k"], 4)


def test_layers_fold_and_lookup(spark):
    with driver.scope(spark, 4):
        s = SolutionSet(kv(spark, [(k, 0) for k in range(100)]), ["k"], 4, "layers")
        for n in range(9):
            s.apply(kv(spark, [(n, n + 1)]))
        # layers are merged among themselves at five and at nine entries; the base is not written again
        assert s.folds == 0 and len(s._layers) == 1 and s.written == 9 + 5 + 9
        assert {r.k: r.v for r in s.lookup(kv(spark, [(8, 0), (3, 0), (50, 0)])).collect()} == {8: 9, 3: 4, 50: 0}


def test_schema_drift_is_refused(spark):
    with pytest.raises(LoopSchemaError):
        workset_iterate(kv(spark, [(1, 1)]), kv(spark, [(1, 1)]), ["k"], lambda ctx: ctx.frontier.select("k", F.lit("x").alias("v")))
    with pytest.raises(LoopSchemaError):
        bulk_iterate(kv(spark, [(1, 1)]), lambda df, ctx: df.select("k"), until=Rounds(2))


def test_settings_come_back(spark):
    before = spark.conf.get("spark.sql.adaptive.enabled"), spark.conf.get("spark.sql.shuffle.partitions")
    with pytest.raises(RuntimeError):
        with driver.scope(spark, 3):
            assert spark.conf.get("spark.sql.adaptive.enabled") == "false"
            raise RuntimeError
    assert (spark.conf.get("spark.sql.adaptive.enabled"), spark.conf.get("spark.sql.shuffle.partitions")) == before


def log(**series):
    out = RoundLog()
    n = max(len(s) for s in series.values())
    for k in range(n):
        out.rounds.append(Round(k + 1, 0.0, {m: s[k] for m, s in series.items()}))
    return out


def test_conditions():
    assert Empty().met(log(frontier=[3, 0])) and not Empty().met(log(frontier=[0, 3]))
    assert Unchanged().met(log(changes=[1, 0]))
    assert Threshold("e", 0.1).met(log(e=[1.0, 0.05])) and not Threshold("e", 0.1).met(log(e=[1.0]))
    assert Threshold("e", 0.1, difference=True).met(log(e=[1.0, 0.95]))
    assert Rounds(2).met(log(e=[1, 1])) and not Rounds(3).met(log(e=[1, 1]))
    assert Deadline(0).met(RoundLog()) and not Deadline(100).met(RoundLog())
    assert any_of(Rounds(1), Rounds(9)).met(log(e=[1])) and not all_of(Rounds(1), Rounds(9)).met(log(e=[1]))


def test_bulk_stops_by_threshold_and_by_guard(spark):
    halve = lambda df, ctx: df.select("k", (F.col("v") / 2).cast("long").alias("v"), F.col("v").alias("_was"))
    measures = {"error": F.sum(F.abs(F.col("v") - F.col("_was")))}
    done = bulk_iterate(kv(spark, [(1, 64)]), halve, until=Threshold("error", 5), measures=measures)
    assert done.log.series("error") == [32, 16, 8, 4] and done.stopped_by.startswith("Threshold")
    done = bulk_iterate(kv(spark, [(1, 64)]), halve, until=Threshold("error", -1), measures=measures, max_rounds=3)
    assert done.rounds == 3 and done.stopped_by == "max_rounds"


def test_resume_goes_on_from_a_round(spark, tmp_path):
    v, e = undirected(spark, [(k, k + 1) for k in range(7)])
    state = v.select("vid", F.col("vid").alias("cid"))

    def propose(frontier, ctx):
        arcs = ctx.static["edges"]
        return frontier.join(arcs, frontier.vid == arcs.src).groupBy(F.col("dst").alias("vid")).agg(F.min("cid").alias("cid"))

    options = {"static": {"edges": (e, ("src",))}}
    better = lambda old, new: new["cid"] < old["cid"]
    propagate(state, "vid", propose, better, max_rounds=3, checkpoint_to=f"file://{tmp_path}", **options)
    kept, number = resume(spark, f"file://{tmp_path}")
    assert number == 3
    done = propagate(kept, "vid", propose, better, first_round=number, **options)
    assert done.log.series("changes") == [4, 3, 2, 1, 0] and {r.cid for r in done.df.collect()} == {0}


def test_one_exchange_a_round_and_none_on_edges(spark):
    v, e = undirected(spark, [(k, k + 1) for k in range(7)])
    with driver.scope(spark, 4):
        state = driver.cut(driver.place(v.select("vid", F.col("vid").alias("cid"), F.lit(0).alias("rnd")), 4, "vid"))
        arcs = driver.cut(driver.place(e, 4, "src"))
        hot = state.where("rnd = 0")
        offers = cc._least(hot.join(arcs.hint("merge"), hot.vid == arcs.src)).select(F.col("vid").alias("_k"), F.col("cid").alias("_c"))
        plan = state.join(offers.hint("merge"), F.col("vid") == F.col("_k"), "left")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Scan ExistingRDD" in plan


def labels_of(done):
    return {r.vid: r.cid for r in done.df.collect()}


def test_cold_state_is_not_written(spark):
    """Rows written in a round grow with its delta, not with the state."""
    v, e = undirected(spark, [(k, k + 1) for k in range(7)], range(400))
    want = {**{k: k for k in range(400)}, **dict.fromkeys(range(8), 0)}
    whole, cold = cc.workset(v, e, store="rewrite"), cc.workset(v, e, store="layers")
    assert labels_of(whole) == labels_of(cold) == want
    assert whole.log.series("changes") == cold.log.series("changes") == [7, 6, 5, 4, 3, 2, 1, 0]
    assert whole.log.series("written") == [400] * 8
    assert cold.log.series("written") == [7, 6, 5, 4, 3 + 7, 2, 1, 0]  # with the fifth layer the five become one of seven entries


def test_layers_insert_and_are_cut_short(spark):
    _, e = undirected(spark, [(k, k + 1) for k in range(12)] + [(0, 6)])
    source = spark.createDataFrame([(0,)], "vid long")
    for store in ("rewrite", "layers"):
        done = paths.shortest_paths(e, source, store=store, parents=True)
        assert {r.vid: (r.dist, r.parent) for r in done.df.collect()} == {
            0: (0, None), 1: (1, 0), 2: (2, 1), 3: (3, 2), 4: (3, 5), 5: (2, 6), 6: (1, 0), 7: (2, 6), 8: (3, 7), 9: (4, 8), 10: (5, 9), 11: (6, 10), 12: (7, 11),
        }
        near = paths.shortest_paths(e, source, store=store, max_hops=2)
        assert {r.vid: r.dist for r in near.df.collect()} == {0: 0, 1: 1, 6: 1, 2: 2, 5: 2, 7: 2}
    v = spark.createDataFrame([(k,) for k in range(13)], "vid long")
    short = [sorted(map(tuple, cc.workset(v, e, store=s, contract_after=None, max_rounds=3).df.select("vid", "cid", "hot").collect())) for s in ("rewrite", "layers")]
    assert short[0] == short[1] and any(r[2] for r in short[0]) and not all(r[2] for r in short[0])


def folders(spark):
    import os
    from urllib.parse import urlparse

    root = urlparse(spark.sparkContext._jsc.sc().getCheckpointDir().get()).path
    return {os.path.join(root, f) for f in os.listdir(root) if os.path.isdir(os.path.join(root, f))}


@pytest.mark.parametrize("loop", ["rewrite", "layers", "general", "general layers", "bulk", "paths"])
def test_nothing_but_the_result_is_left(spark, loop):
    v, e = undirected(spark, [(k, k + 1) for k in range(9)], range(60))
    driver.release(driver.cut(v))
    before = folders(spark)
    run = {
        "rewrite": lambda: cc.workset(v, e, store="rewrite"),
        "layers": lambda: cc.workset(v, e, store="layers"),
        "general": lambda: cc.workset_general(v, e),
        "general layers": lambda: cc.workset_general(v, e, "layers"),
        "bulk": lambda: cc.bulk(v, e),
        "paths": lambda: paths.shortest_paths(e, v.where("vid = 0"), store="layers"),
    }[loop]
    done = run()
    assert len(folders(spark) - before) == 1
    assert done.df.count() == (10 if loop == "paths" else 60)


def test_a_failing_step_leaves_nothing(spark):
    before = folders(spark), {t.name for t in spark.catalog.listTables()}

    def step(ctx):
        if ctx.round == 2:
            raise RuntimeError("stop")
        return ctx.frontier.select("k", (F.col("v") + 1).alias("v"))

    for store in ("layers", "bucketed"):
        with pytest.raises(RuntimeError):
            workset_iterate(kv(spark, [(k, 0) for k in range(9)]), kv(spark, [(1, 0)]), ["k"], step, store=store)
    assert {t.name for t in spark.catalog.listTables()} == before[1]


def test_partitions_follow_from_the_size(spark, monkeypatch):
    from superstep import catalog
    from superstep.iterate import static

    v, e = undirected(spark, [(k, k + 1) for k in range(400)])
    assert static.prepare(v, {"edges": (e, ("src",))}, None).partitions == 4
    monkeypatch.setattr(static, "partitions_for", lambda rows, width: catalog.partitions_for(rows, width, target=2048))
    ready = static.prepare(v, {"edges": (e, ("src",))}, None)
    assert ready.partitions == -(-800 * 24 // 2048) and static.prepare(v, {"edges": (e, ("src",))}, 3).partitions == 3
    seen = []

    def propose(frontier, ctx):
        seen.append((ctx.static["edges"].rdd.getNumPartitions(), ctx.state.rdd.getNumPartitions()))
        return cc._least(ctx.follow("edges", frontier))

    done = propagate(v.selectExpr("vid", "vid AS cid"), "vid", propose, lambda old, new: new["cid"] < old["cid"], static={"edges": (e, ("src",))}, max_rounds=2)
    assert set(seen) == {(ready.partitions, ready.partitions)} and done.rounds == 2
    assert spark.conf.get("spark.sql.adaptive.enabled") == "true"


def test_inputs_that_take_a_shuffle_are_computed_with_adaptive_execution(spark):
    from superstep.iterate import static

    _, e = undirected(spark, [(k, k + 1) for k in range(40)])
    ready, rows = static.sized(e.distinct())
    assert rows == 80 and "Scan parquet" in ready._jdf.queryExecution().executedPlan().toString()
    assert static.sized(e)[0] is e


def test_hubs_are_spread(spark):
    """Arcs of a key with too many are dealt evenly, and found all the same."""
    from superstep.iterate import static

    pairs = [(0, k) for k in range(1, 200)] + [(300, 1), (300, 301)]
    v, e = undirected(spark, pairs)
    with driver.scope(spark, 4):
        fixed = static.hoist(e, 4, "src", rows=len(pairs) * 2, hub_rows=50)
        assert [r[0] for r in fixed.hubs.collect()] == [0] and fixed.spread.count() == 199 and fixed.rest.count() == 203
        assert max(fixed.spread.groupBy(F.spark_partition_id()).count().toPandas()["count"]) < 60
        frontier = spark.createDataFrame([(0, 7), (1, 8)], "vid long, cid long")
        plan = fixed.follow(frontier, "vid")
        assert sorted((r.cid, r.dst) for r in plan.collect()) == sorted([(7, k) for k in range(1, 200)] + [(8, 0), (8, 300)])
        fixed.release()
    plain, spread = cc.workset(v, e), cc.workset(v, e, hub_rows=50)
    assert set(labels_of(spread).values()) == {0} and spread.log.series("changes") == plain.log.series("changes")


def test_lookup_reads_just_the_wanted_entries(spark):
    seen = []

    def step(ctx):
        near = ctx.lookup(ctx.frontier.select("k"))
        seen.append(sorted(tuple(r) for r in near.collect()))
        return near.where("v < 3").select("k", (F.col("v") + 1).alias("v"))

    for store in ("rewrite", "layers"):
        seen.clear()
        done = workset_iterate(kv(spark, [(k, 0) for k in range(50)]), kv(spark, [(1, 0), (2, 0), (99, 0)]), ["k"], step, store=store)
        assert seen == [[(1, n), (2, n)] for n in range(4)] and {r.k: r.v for r in done.df.where("v > 0").collect()} == {1: 3, 2: 3}


def test_a_lookup_has_no_exchange_of_the_state(spark):
    with driver.scope(spark, 4):
        s = SolutionSet(kv(spark, [(k, 0) for k in range(100)]), ["k"], 4, "layers")
        for n in range(3):
            s.apply(kv(spark, [(n, 1)]))
        wanted = driver.cut(driver.place(kv(spark, [(1, 0)]), 4, "k"))
        plan = s.lookup(wanted)._jdf.queryExecution().executedPlan().toString()
        whole = s.df._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Exchange" not in whole


def test_general_and_bulk_loops_resume(spark, tmp_path):
    from superstep.iterate.resume import resume_tables

    v, e = undirected(spark, [(k, k + 1) for k in range(7)])

    def step(ctx):
        offers = cc._least(ctx.follow("edges", ctx.frontier)).withColumnRenamed("cid", "offer")
        return ctx.state.join(offers, "vid").where("offer < cid").select("vid", F.col("offer").alias("cid"))

    start, static = v.selectExpr("vid", "vid AS cid"), {"edges": (e, ("src",))}
    for store in ("rewrite", "layers"):
        path = f"file://{tmp_path}/{store}"
        workset_iterate(start, start, ["vid"], step, store=store, static=static, max_rounds=3, checkpoint_to=path)
        kept, number = resume_tables(spark, path)
        assert number == 3
        done = workset_iterate(kept["state"], kept["frontier"], ["vid"], step, store=store, static=static, first_round=number)
        assert done.log.series("changes") == [4, 3, 2, 1, 0] and {r.cid for r in done.df.collect()} == {0}
    halve = lambda df, ctx: df.select("k", (F.col("v") / 2).cast("long").alias("v"))
    bulk_iterate(kv(spark, [(1, 64)]), halve, until=Rounds(2), checkpoint_to=f"file://{tmp_path}/bulk")
    kept, number = resume(spark, f"file://{tmp_path}/bulk")
    done = bulk_iterate(kept, halve, until=Rounds(2), first_round=number)
    assert [r.number for r in done.log.rounds] == [3, 4] and done.df.first().v == 4


def test_one_job_a_round(spark):
    v, e = undirected(spark, [(k, k + 1) for k in range(7)], range(400))
    tracker = spark.sparkContext.statusTracker()
    for store in ("rewrite", "layers"):
        jobs = []

        def propose(frontier, ctx):
            jobs.append(len(tracker.getJobIdsForGroup("one-job")))
            return cc._least(ctx.follow("edges", frontier))

        spark.sparkContext.setJobGroup("one-job", store)
        propagate(v.selectExpr("vid", "vid AS cid"), "vid", propose, lambda old, new: new["cid"] < old["cid"], static={"edges": (e, ("src",))}, store=store)
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        steps = [b - a for a, b in zip(jobs, jobs[1:])]
        assert steps.count(1) >= len(steps) - 3, steps  # a fold or a merge of layers is a job of its own


def test_cut_is_reliable(spark):
    df = driver.cut(spark.range(10).toDF("k"))
    assert df._jdf.queryExecution().analyzed().rdd().getCheckpointFile().isDefined()
    driver.release(df)


def test_fixpoint_loops_have_no_limit_of_their_own():
    loops = (workset_iterate, propagate, bulk_iterate, paths.shortest_paths, paths.shortest_paths_bulk, paths.multi_source, vx.run)
    assert [f.__name__ for f in loops if inspect.signature(f).parameters["max_rounds"].default is not None] == []
    assert not Rounds(None).met(RoundLog(rounds=[Round(1, 0.0)] * 1000))


def test_a_path_longer_than_the_loop_is_one_component(spark):
    v, e = undirected(spark, [(k, k + 1) for k in range(9)] + [(20, 21)], [*range(10), 20, 21, 30])
    for done in (cc.workset(v, e, contract_after=3), cc.workset_general(v, e, contract_after=3), cc.bulk(v, e, contract_after=3)):
        assert {r.vid: r.cid for r in done.df.collect()} == {**dict.fromkeys(range(10), 0), 20: 20, 21: 20, 30: 30}
        assert done.rounds == 3 and done.stopped_by == "contracted"
    assert cc.workset(v, e, contract_after=None).rounds == 10


def test_cuts_do_not_carry_growing_sizes(spark):
    """A join's estimate is the product of its sides: carried from cut to cut it doubles its digits each round."""
    from superstep.iterate.driver import UNKNOWN_BYTES, cut, place

    now = cut(place(spark.range(20).withColumnRenamed("id", "vid"), 4, "vid"))
    for _ in range(8):
        other = now.withColumnRenamed("vid", "_v")
        now = cut(now.join(other.hint("merge"), F.col("vid") == F.col("_v")).select("vid"))
        assert now._jdf.queryExecution().analyzed().stats().sizeInBytes() <= UNKNOWN_BYTES
    assert sorted(r.vid for r in now.collect()) == list(range(20))
