"""Analysis of loop programs, the operators, the monitor."""

import pandas as pd
from pyspark.sql import functions as F

from superstep.algorithms import components as cc
from superstep.flow import operators as flow
from superstep.iterate.convergence import Rounds
from superstep.monitor import metrics
from superstep.plan.analysis import analyse, dynamic_nodes, invariant_cut
from superstep.plan.program import components_program, pagerank_program
from tests.test_loops import undirected


def path(spark):
    return undirected(spark, [(k, k + 1) for k in range(7)])


def test_invariant_part_is_found_and_placed(spark):
    program = components_program(*path(spark))
    plan = program.plan(broadcast_bytes=0)
    assert [n.name for n in plan.cached] == ["edges"] and list(plan.layout.values()) == [("src",)]
    offers = next(c for c in plan.nodes if c.node.name == "offers")
    ships = {e.source.name: e.ship for e in plan.edges if e.target is offers.node}
    assert ships["edges"] == "forward" and offers.strategy == "merge join" and not offers.is_static
    improved = next(c for c in plan.nodes if c.node.name == "improved")
    assert {e.source.name: e.ship for e in plan.edges if e.target is improved.node} == {"least offer": "forward", "state": "forward"}
    assert improved.properties.partitioned == ("vid",)


def test_ablations_cost_more(spark):
    program = components_program(*path(spark))
    base = program.plan(broadcast_bytes=0).total_cost()
    assert program.plan(broadcast_bytes=0, hoist=False).total_cost() > base
    assert program.plan(broadcast_bytes=0, copartition=False).total_cost() > base
    assert program.plan(broadcast_bytes=0).total_cost(20) > base


def test_static_work_is_joined_once(spark):
    v, e = path(spark)
    a, b = flow.source(e, "edges"), flow.source(v, "vertices").keyed("vid")
    both = flow.match(a, b, ("dst", "vid"), [F.col("l_src").alias("src"), F.col("l_dst").alias("dst")], name="known edges")
    w = flow.frontier(v.select("vid", F.col("vid").alias("cid")))
    out = flow.match(w, both, ("vid", "src"), [F.col("r_dst").alias("vid"), F.col("l_cid").alias("cid")])
    assert [n.name for n in invariant_cut((out,))] == ["known edges"] and dynamic_nodes((out,)) == {w.id, out.id}


def test_programs_run_as_the_algorithms(spark):
    v, e = path(spark)
    done = components_program(v, e).run()
    assert {r.vid: r.cid for r in done.df.collect()} == dict.fromkeys(range(8), 0) and done.log.series("changes") == [7, 6, 5, 4, 3, 2, 1, 0]
    assert components_program(v, e).run(hoist=False).log.series("changes") == done.log.series("changes")
    links = e.withColumn("share", F.lit(0.5))
    assert pagerank_program(v, links, 8).run(until=Rounds(2)).df.count() == 8
    text = done.plan.text()
    assert "cached: edges" in text and "least offer" in text
    assert done.plan.nodes_frame(spark).count() == 6 and done.plan.edges_frame(spark).count() == 5


def test_operators(spark):
    left = flow.source(spark.createDataFrame([(1, 5), (1, 3), (2, 4)], "k long, v long"), "a")
    right = flow.source(spark.createDataFrame([(1, 7), (3, 9)], "k long, w long"), "b")
    rows = lambda n: sorted(tuple(r) for r in flow.lower(n).collect())
    assert rows(left.map([F.col("k"), (F.col("v") * 2).alias("d")], where=F.col("v") > 3)) == [(1, 10), (2, 8)]
    assert rows(left.reduce(["k"], s=F.sum("v"))) == rows(left.reduce(["k"], combine=False, s=F.sum("v"))) == [(1, 8), (2, 4)]
    assert rows(left.min_by(["k"], "v")) == [(1, 3), (2, 4)]
    assert rows(flow.match(left, right, ("k", "k"), [F.col("l_k").alias("k"), F.col("r_w").alias("w")], when=F.col("l_v") > 3)) == [(1, 7)]
    grouped = flow.lower(flow.cogroup(left, right, ("k", "k"), {"n": F.count(F.lit(1))}, {"w": F.max("w")})).collect()
    assert {(r.k, r.n, r.w) for r in grouped} == {(1, 2, 7), (2, 1, None), (3, None, 9)}
    assert len(rows(flow.cross(left, right, [F.col("l_v").alias("v"), F.col("r_w").alias("w")]))) == 6
    assert len(rows(flow.union(left, left))) == 6 and rows(flow.sink(right, "out")) == [(1, 7), (3, 9)]
    twice = left.map_opaque(lambda it: (pd.DataFrame({"k": p["k"], "v": p["v"] * 2}) for p in it), "k long, v long", preserves=["k"])
    assert rows(twice) == [(1, 6), (1, 10), (2, 8)]
    counted = left.reduce_opaque(["k"], lambda p: pd.DataFrame({"k": [p["k"].iloc[0]], "n": [len(p)]}), "k long, n long", preserves=["k"])
    assert rows(counted) == [(1, 2), (2, 1)]


def test_preserved_columns_keep_the_partitioning(spark):
    a = flow.source(spark.createDataFrame([(1, 5)], "k long, v long"), "a")
    sums = a.reduce(["k"], s=F.sum("v"))
    renamed = sums.map([F.col("k").alias("key"), F.col("s")])
    lost = sums.map([(F.col("k") + 1).alias("k"), F.col("s")])
    assert analyse(renamed).of(renamed).properties.partitioned == ("key",)
    assert analyse(lost).of(lost).properties.partitioned == ()
    again = sums.map([F.col("k"), F.col("s")]).reduce(["k"], t=F.max("s"))
    assert [e.ship for e in analyse(again).edges if e.target is again] == ["forward"]


def as_dict(done, key, value):
    return {r[key]: r[value] for r in done.df.collect()}


def test_every_program_is_shown_and_runs(spark):
    from superstep.algorithms import descent, factorize, paths
    from superstep.algorithms import dense
    from superstep.plan import program as pg

    v, e = undirected(spark, [(k, k + 1) for k in range(7)] + [(0, 2), (1, 3), (20, 21)], [*range(8), 20, 21])
    source = spark.createDataFrame([(0,)], "vid long")
    way = pg.paths_program(e, source)
    assert as_dict(way.run(), "vid", "dist") == as_dict(paths.shortest_paths(e, source), "vid", "dist")
    assert as_dict(way.run(store="layers"), "vid", "dist") == as_dict(paths.shortest_paths(e, source), "vid", "dist")
    core = pg.core_program(v, e, 2)
    assert as_dict(core.run(), "vid", "deg") == as_dict(dense.k_core(v, e, 2), "vid", "deg") == {0: 2, 1: 3, 2: 3, 3: 2}
    line = spark.createDataFrame([([1.0, x], 2 * x + 1) for x in (0.0, 0.25, 0.5, 0.75, 1.0)], "x array<double>, y double").withColumn("id", F.monotonically_increasing_id())
    fit = pg.descent_program(line, 2, 0.5)
    done, own = fit.run(until=Rounds(5)), descent.gradient_descent(line, lr=0.5, until=Rounds(5))
    assert [round(w, 9) for w in done.df.first().w] == [round(w, 9) for w in own.weights]
    assert [round(x, 9) for x in done.log.series("error")] == [round(x, 9) for x in own.log.series("error")]
    cells = spark.createDataFrame([(u, i, 0.1 * u + 0.2 * i + 0.3) for u in range(4) for i in range(3) if u != i], "u long, i long, y double")
    mf = pg.factor_program(cells, 2, 0.3, 0.01)
    done, own = mf.run(until=Rounds(3)), factorize.factorize(cells, 2, lr=0.3, reg=0.01, until=Rounds(3))
    got = {r.key: [round(x, 9) for x in r.f] for r in done.df.collect()}
    want = {2 * r.id: [round(x, 9) for x in r.f] for r in own.rows.collect()} | {2 * r.id + 1: [round(x, 9) for x in r.f] for r in own.cols.collect()}
    assert got == want and [round(x, 9) for x in done.log.series("rmse")] == [round(x, 9) for x in own.log.series("rmse")]
    for program, cached in ((way, "edges"), (core, "edges"), (fit, "feature rows"), (mf, "ratings")):
        text = program.plan().text()
        assert f"cached: {cached}" in text and "cost of 10 rounds" in text
        assert program.plan().nodes_frame(spark).count() > 4


def test_vertex_programs_are_dataflows(spark):
    from superstep.graph.build import Graph
    from superstep.vertex import program as vx

    v, e = undirected(spark, [(k, k + 1) for k in range(7)])
    g = Graph(v, e.withColumn("w", F.lit(0.5)))
    low = vx.run(g, vx.MinLabel(), through="dataflow")
    assert as_dict(low, "vid", "value") == as_dict(vx.run(g, vx.MinLabel()), "vid", "value") == dict.fromkeys(range(8), 0)
    text = vx.dataflow(g, vx.MinLabel()).plan(broadcast_bytes=0).text()
    assert "messages" in text and "combined" in text and "cached: arcs" in text and "merge join" in text
    start = spark.createDataFrame([(3, 0.0)], "vid long, value double")
    far = vx.run(g, vx.Distance(), start=start, through="dataflow")
    assert as_dict(far, "vid", "value") == as_dict(vx.run(g, vx.Distance(), start=start), "vid", "value")
    rank = vx.run(g, vx.RankProgram(8), until=Rounds(4), through="dataflow")
    other = as_dict(vx.run(g, vx.RankProgram(8), until=Rounds(4)), "vid", "value")
    assert {k: round(x, 12) for k, x in as_dict(rank, "vid", "value").items()} == {k: round(x, 12) for k, x in other.items()}


def test_directions_of_messages(spark):
    from superstep.graph.build import Graph
    from superstep.vertex import program as vx

    arcs = spark.createDataFrame([(0, 1), (1, 2), (5, 2)], "src long, dst long")
    v = spark.createDataFrame([(k,) for k in (0, 1, 2, 5)], "vid long")
    want = {"out": {0: 0, 1: 0, 2: 0, 5: 5}, "in": {0: 0, 1: 1, 2: 2, 5: 2}, "both": {0: 0, 1: 0, 2: 0, 5: 0}}
    for direction, labels in want.items():
        assert as_dict(vx.run(Graph(v, arcs), vx.MinLabel(), direction=direction), "vid", "value") == labels


def test_aggregates_of_vertex_programs(spark):
    from superstep.algorithms import pagerank as pr
    from superstep.graph.build import Graph
    from superstep.vertex import program as vx

    v = spark.createDataFrame([(0,), (1,), (2,)], "vid long")
    e = spark.createDataFrame([(0, 1), (1, 0), (1, 2)], "src long, dst long")
    g = Graph(v, pr.links(e).withColumnRenamed("share", "w"))
    flags = v.withColumn("dangling", F.col("vid") == 2)
    got = as_dict(vx.run(g, vx.SpreadRank(3), attributes=flags, until=Rounds(6)), "vid", "value")
    want = as_dict(pr.pagerank(v, e, until=Rounds(6)), "vid", "rank")
    assert {k: round(x, 12) for k, x in got.items()} == {k: round(x, 12) for k, x in want.items()} and abs(sum(got.values()) - 1) < 1e-12


def test_estimates_are_counted_and_flip_the_choice(spark):
    v, e = path(spark)
    program = components_program(v, e)
    plan = program.plan()
    assert {c.node.name: c.rows for c in plan.nodes if c.node.op in ("source", "state", "frontier")} == {"edges": 14, "state": 8, "frontier": 8}
    of = lambda p: next(c.strategy for c in p.nodes if c.node.name == "offers")
    # placed edges are met where they lie; edges that lie anywhere stay there while the working set is small enough to be sent
    many = components_program(v, e, rows=(1e6, 1e7))
    at = lambda rows, **o: of(many.plan(rows_of={many.frontier.id: rows}, **o))
    assert at(10.0) == at(1e6) == "merge join"
    assert at(10.0, hoist=False) == "broadcast left" and at(1e9, hoist=False) == "merge join"


def test_strategies_follow_the_working_set(spark):
    v, e = undirected(spark, [(0, k) for k in range(1, 40)])
    program = components_program(v, e, rows=(40, 60))
    done = program.run(hoist=False)
    assert as_dict(done, "vid", "cid") == dict.fromkeys(range(40), 0)
    assert [s["offers"] for s in program.strategies] == ["hash join", "hash join"]
    lone = components_program(*undirected(spark, [(k, k + 1) for k in range(12)]), rows=(13, 24))
    done = lone.run(hoist=False)
    assert as_dict(done, "vid", "cid") == dict.fromkeys(range(13), 0)
    assert lone.strategies[0]["offers"] == "hash join" and lone.strategies[-1]["offers"] == "broadcast left"


def test_nothing_that_is_guessed_is_sent_to_every_task(spark):
    v, e = path(spark)
    a, b = flow.source(e, "edges", 10.0), flow.source(v, "vertices", 10.0)
    guessed = a.reduce(["dst"], n=F.count(F.lit(1)))
    joined = flow.match(b, guessed, ("vid", "dst"), [F.col("l_vid").alias("vid")])
    assert "broadcast right" not in analyse(joined).of(joined).alternatives and "broadcast left" in analyse(joined).of(joined).alternatives


def test_chains_of_static_matches_leave_the_loop(spark):
    from superstep.plan.program import WorksetProgram

    v, e = path(spark)
    names = v.select("vid", (F.col("vid") * 10).alias("bonus"))
    start = v.select("vid", F.col("vid").alias("cid"))
    known, w = flow.state(start, ["vid"]), flow.frontier(start)
    arcs, extra = flow.source(e, "edges"), flow.source(names, "names").keyed("vid")
    offers = flow.match(w, arcs, ("vid", "src"), [F.col("r_dst").alias("vid"), F.col("l_cid").alias("cid")], name="offers")
    rich = flow.match(offers, extra, ("vid", "vid"), [F.col("l_vid").alias("vid"), F.least(F.col("l_cid"), F.col("r_bonus")).alias("cid")], name="with names")
    least = rich.min_by(["vid"], "cid")
    delta = flow.match(least, known, ("vid", "vid"), [F.col("l_vid").alias("vid"), F.col("l_cid").alias("cid")], when=F.col("l_cid") < F.col("r_cid"))
    program = WorksetProgram(known, w, delta, delta, ("vid",))
    better = program.optimized()
    assert [n.name for n in program.plan().cached] == ["edges", "names"] and [n.name for n in better.plan().cached] == ["edges with names"]
    assert better.plan().total_cost() < program.plan().total_cost()
    assert as_dict(better.run(), "vid", "cid") == as_dict(program.run(), "vid", "cid")


def test_opaque_programs_keep_large_ids(spark):
    from superstep.graph.build import Graph
    from superstep.vertex.pandas_program import PandasVertexProgram
    from superstep.vertex.pandas_program import run as run_pandas

    class Low(PandasVertexProgram):
        value_type = "long"

        def compute(self, vid, value, messages):
            low = min(messages)
            return low if value is None or low < value else None

    big = (1 << 53) + 1
    v, e = undirected(spark, [(big, big + 2), (big + 2, big + 4)])
    done = run_pandas(Graph(v, e), Low(), v.select("vid", F.col("vid").alias("value")))
    assert as_dict(done, "vid", "value") == dict.fromkeys((big, big + 2, big + 4), big)


def test_monitor(spark):
    v, e = path(spark)
    heat = metrics.Heatmap("vid", 4)
    done = cc.workset_general(v, e, on_round=heat.observe)
    rows = heat.frame(spark, done.df).collect()
    assert sum(r.active for r in rows if r.round == 1) == 7 and {r["size"] for r in rows} == {2}
    assert len(metrics.picture(heat.rows, 4).split("\n")) == 7
    assert metrics.status(spark, done.log)["status"] == "finished"
    assert "frontier" in metrics.report(done.log) and done.log.frame(spark).where("metric = 'ms'").count() == 8
    assert [tuple(r) for r in metrics.trace(done, "changes").orderBy("round").collect()][:2] == [(1, 7), (2, 6)]
