"""Algorithms on hand-made graphs and against exact answers."""

import random

import pytest
from pyspark.sql import functions as F

from superstep.algorithms import components as cc
from superstep.algorithms import dense, descent, factorize, paths
from superstep.algorithms import pagerank as pr
from superstep.algorithms.contract import contract
from superstep.graph.build import Graph
from superstep.iterate.convergence import Rounds, Threshold
from superstep.vertex import program as vx
from tests import reference


def arcs(spark, rows):
    return spark.createDataFrame(rows, "src long, dst long, w double" if rows and len(rows[0]) == 3 else "src long, dst long")


def both(pairs):
    return [p for a, b in pairs for p in ((a, b), (b, a))]


def nodes(spark, ids):
    return spark.createDataFrame([(v,) for v in sorted(ids)], "vid long")


def random_graph(seed, n=60, m=70):
    rng = random.Random(seed)
    return range(n), sorted({(min(a, b), max(a, b)) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(m)) if a != b})


K5_TAIL = [(a, b) for a in range(5) for b in range(a)] + [(4, 5), (5, 6)]
DIAMOND = [(0, 1, 1.0), (0, 2, 4.0), (1, 2, 2.0), (2, 3, 1.0), (1, 3, 6.0)]


def test_components_agree(spark):
    ids, pairs = random_graph(1)
    v, e, want = nodes(spark, ids), arcs(spark, both(pairs)), reference.components(ids, pairs)
    for mode in ("workset", "bulk", "contract"):
        assert {r.vid: r.cid for r in cc.connected_components(v, e, mode).collect()} == want, mode
    assert {r.vid: r.value for r in vx.run(Graph(v, e), vx.MinLabel()).df.collect()} == want
    found = {r.vid: r.cid for r in contract(e).collect()}
    assert found == {k: c for k, c in want.items() if k in {x for p in pairs for x in p}}


def test_work_of_workset_never_exceeds_bulk(spark):
    ids, pairs = random_graph(2)
    done = cc.workset(nodes(spark, ids), arcs(spark, both(pairs)))
    assert all(c <= len(ids) for c in done.log.series("consumed")) and done.log.series("consumed")[1:] == done.log.series("changes")[:-1]


def test_dense_switch_and_pruned_edges_agree(spark):
    v, e = nodes(spark, range(32)), arcs(spark, both([(k, k + 1) for k in range(31)]))
    plain = cc.workset(v, e).log.series("changes")
    auto = cc.workset(v, e, strategy="auto", dense_ratio=0.5)
    assert auto.log.series("changes") == plain and auto.log.series("consumed")[0] == 32 and auto.log.series("consumed")[-1] == 1
    done, store = cc.workset_pruned(v, e, buckets=8)
    assert done.log.series("changes") == plain and store.opened[0] == 8 and store.opened[-1] == 1


def test_pagerank_variants(spark):
    ids, pairs = random_graph(3, 30, 60)
    pairs = [p for p in pairs if p[0] % 7]  # some vertices dangle
    v, e = nodes(spark, ids), arcs(spark, pairs)
    for rule in ("spread", "self", "drop"):
        got = {r.vid: r.rank for r in pr.pagerank(v, e, until=Rounds(12), dangling=rule).df.collect()}
        assert got == pytest.approx(reference.pagerank(list(ids), pairs, 12, dangling=rule)), rule
    assert sum(r.rank for r in pr.pagerank(v, e, until=Rounds(9)).df.collect()) == pytest.approx(1)
    limit = reference.pagerank(list(ids), pairs, 300, dangling="drop")
    done = pr.pagerank_workset(v, e, eps=1e-7)
    got = {r.vid: r.rank for r in done.df.collect()}
    assert sum(abs(got.get(k, 0) - limit[k]) for k in limit) <= len(limit) * 1e-7 / 0.15
    trace = pr.pagerank(v, e, until=Threshold("l1", 1e-4)).log.series("l1")
    assert trace[-1] < 1e-4 <= trace[-2] and trace == sorted(trace, reverse=True)


def test_two_cycle_with_a_dangling_vertex(spark):
    done = pr.pagerank(nodes(spark, range(3)), arcs(spark, [(0, 1), (1, 0), (1, 2)]), until=Rounds(30))
    assert done.log.series("mass")[-1] == pytest.approx(1)


def test_shortest_paths(spark):
    e, source = arcs(spark, DIAMOND), nodes(spark, [0])
    done = paths.shortest_paths(e, source, "w")
    assert {r.vid: r.dist for r in done.df.collect()} == {0: 0, 1: 1, 2: 3, 3: 4} and done.log.series("changes") == [2, 2, 1, 0]
    with_parents = paths.shortest_paths(e, source, "w", parents=True).df
    assert {r.vid: r.parent for r in with_parents.collect()} == {0: None, 1: 0, 2: 1, 3: 2}
    assert paths.path_to(with_parents, 3) == [0, 1, 2, 3] and paths.path_to(with_parents, 99) == []
    assert {r.vid: r.hops for r in paths.reach(e, source, 1).collect()} == {0: 0, 1: 1, 2: 1}
    assert {r.vid for r in paths.shortest_paths(e, source, "w", max_cost=3.0).df.collect()} == {0, 1, 2}


def test_paths_against_dijkstra(spark):
    rng = random.Random(4)
    rows = [(a, b, float(rng.randint(0, 9))) for a, b in {(rng.randrange(40), rng.randrange(40)) for _ in range(120)}]
    e, v, source = arcs(spark, rows), nodes(spark, range(40)), nodes(spark, [3])
    want = reference.dijkstra(rows, [3])
    assert {r.vid: r.dist for r in paths.shortest_paths(e, source, "w").df.collect()} == want
    assert {r.vid: r.dist for r in paths.shortest_paths_bulk(v, e, source, "w").df.collect()} == want
    start = source.select("vid", F.lit(0.0).alias("value"))
    assert {r.vid: r.value for r in vx.run(Graph(v, e), vx.Distance(), start=start).df.collect()} == want
    multi = paths.multi_source(e, nodes(spark, [3, 5]), "w").df.collect()
    assert {r.vid: r.dist for r in multi if r.src == 5} == reference.dijkstra(rows, [5])
    assert all(want[b] <= want[a] + w for a, b, w in rows if a in want)


def test_unreachable_and_negative(spark):
    assert {r.vid for r in paths.shortest_paths(arcs(spark, [(0, 1), (5, 6)]), nodes(spark, [0])).df.collect()} == {0, 1}
    with pytest.raises(paths.NegativeCycle):
        paths.shortest_paths(arcs(spark, [(0, 1, -1.0), (1, 0, -1.0)]), nodes(spark, [0]), "w", max_rounds=6)


def test_cores(spark):
    v, e = nodes(spark, range(7)), arcs(spark, both(K5_TAIL))
    assert {r.vid for r in dense.k_core(v, e, 4).df.collect()} == set(range(5))
    assert {r.vid: r.core for r in dense.core_numbers(v, e).collect()} == {0: 4, 1: 4, 2: 4, 3: 4, 4: 4, 5: 1, 6: 1}
    ids, pairs = random_graph(5, 40, 90)
    got = {r.vid: r.core for r in dense.core_numbers(nodes(spark, ids), arcs(spark, both(pairs))).collect()}
    assert got == reference.core_numbers(ids, both(pairs))


def test_triangles_and_truss(spark):
    pairs = [(0, 1), (0, 2), (1, 2), (3, 4), (3, 5), (4, 5), (2, 3)]
    e = arcs(spark, both(pairs))
    assert sorted(tuple(r) for r in dense.triangles(e).collect()) == [(0, 1, 2), (3, 4, 5)]
    assert sorted((r.src, r.dst) for r in dense.k_truss(e, 3).df.collect()) == sorted(pairs[:-1])
    assert dense.k_truss(e, 4).df.collect() == []
    five = dense.k_truss(arcs(spark, both(K5_TAIL)), 5).df.collect()
    assert len(five) == 10 and {r.sup for r in five} == {3}


def test_densest(spark):
    members, density, log = dense.densest_subgraph(nodes(spark, range(7)), arcs(spark, both(K5_TAIL)), eps=0.01)
    assert {r.vid for r in members.collect()} == set(range(5)) and density == pytest.approx(2.0) and len(log.rounds) >= 2


def test_communities_and_clustering(spark):
    pairs = [(0, 1), (0, 2), (1, 2), (3, 4), (3, 5), (4, 5)]
    v, e = nodes(spark, range(7)), arcs(spark, both(pairs))
    labels = {r.vid: r.label for r in dense.label_propagation(v, e, 6).df.collect()}
    assert labels[0] == labels[1] == labels[2] != labels[3] and labels[6] == 6
    assert {r.vid: r.coefficient for r in dense.clustering(v, e).collect()} == {**dict.fromkeys(range(6), 1.0), 6: 0.0}


def test_line_fit(spark):
    rows = spark.createDataFrame([(k, [1.0, x], 2 * x + 1) for k, x in enumerate((0.0, 0.25, 0.5, 0.75, 1.0))], "id long, x array<double>, y double")
    fit = descent.gradient_descent(rows, lr=1.0, until=Rounds(60))
    assert fit.weights == pytest.approx([1.0, 2.0], abs=0.05)
    losses = fit.log.series("error")
    assert losses == sorted(losses, reverse=True)
    assert descent.normal_equations(rows, 2) == pytest.approx([1.0, 2.0])
    assert descent.gradient_descent(rows, lr=50.0, backtrack=True, until=Rounds(5)).log.series("error")[-1] < losses[0]
    assert descent.gradient_descent(rows.limit(0)).weights == []


def test_rank_one_is_found(spark):
    rows = [(u, i, (u + 1.0) * (i + 2.0)) for u in range(3) for i in range(3)]
    ratings = spark.createDataFrame(rows, "u long, i long, y double")
    done = factorize.factorize(ratings, 1, method="als", until=Rounds(3))
    assert done.log.series("rmse")[-1] == pytest.approx(0, abs=1e-9)
    two = factorize.factorize(ratings, 3, method="als", reg=1e-6, until=Rounds(3))
    assert two.log.series("rmse")[-1] < 0.01
    predicted = {(r.u, r.i): r.predicted for r in factorize.predict(ratings, done, 1).collect()}
    assert predicted == pytest.approx({(u, i): y for u, i, y in rows})
    worked = factorize.factorize_workset(ratings, lr=0.05, eps=1e-3, max_rounds=4)
    assert worked.log.series("changes")[0] == 6


def test_negative_cycles_are_found_without_a_limit(spark):
    e, v, s = arcs(spark, [(0, 1, 1.0), (1, 2, -3.0), (2, 1, 1.0)]), nodes(spark, range(3)), nodes(spark, [0])
    for loop in (lambda: paths.shortest_paths(e, s, "w"), lambda: paths.shortest_paths_bulk(v, e, s, "w"), lambda: paths.multi_source(e, s, "w")):
        with pytest.raises(paths.NegativeCycle):
            loop()
    tree = arcs(spark, [(0, 1, 1.0), (1, 2, -3.0)])
    assert {r.vid: r.dist for r in paths.shortest_paths(tree, s, "w").df.collect()} == {0: 0, 1: 1, 2: -2}


def test_recommendations_go_block_by_block(spark, monkeypatch):
    monkeypatch.setattr(factorize, "USERS", 2)
    ratings = spark.createDataFrame([(u, u % 3, 1.0) for u in range(5)], "u long, i long, y double")
    rows = spark.createDataFrame([(u, [u + 1.0]) for u in range(5)], "id long, f array<double>")
    cols = spark.createDataFrame([(i, [i + 1.0]) for i in range(3)], "id long, f array<double>")
    got = factorize.recommend(ratings, factorize.Factors(rows, cols, None), 1, 2, ratings.select("u")).collect()
    want = {(u, i, p) for u in range(5) for p, i in enumerate([i for i in (2, 1, 0) if i != u % 3], 1)}
    assert {(r.u, r.i, r.place) for r in got} == want and len(got) == len(want)


def test_ratings_stay_where_they_are(spark):
    from superstep.iterate.driver import cut, place, scope

    ratings = spark.range(3000).select((F.col("id") % 1000).alias("u"), F.when(F.col("id") < 1000, 0).otherwise(F.col("id") % 97).alias("i"), F.lit(1.0).alias("y"))
    ready = factorize._prepare(ratings, 2, None)
    assert factorize._prepare(ratings, 200_000, None).partitions > ready.partitions  # what is sent is sized too
    with scope(spark, ready.partitions, factorize._IN_BLOCKS):
        grid = ready.hoist()
        blocks = grid.cells.df.where("i = 0").groupBy("ub", "ib").count().collect()
        assert len(blocks) > 2 and max(b["count"] for b in blocks) < 700  # a third of all ratings, over a line of blocks
        state = cut(place(grid.route.df.select("side", "id").distinct().withColumn("f", F.array(F.lit(0.1), F.lit(0.2))), ready.partitions, "side", "id"))
        rated = grid.meet(grid.send(state, 0, "p"), grid.send(state, 1, "q")).withColumn("e", F.col("y") - F.lit(0.05))
        plan = factorize._moved(rated, state, 2, 0.1, 0.0)._jdf.queryExecution().executedPlan().toString()
        exchanges = [line for line in plan.splitlines() if "Exchange" in line]
        assert len(exchanges) == 3  # factors of either side to their blocks, partial sums back
        assert sum("hashpartitioning(ub" in line for line in exchanges) == 2 and sum("hashpartitioning(side" in line for line in exchanges) == 1
        grid.release()


def test_factors_of_any_rank_by_workset(spark):
    rows = [(u, i, 0.3 * u + 0.2 * i + 0.1) for u in range(4) for i in range(3) if u != i]
    ratings = spark.createDataFrame([*rows, (None, 1, 1.0), (1, None, 1.0), (1, 2, None), (9, 9, None)], "u long, i long, y double")
    for rank in (1, 2, 3):
        whole = factorize.factorize(ratings, rank, lr=0.1, reg=0.01, until=Rounds(2))
        part = factorize.factorize_workset(ratings, rank, lr=0.1, reg=0.01, eps=0.0, max_rounds=2)
        for a, b in ((whole.rows, part.rows), (whole.cols, part.cols)):
            left, right = {r.id: r.f for r in a.collect()}, {r.id: r.f for r in b.collect()}
            assert left.keys() == right.keys() and all(left[k] == pytest.approx(right[k]) for k in left)
        assert {r.id for r in whole.rows.collect()} == {0, 1, 2, 3}  # what has no rating that is whole has no factor
    empty = factorize.factorize(ratings.limit(0), 2, until=Rounds(1))
    assert empty.rows.count() == empty.cols.count() == 0 and empty.log.series("rmse") == [0.0]
    assert factorize.factorize_workset(ratings.limit(0), 2).stopped_by == "Empty"
