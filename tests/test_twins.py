"""Graphs of documents with copies, counted by classes."""

import random

from pyspark.sql import functions as F

from superstep.algorithms import components as cc
from superstep.algorithms import dense
from superstep.graph import build, twins


def test_classes_count_what_listing_counts(spark, sf_dir):
    g = build.g6(spark, sf_dir)
    shared = twins.lines_of(build.table(spark, sf_dir, "documents"))
    want = sorted(map(tuple, dense.clustering(g.vertices, g.edges).collect()))
    assert sorted(map(tuple, twins.clustering(g.vertices, shared).collect())) == want


def test_blocks_and_copies(spark):
    rng, rows = random.Random(3), []
    for v in range(1300):
        for line in rng.sample(range(400), 3):
            rows.append((v, line))
    many = spark.createDataFrame(rows, "vid long, n long").select("vid", F.encode(F.col("n").cast("string"), "utf-8").alias("line"))
    other = many.select(F.col("vid").alias("dst"), "line")
    pairs = many.withColumnRenamed("vid", "src").join(other, "line").where("src <> dst").select("src", "dst").distinct()
    want = dense.triangles(pairs).count()
    assert twins.triangles(many).first().n == want > 0


def test_copies_are_not_listed(spark):
    """3,000 documents with one line: 4.5 billion triangles."""
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("a line that is long enough to be compared with others").alias("text"))
    assert twins.triangles(twins.lines_of(docs)).first().n == 3000 * 2999 * 2998 // 6


def test_components_densest_and_links_of_classes(spark, sf_dir):
    """The same answers as from all pairs, which nothing here makes."""
    g, found = build.g6(spark, sf_dir), {}
    shared = twins.lines_of(build.table(spark, sf_dir, "documents"))
    pairs = {(r.src, r.dst) for r in g.edges.collect()}
    want, _, log = dense.densest_subgraph(g.vertices, g.edges)
    kept, weighted = twins.densest(g.vertices, shared)
    assert sorted(r.vid for r in kept.collect()) == sorted(r.vid for r in want.collect())
    for name in ("density", "vertices", "frontier"):
        assert weighted.series(name) == log.series(name), name
    cids = lambda edges: sorted(map(tuple, cc.workset(g.vertices, edges).df.select("vid", "cid").collect()))
    assert cids(twins.stars(shared)) == cids(g.edges)
    rows = twins.links(shared).collect()
    for r in rows:
        if r.kind == "member":
            found.setdefault(r.dst, []).append(r.src)
    expanded = {(a, b) for vs in found.values() for a in vs for b in vs if a != b}
    for r in rows:
        if r.kind == "link":
            expanded |= {p for a in found[r.src] for b in found[r.dst] for p in ((a, b), (b, a))}
    assert expanded == pairs


def test_links_and_densest_of_copies_stay_small(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("a line that is long enough to be compared with others").alias("text"))
    shared = twins.lines_of(docs)
    assert twins.links(shared).count() == 3000 and twins.stars(shared).count() == 2 * 2999
    kept, log = twins.densest(docs.select(F.col("doc_id").alias("vid")), shared)
    assert kept.count() == 3000 and log.series("density")[0] == 2999 / 2


def test_labels_of_classes(spark, sf_dir):
    g = build.g6(spark, sf_dir)
    shared = twins.lines_of(build.table(spark, sf_dir, "documents"))
    for rounds in (1, 4):
        want = sorted(map(tuple, dense.label_propagation(g.vertices, g.edges, rounds).df.select("vid", "label").collect()))
        assert sorted(map(tuple, twins.label_propagation(g.vertices, shared, rounds).collect())) == want


def test_labels_of_copies(spark):
    docs = spark.range(2000).select(F.col("id").alias("doc_id"), F.lit("a line that is long enough to be compared with others").alias("text"))
    got = twins.label_propagation(docs.select(F.col("doc_id").alias("vid")), twins.lines_of(docs), 1).collect()
    assert {r.vid: r.label for r in got} == {v: 0 if v else 1 for v in range(2000)}  # all hear the lowest but its owner
