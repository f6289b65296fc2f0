"""Trusses of documents with copies, peeled by classes."""

import random

from pyspark.sql import functions as F

from superstep.algorithms import dense
from superstep.graph import build, truss, twins
from superstep.registry import queries


def _both(many, k):
    other = many.select(F.col("vid").alias("dst"), "line")
    pairs = many.withColumnRenamed("vid", "src").join(other, "line").where("src <> dst").select("src", "dst").distinct()
    got, want = truss.k_truss(many, k), dense.k_truss(pairs, k).df.select("src", "dst", "sup")
    return sorted(map(tuple, got.collect())), sorted(map(tuple, want.collect())), pairs.count() // 2


def _shared(spark, rows):
    many = spark.createDataFrame(rows, "vid long, n long").select("vid", F.encode(F.col("n").cast("string"), "utf-8").alias("line"))
    return many.join(many.groupBy("line").count().where("count > 1").select("line"), "line").select("vid", "line")


def test_classes_keep_what_listing_keeps(spark, sf_dir):
    shared = twins.lines_of(build.table(spark, sf_dir, "documents"))
    got, want, n = _both(shared, 4)
    assert got == want and 0 < len(want) < n


def test_rounds_over_several_blocks(spark):
    rng, rows = random.Random(3), []
    for v in range(1300):
        rows += [(v, line) for line in rng.sample(range(1500), 4)]
    got, want, n = _both(_shared(spark, rows), 6)
    assert got == want and 0 < len(want) < n


def test_copies_on_rare_lines_fall_together(spark):
    """Classes of one to three documents, most of whose lines are rarer than k."""
    rng, rows, v = random.Random(5), [], 0
    for _ in range(90):
        lines = rng.sample(range(80), 2)
        for _ in range(rng.randint(1, 3)):
            rows += [(v, line) for line in lines]
            v += 1
    got, want, n = _both(_shared(spark, rows), 9)
    assert got == want and 0 < len(want) < n


def test_query_lists_no_triangles_of_copies(spark, tmp_path):
    """3,000 copies: 4.5 billion triangles, 4.5 million links in several parts; and one that falls."""
    text = F.when(F.col("id") < 3000, "a line that is long enough to be compared with others").otherwise("another line that is long enough, of two documents")
    spark.range(3002).select(F.col("id").alias("doc_id"), text.alias("text")).write.parquet(str(tmp_path / "documents.parquet"))
    links = queries()["ktruss4_g6"](spark, str(tmp_path))
    row = links.agg(F.count(F.lit(1)), F.count_distinct("src", "dst"), F.min("sup"), F.max("sup"), F.count_if(F.col("src") >= F.col("dst")), F.max("dst")).first()
    assert tuple(row) == (4498500, 4498500, 2998, 2998, 0, 2999)


def test_no_shared_line(spark):
    docs = spark.range(5).select(F.col("id").alias("doc_id"), F.lit("short").alias("text"))
    assert truss.k_truss(twins.lines_of(docs), 4).collect() == []
