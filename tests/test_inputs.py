"""Inputs of many files and rows: streams, recursion, the generating source."""

from superstep.baselines import compare
from superstep.registry import queries


def test_a_part_of_many_files_is_one_micro_batch(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events.repartition(6).write.parquet(f"{tmp_path}/events.parquet")
    for name in ("stream_watermark_late", "stream_stream_interval_join"):
        want, got = (sorted(map(tuple, queries()[name](spark, where).collect())) for where in (sf_dir, str(tmp_path)))
        assert got == want, name
    days = queries()["stream_watermark_late"](spark, str(tmp_path)).collect()
    assert sum(r.n for r in days) == events.count()


def test_recursion_has_no_limit_of_rows(spark):
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "20")
    try:
        star = spark.range(1, 101).selectExpr("0L AS src", "id AS dst")
        got = compare.reach_by_recursion(spark, star, spark.createDataFrame([(0,)], "vid long"), 2)
        assert got.count() == 101 and spark.conf.get(limit) == "20"
    finally:
        spark.conf.set(limit, before)


def test_generated_graphs_are_over_the_keys_of_a_table(spark):
    from superstep.sources.generator import graph_over

    keys = spark.createDataFrame([(k,) for k in (7, 30, 5, 12)], "k long")
    got = sorted(map(tuple, graph_over(keys, "chain", "star", "grid").collect()))
    assert got == sorted([(5, 7), (7, 12), (12, 30), (5, 7), (5, 12), (5, 30), (5, 7), (5, 12), (7, 30), (12, 30)])
