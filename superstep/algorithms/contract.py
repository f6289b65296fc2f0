"""Connected components by star contraction: few rounds whatever the diameter.

Every round hangs the larger neighbours of each vertex on the vertex's smallest
neighbour, then the smaller ones, until only stars are left (published work on
components in map/reduce systems).  A round is two aggregates with partial
pre-aggregation and two joins; rounds are cut by tables in the shared folder,
so a lost executor costs one round at most; a table that the next round has
replaced is deleted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    least = both.groupBy("src").agg(F.min("dst").alias("low")).select("src", F.least("src", "low").alias("low"))
    return both.where("dst > src").join(least, "src").select(F.col("dst").alias("src"), F.col("low").alias("dst")).where("src <> dst").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("src").agg(F.min("dst").alias("low"))
    moved = edges.join(least, "src").select(F.col("dst").alias("src"), F.col("low").alias("dst"))
    return moved.unionByName(least.select("src", F.col("low").alias("dst"))).where("src <> dst").distinct()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.pmod(F.xxhash64("src", "dst"), F.lit(1 << 31)))).first())


def contract(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(vid, cid) of every vertex that has an edge to another; ``cid`` is the component's smallest vertex."""
    down = edges.select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).where("src <> dst").distinct()
    spark = edges.sparkSession
    path = scratch.fresh(spark, "stars")
    now = scratch.materialize(down, "stars", path=path)
    before = _state(now)
    for _ in range(max_rounds):
        old, path = path, scratch.fresh(spark, "stars")
        now = scratch.materialize(_small_star(_large_star(now)), path=path)
        scratch.delete(spark, old)
        after = _state(now)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("dst").alias("vid"), F.col("dst").alias("cid")).distinct()
    return now.select(F.col("src").alias("vid"), F.col("dst").alias("cid")).unionByName(roots)
