"""The execution monitor: series, heatmap, status."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..iterate.driver import LoopResult, RoundLog


def trace(result: LoopResult, *metrics: str) -> DataFrame:
    """round and the named measures (whole numbers), one row a round."""
    spark = result.df.sparkSession
    rows = [(r.number, *[int(r.metrics.get(m, 0)) for m in metrics]) for r in result.log.rounds]
    return spark.createDataFrame(rows, "round int, " + ", ".join(f"{m} long" for m in metrics))


def series(result: LoopResult, metric: str, digits: int = 6) -> DataFrame:
    spark = result.df.sparkSession
    return spark.createDataFrame([(r.number, round(float(r.metrics[metric]), digits)) for r in result.log.rounds], f"round int, {metric} double")


class Heatmap:
    """Counts changed entries by round and bucket of the key; pass ``observe`` as ``on_round`` of a loop.

    Each round's counts are one aggregate with ``buckets`` rows.
    """

    def __init__(self, key: str, buckets: int = 32, by: str = "mod", changed: Callable[[DataFrame, int], DataFrame] | None = None):
        if by not in ("mod", "hash"):
            raise ValueError("buckets are by mod or hash")
        self.key, self.buckets, self.by = key, buckets, by
        self.changed = changed or (lambda df, number: df)
        self.rows: list[tuple[int, int, int]] = []

    def bucket(self):
        value = F.col(self.key) if self.by == "mod" else F.xxhash64(self.key)
        return F.pmod(value, F.lit(self.buckets)).cast("int")

    def observe(self, number: int, delta: DataFrame) -> None:
        counted = self.changed(delta, number).groupBy(self.bucket().alias("b")).agg(F.count(F.lit(1)).alias("n")).collect()
        self.rows += [(number, r.b, r.n) for r in counted]

    def frame(self, spark: SparkSession, state: DataFrame | None = None) -> DataFrame:
        """round, bucket, active [, size]."""
        found = spark.createDataFrame(self.rows, "round int, bucket int, active long")
        if state is None:
            return found
        size = state.groupBy(self.bucket().alias("bucket")).agg(F.count(F.lit(1)).alias("size"))
        return found.join(size, "bucket").select("round", "bucket", "active", "size")


def picture(rows: list[tuple[int, int, int]], buckets: int) -> str:
    """The heatmap as text: a line a round, darker for more changes."""
    shades, most = " .:-=+*#%@", max([n for _, _, n in rows], default=1)
    lines: dict[int, list[str]] = {}
    for number, bucket, n in rows:
        lines.setdefault(number, [" "] * buckets)[bucket] = shades[min(9, -(-9 * n // most))]
    return "\n".join(f"{number:4} |{''.join(cells)}|" for number, cells in sorted(lines.items()))


def status(spark: SparkSession, log: RoundLog) -> dict:
    """Where the loop is (executing, end-of-superstep, finished) and what runs now."""
    tracker = spark.sparkContext.statusTracker()
    stages = [tracker.getStageInfo(i) for i in tracker.getActiveStageIds()]
    running = [{"stage": s.stageId, "name": s.name, "tasks": s.numTasks, "done": s.numCompletedTasks} for s in stages if s]
    return {"status": log.status, "round": len(log.rounds), "running": running}


def report(log: RoundLog) -> str:
    """The series as a text table."""
    names = sorted({m for r in log.rounds for m in r.metrics})
    head = "round       ms " + " ".join(f"{n:>12}" for n in names)
    return "\n".join([head, *[f"{r.number:5} {1000 * r.seconds:8.0f} " + " ".join(f"{r.metrics.get(n, 0):12.6g}" for n in names) for r in log.rounds]])
