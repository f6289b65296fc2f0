"""What all loops share: scoped settings, lineage cuts, the barrier, the log.

A loop keeps its state and its static inputs hash-partitioned and sorted by
key, with one number of partitions throughout.  Adaptive execution would
re-plan those partitions, so it is off inside rounds and restored after them.

A cut is a reliable checkpoint in the folder that the session names: it keeps
partitioning and order (unlike a Parquet round trip), survives lost executors
(unlike block-manager checkpoints), and ends the growth of the plan.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation, SparkSession

from .. import scratch

_SCOPED = {"spark.sql.adaptive.enabled": "false"}


@contextmanager
def scope(spark: SparkSession, partitions: int, more: dict[str, str] | None = None) -> Iterator[None]:
    """Settings of a loop's rounds (and ``more`` of its own), put back whatever happens."""
    wanted = _SCOPED | {"spark.sql.shuffle.partitions": str(partitions)} | (more or {})
    before = {k: spark.conf.get(k, None) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v) if v is not None else spark.conf.unset(k)


def _ensure_folder(spark: SparkSession) -> None:
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(f"{scratch.root(spark)}/superstep-loops")


#: Estimated bytes beyond which a size says nothing (a 64-bit length, Spark's own size of what it does not know).
UNKNOWN_BYTES = (1 << 63) - 1


def _forget_size(df: DataFrame) -> DataFrame:
    """``df``, a cut, without an estimate of its size that has outgrown 64 bits.

    A cut keeps the estimate of the plan it was computed by, and a join's is the product of its sides.  Over
    rounds that number doubles its digits, until the driver does nothing but multiply it.
    """
    spark = df.sparkSession
    jvm, plan = spark.sparkContext._jvm, df._jdf.queryExecution().analyzed()
    if plan.stats().sizeInBytes() <= UNKNOWN_BYTES:
        return df
    none = jvm.scala.Option.empty()
    plain = jvm.org.apache.spark.sql.execution.LogicalRDD(
        plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), plan.isStreaming(), plan.stream(), spark._jsparkSession, none, none
    )
    return type(df)(jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, plain), spark)


def cut(df: DataFrame) -> DataFrame:
    """Compute ``df`` now and return it without its history."""
    _ensure_folder(df.sparkSession)
    return _forget_size(df.checkpoint(eager=True))  # one job: an eager checkpoint computes its rows while it writes them


def cut_measured(df: DataFrame, **measures: Column) -> tuple[DataFrame, dict]:
    """``cut`` and aggregates over the rows it writes, in the same job."""
    seen = Observation()
    out = cut(df.observe(seen, *[m.alias(n) for n, m in measures.items()]))
    return out, seen.get


def release(df: DataFrame | None) -> None:
    """Delete the files (and the cached copy) of a cut that no later round reads."""
    if df is None:
        return
    plan = df._jdf.queryExecution().analyzed()
    if plan.getClass().getSimpleName() != "LogicalRDD":
        return
    if df.storageLevel.useMemory:
        df.unpersist()
    file = plan.rdd().getCheckpointFile()
    if file.isDefined():
        scratch.delete(df.sparkSession, file.get())


def place(df: DataFrame, partitions: int, *key: str) -> DataFrame:
    """Hash-partition by ``key`` and sort, the layout that every round relies on."""
    return df.repartition(partitions, *key).sortWithinPartitions(*key)


@dataclass
class Round:
    number: int
    seconds: float
    metrics: dict[str, float] = field(default_factory=dict)


@dataclass
class RoundLog:
    """The monitor's series: one entry for each closed round."""

    run_id: str = field(default_factory=lambda: uuid.uuid4().hex)
    rounds: list[Round] = field(default_factory=list)
    started: float = field(default_factory=time.time)
    status: str = "executing"

    def series(self, metric: str) -> list[float]:
        return [r.metrics[metric] for r in self.rounds if metric in r.metrics]

    def last(self) -> Round | None:
        return self.rounds[-1] if self.rounds else None

    def frame(self, spark: SparkSession) -> DataFrame:
        """run_id, round, metric, value; a row for each measure of each round."""
        rows = [(self.run_id, r.number, m, float(v)) for r in self.rounds for m, v in [("ms", 1000 * r.seconds), *r.metrics.items()]]
        return spark.createDataFrame(rows, "run_id string, round int, metric string, value double")


class LoopDriver:
    """Counts rounds and closes each with a barrier: the cut is an action, and the next round reads only cuts."""

    def __init__(self, spark: SparkSession, log: RoundLog | None = None):
        self.spark, self.log, self.number = spark, log or RoundLog(), 0
        self._began = time.time()

    def begin(self) -> int:
        self.number += 1
        self._began = time.time()
        self.log.status = "executing"
        return self.number

    def end(self, **metrics: float) -> Round:
        done = Round(self.number, time.time() - self._began, metrics)
        self.log.rounds.append(done)
        self.log.status = "end-of-superstep"
        return done

    def finish(self) -> None:
        self.log.status = "finished"


@dataclass
class LoopResult:
    df: DataFrame
    log: RoundLog
    stopped_by: str = ""
    plan: object = None

    @property
    def rounds(self) -> int:
        return len(self.log.rounds)


class LoopSchemaError(ValueError):
    """A step returned another schema than the loop's state has."""


def same_schema(wanted: DataFrame, got: DataFrame, what: str) -> DataFrame:
    """``got`` with the columns of ``wanted`` in order, or a LoopSchemaError."""
    a, b = {f.name: f.dataType for f in wanted.schema}, {f.name: f.dataType for f in got.schema}
    if a != b:
        raise LoopSchemaError(f"{what} has {got.schema.simpleString()}, the loop needs {wanted.schema.simpleString()}")
    return got.select(*wanted.columns)
