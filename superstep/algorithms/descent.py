"""Gradient descent: a bulk loop whose partial solution is one model row.

The feature rows are the invariant.  The model reaches them as a one-row
broadcast, so every round has the same plan; what comes back is one row of
sums, pre-aggregated in each task.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..iterate.convergence import Condition, Rounds, any_of
from ..iterate.driver import LoopDriver, RoundLog, cut, release, scope
from ..iterate.static import prepare


@dataclass
class Fit:
    weights: list[float]
    log: RoundLog
    stopped_by: str


@dataclass
class HashSample:
    """A share of rows that differs from round to round: (id * a + round * b) mod m < share * m."""

    share: float
    modulus: int = 1000

    def keep(self, row_id: Column, number: int) -> Column:
        return F.pmod(row_id * 7919 + F.lit(104729 * number), F.lit(self.modulus)) < int(self.share * self.modulus)


def _dot(x: Column, w: Column) -> Column:
    return F.aggregate(F.zip_with(x, w, lambda a, b: a * b), F.lit(0.0), lambda s, t: s + t)


def _slope_and_loss(loss: str, score: Column, y: Column) -> tuple[Column, Column]:
    if loss == "squared":
        return score - y, (score - y) * (score - y) / 2
    if loss == "logistic":
        p = 1 / (1 + F.exp(-score))
        return p - y, F.greatest(score, F.lit(0.0)) - score * y + F.log1p(F.exp(-F.abs(score)))
    raise ValueError("loss is squared or logistic")


def gradient_descent(
    rows: DataFrame,
    *,
    loss: str = "squared",
    lr: float = 0.5,
    l2: float = 0.0,
    until: Condition | None = None,
    max_rounds: int = 1000,
    start: list[float] | None = None,
    batch: HashSample | None = None,
    schedule: Callable[[int], float] | None = None,
    momentum: float = 0.0,
    backtrack: bool = False,
    partitions: int | None = None,
    log: RoundLog | None = None,
    hoisted: bool = True,
) -> Fit:
    """Fit weights on rows (id, x array<double>, y).

    ``schedule`` maps the round to a factor of ``lr``; ``batch`` samples rows;
    ``backtrack`` halves the step while the loss would rise.  The log has the
    loss before each round's step.
    """
    spark = rows.sparkSession
    driver = LoopDriver(spark, log)
    ready = prepare(rows.select("id", "x", "y"), None, partitions, hoisted)
    with scope(spark, ready.partitions):
        data = cut(ready.state) if hoisted else rows.select("id", "x", "y")
        first = data.select(F.size("x").alias("d")).first()
        if first is None:
            driver.finish()
            return Fit([], driver.log, "empty")
        d = first.d
        w = np.array(start if start is not None else [0.0] * d, dtype=float)
        velocity = np.zeros(d)
        stop = any_of(until or Rounds(10), Rounds(max_rounds))

        def sums(model: np.ndarray, number: int):
            one = spark.createDataFrame([(model.tolist(),)], "w array<double>")
            part = data if batch is None else data.where(batch.keep(F.col("id"), number))
            slope, cost = _slope_and_loss(loss, F.col("_s"), F.col("y"))
            scored = part.join(F.broadcast(one)).withColumn("_s", _dot(F.col("x"), F.col("w"))).withColumn("_g", slope)
            row = scored.agg(F.count(F.lit(1)).alias("n"), F.sum(cost).alias("c"), *[F.sum(F.col("_g") * F.col("x")[j]).alias(f"g{j}") for j in range(d)]).first()
            if not row.n:
                return 0.0, np.zeros(d)
            grad = np.array([row[f"g{j}"] for j in range(d)]) / row.n + l2 * model
            return row.c / row.n + l2 * float(model @ model) / 2, grad

        while not stop.met(driver.log):
            number = driver.begin()
            cost, grad = sums(w, number)
            rate = lr * (schedule(number) if schedule else 1.0)
            velocity = momentum * velocity - rate * grad
            step = velocity
            if backtrack:
                while np.abs(step).max() > 1e-14 and sums(w + step, number)[0] > cost:
                    step = step / 2
                velocity = step
            w = w + step
            driver.end(error=cost, step=float(np.abs(step).max()))
        driver.finish()
        if hoisted:
            release(data)
    return Fit(w.tolist(), driver.log, str(stop))


def loss_of(rows: DataFrame, weights: list[float], loss: str = "squared") -> float:
    score = _dot(F.col("x"), F.array(*[F.lit(v) for v in weights]))
    return rows.agg(F.avg(_slope_and_loss(loss, score, F.col("y"))[1])).first()[0]


def decaying(rate: float = 0.1) -> Callable[[int], float]:
    return lambda number: 1 / (1 + rate * (number - 1))


def moments(rows: DataFrame, d: int) -> DataFrame:
    """One row of the sums that the normal equations need: n, sums of x_i x_j (i <= j) and of x_i y."""
    x = F.col("x")
    pairs = [F.sum(x[i] * x[j]).alias(f"xx_{i}_{j}") for i in range(d) for j in range(i, d)]
    return rows.agg(F.count(F.lit(1)).alias("n"), *pairs, *[F.sum(x[i] * F.col("y")).alias(f"xy_{i}") for i in range(d)])


def normal_equations(rows: DataFrame, d: int, l2: float = 0.0) -> list[float]:
    """Least squares in closed form, from one aggregate."""
    m = moments(rows, d).first()
    a = np.array([[m[f"xx_{min(i, j)}_{max(i, j)}"] for j in range(d)] for i in range(d)]) / m.n + l2 * np.eye(d)
    return np.linalg.solve(a, np.array([m[f"xy_{i}"] for i in range(d)]) / m.n).tolist()


def finite(weights: list[float]) -> bool:
    return all(math.isfinite(v) for v in weights)
