"""Matrix factorization: gradient steps, alternating least squares, and a workset form.

Ratings lie in a grid of blocks, by a hash of the row and a hash of the column,
and never move: factors are sent to the blocks that have ratings of their id,
and partial sums come back.  A row or column with a third of all ratings is so
spread over a whole line of blocks.  Factors are arrays keyed by (side, id),
side 0 for rows.  A gradient round reads the old factors of both sides; an
alternating round solves the rows against the columns and then the columns
against the new rows.  Ratings with a null in any column are left out.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..catalog import partitions_for
from ..iterate.convergence import Condition, Rounds, any_of
from ..iterate.driver import LoopDriver, RoundLog, cut, cut_measured, place, release, scope
from ..iterate.static import Fixed, hoist, sized, width


#: Users of one block of a recommendation; a block's factors are broadcast.
USERS = 100_000

#: Blocks lie in partitions by a hash of both coordinates; joins inside of a block need no more than that.
_IN_BLOCKS = {"spark.sql.requireAllClusterKeysForCoPartition": "false"}


@dataclass
class Factors:
    rows: DataFrame  # id, f
    cols: DataFrame  # id, f
    log: RoundLog
    stopped_by: str = ""


def start_factor(ident: Column, j: int) -> Column:
    """Deterministic start: 0.1 + ((31 id + 17 j) mod 100) / 1000."""
    return F.lit(0.1) + F.pmod(ident * 31 + j * 17, F.lit(100)) / 1000.0


def _dot(a: Column, b: Column, rank: int) -> Column:
    total = a[0] * b[0]
    for j in range(1, rank):
        total = total + a[j] * b[j]
    return total


def _with_both(ratings: DataFrame, rows: DataFrame, cols: DataFrame) -> DataFrame:
    a = rows.select(F.col("id").alias("_u"), F.col("f").alias("p"))
    b = cols.select(F.col("id").alias("_i"), F.col("f").alias("q"))
    return ratings.join(a, F.col("u") == F.col("_u")).join(b, F.col("i") == F.col("_i"))


def _rated(ratings: DataFrame) -> DataFrame:
    return ratings.select("u", "i", "y").where("u is not null and i is not null and y is not null")


@dataclass
class Grid:
    """Ratings in their blocks, and for each id the blocks that have ratings of it."""

    cells: Fixed  # ub, ib, u, i, y
    route: Fixed  # side, id, ub, ib
    partitions: int

    def send(self, factors: DataFrame, side: int, name: str) -> DataFrame:
        """Factors of one side, each once to each of its blocks, as ``name``; the only exchange is of factors."""
        on = "ui"[side]
        met = factors.where(F.col("side") == side).select("side", "id", "f").join(self.route.df.where(F.col("side") == side).hint("merge"), ["side", "id"])
        return met.select("ub", "ib", F.col("id").alias(on), F.col("f").alias(name)).repartition(self.partitions, "ub", "ib")

    def meet(self, *sent: DataFrame) -> DataFrame:
        """Ratings with the factors that were sent; a block holds an id's factors once, so the hashed side is even."""
        on = lambda d: ["ub", "ib", "u" if "u" in d.columns else "i"]
        return reduce(lambda cells, d: cells.join(d.hint("shuffle_hash"), on(d)), sent, self.cells.df)

    def release(self) -> None:
        self.cells.release()
        self.route.release()


@dataclass
class _Ready:
    cells: DataFrame
    route: DataFrame
    partitions: int

    def hoist(self) -> Grid:
        """To be called in the loop's scope."""
        return Grid(hoist(self.cells, self.partitions, "ub", "ib"), hoist(self.route, self.partitions, "side", "id"), self.partitions)


def _prepare(ratings: DataFrame, rank: int, partitions: int | None) -> _Ready:
    """Blocks and routes, sized by the ratings and by what a round sends; ``partitions`` if given is kept."""
    cells, n = _rated(ratings), partitions
    if n is None:
        cells, rows = sized(cells)
        n = partitions_for(rows, 8 + width(cells))
    lines = math.ceil(2 * math.sqrt(n))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(lines)).cast("int")
    cells = cells.select(block("u").alias("ub"), block("i").alias("ib"), "u", "i", "y")
    ends = F.inline(F.array(F.struct(F.lit(0).alias("side"), F.col("u").alias("id")), F.struct(F.lit(1).alias("side"), F.col("i").alias("id"))))
    route = cells.select(ends, "ub", "ib").distinct()
    if partitions is None:
        route, sent = sized(route)
        n = max(n, partitions_for(sent, 24 + 8 * rank))
    return _Ready(cells, route, n)


def _moved(rated: DataFrame, state: DataFrame, rank: int, lr: float, reg: float) -> DataFrame:
    """State after one gradient step of both sides; errors of ratings are taken once for both."""
    ends = F.array(F.struct(F.lit(0).alias("side"), F.col("u").alias("id"), F.col("q").alias("g")), F.struct(F.lit(1).alias("side"), F.col("i").alias("id"), F.col("p").alias("g")))
    slopes = [F.sum(F.col("e") * F.col("g")[j]).alias(f"g{j}") for j in range(rank)]
    sums = rated.select("e", F.inline(ends)).groupBy("side", "id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("e") * F.col("e")).alias("se"), *slopes)
    step = F.array(*[F.col("f")[j] + lr * (F.col(f"g{j}") / F.col("n") - reg * F.col("f")[j]) for j in range(rank)])
    return state.select("side", "id", "f").join(sums.hint("merge"), ["side", "id"]).select("side", "id", step.alias("f"), "n", "se")


def _solved(rated: DataFrame, side: int, rank: int, reg: float) -> DataFrame:
    """Least squares of each id of a side against the other side's factors ``g``.

    Ranks 1 and 2 have a closed form inside the engine; beyond, sums are taken there and the small systems solved in numpy batches.
    """
    g, upper = F.col("g"), [(i, j) for i in range(rank) for j in range(i, rank)]
    squares, sides = [F.sum(g[i] * g[j]) for i, j in upper], [F.sum(g[i] * F.col("y")) for i in range(rank)]
    s = rated.groupBy(F.col("ui"[side]).alias("id")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("e") * F.col("e")).alias("se"), F.array(*squares).alias("a"), F.array(*sides).alias("b"))
    if rank > 2:

        def solve(batches):
            for rows in batches:
                a = np.zeros((len(rows), rank, rank))
                flat = np.array(rows["a"].tolist()).reshape(len(rows), len(upper))
                for k, (i, j) in enumerate(upper):
                    a[:, i, j] = a[:, j, i] = flat[:, k]
                a += reg * rows["n"].to_numpy()[:, None, None] * np.eye(rank)
                f = np.linalg.solve(a, np.array(rows["b"].tolist()).reshape(len(rows), rank, 1))[:, :, 0]
                yield pd.DataFrame({"id": rows["id"], "f": f.tolist(), "n": rows["n"], "se": rows["se"]})

        return s.mapInPandas(solve, "id long, f array<double>, n long, se double").select(F.lit(side).alias("side"), "id", "f", "n", "se")
    ridge, a, b = reg * F.col("n"), F.col("a"), F.col("b")
    if rank == 1:
        f = F.array(b[0] / (a[0] + ridge))
    else:
        a0, a1 = a[0] + ridge, a[2] + ridge
        det = a0 * a1 - a[1] * a[1]
        f = F.array((b[0] * a1 - b[1] * a[1]) / det, (b[1] * a0 - b[0] * a[1]) / det)
    return s.select(F.lit(side).alias("side"), "id", f.alias("f"), "n", "se")


def factorize(
    ratings: DataFrame,
    rank: int = 1,
    *,
    method: str = "gd",
    lr: float = 0.01,
    reg: float = 0.0,
    until: Condition | None = None,
    max_rounds: int = 100,
    partitions: int | None = None,
    log: RoundLog | None = None,
) -> Factors:
    """Factor (u, i, y).  The log's ``rmse`` is that of the factors a round starts from, taken in the round's own job.

    A gradient round is one job, an alternating round two; what they exchange is factors (to the blocks
    of their ids) and partial sums (one row an id and task at most), never ratings.
    """
    if method not in ("gd", "als"):
        raise ValueError("method is gd or als")
    spark = ratings.sparkSession
    driver = LoopDriver(spark, log)
    stop = any_of(until or Rounds(5), Rounds(max_rounds))
    ready = _prepare(ratings, rank, partitions)
    error = F.col("y") - _dot(F.col("p"), F.col("q"), rank)
    seen = {k: F.sum(F.when(F.col("side") == 0, F.col(k))) for k in ("n", "se")}
    with scope(spark, ready.partitions, _IN_BLOCKS):
        grid = ready.hoist()
        first = grid.route.df.select("side", "id").distinct().select("side", "id", F.array(*[start_factor(F.col("id"), j) for j in range(rank)]).alias("f"))
        if method == "gd":
            state = cut(place(first, ready.partitions, "side", "id"))
        else:
            rows, cols = (cut(place(first.where(F.col("side") == s), ready.partitions, "side", "id")) for s in (0, 1))
        while not stop.met(driver.log):
            driver.begin()
            if method == "gd":
                rated = grid.meet(grid.send(state, 0, "p"), grid.send(state, 1, "q")).withColumn("e", error)
                new, sums = cut_measured(_moved(rated, state, rank, lr, reg), **seen)
                release(state)
                state = new
            else:
                rated = grid.meet(grid.send(rows, 0, "p"), grid.send(cols, 1, "q")).withColumn("e", error).withColumnRenamed("q", "g")
                new, sums = cut_measured(place(_solved(rated, 0, rank, reg), ready.partitions, "side", "id"), **seen)
                release(rows)
                rows = new
                rated = grid.meet(grid.send(rows, 0, "g")).withColumn("e", F.lit(0.0))
                new = cut(place(_solved(rated, 1, rank, reg), ready.partitions, "side", "id"))
                release(cols)
                cols = new
            driver.end(rmse=math.sqrt(sums["se"] / sums["n"]) if sums["n"] else 0.0)
        driver.finish()
        grid.release()
    if method == "gd":
        rows, cols = (state.where(F.col("side") == s) for s in (0, 1))
    return Factors(rows.select("id", "f"), cols.select("id", "f"), driver.log, str(stop))


def factorize_workset(ratings: DataFrame, rank: int = 1, *, lr: float = 0.01, reg: float = 0.0, eps: float = 1e-4, max_rounds: int = 50, partitions: int | None = None) -> Factors:
    """Gradient steps that touch only ids whose factor or partners moved by more than ``eps`` in some component.

    An id whose partners all stand still has a gradient that only its own movement changes, so it
    stays in the working set while it moves.
    """
    spark = ratings.sparkSession
    driver = LoopDriver(spark)
    cells = _rated(ratings)
    if partitions is None:
        cells, rows = sized(cells)
        partitions = partitions_for(2 * rows, max(width(cells), 24 + 8 * rank))
    ends = F.array(F.struct(F.lit(0).alias("side"), F.col("u").alias("id"), F.col("i").alias("other")), F.struct(F.lit(1).alias("side"), F.col("i").alias("id"), F.col("u").alias("other")))
    with scope(spark, partitions):
        met = hoist(cells.select(F.inline(ends), "y"), partitions, "side", "other")
        cells = met.df
        first = cells.select("side", "id").distinct()
        state, size = cut_measured(first.select("side", "id", F.array(*[start_factor(F.col("id"), j) for j in range(rank)]).alias("f"), F.lit(True).alias("hot")), hot=F.count_if("hot"))
        size = size["hot"]
        while size and driver.number < max_rounds:
            driver.begin()
            partner = state.select((1 - F.col("side")).alias("side"), F.col("id").alias("other"), F.col("f").alias("g"), F.col("hot").alias("moved"))
            touched = cells.join(partner.where("moved"), ["side", "other"]).select("side", "id").union(state.where("hot").select("side", "id")).distinct()
            work = cells.join(partner, ["side", "other"]).join(touched, ["side", "id"], "left_semi")
            own = state.select("side", "id", "f")
            error = F.col("y") - _dot(F.col("f"), F.col("g"), rank)
            grads = work.join(own, ["side", "id"]).groupBy("side", "id").agg(*[F.avg(error * F.col("g")[j]).alias(f"_g{j}") for j in range(rank)])
            stepped = F.array(*[F.col("f")[j] + lr * (F.col(f"_g{j}") - reg * F.col("f")[j]) for j in range(rank)])
            moved = state.drop("hot").join(grads, ["side", "id"], "left").withColumn("_new", F.when(F.col("_g0").isNotNull(), stepped))
            hot = F.coalesce(F.greatest(*[F.abs(F.col("_new")[j] - F.col("f")[j]) for j in range(rank)], F.lit(0.0)) > eps, F.lit(False))
            old, (state, seen) = state, cut_measured(moved.select("side", "id", F.coalesce("_new", "f").alias("f"), hot.alias("hot")), hot=F.count_if("hot"))
            size = seen["hot"]
            release(old)
            driver.end(frontier=size, changes=size)
        driver.finish()
        met.release()
    rows, cols = (state.where(F.col("side") == s).select("id", "f") for s in (0, 1))
    return Factors(rows, cols, driver.log, "Empty" if not size else "max_rounds")


def predict(pairs: DataFrame, factors: Factors, rank: int) -> DataFrame:
    """``pairs`` (u, i, ...) with ``predicted``; pairs of unknown ids go."""
    return _with_both(pairs, factors.rows, factors.cols).withColumn("predicted", _dot(F.col("p"), F.col("q"), rank)).drop("_u", "_i", "p", "q")


def recommend(ratings: DataFrame, factors: Factors, rank: int, top: int, users: DataFrame) -> DataFrame:
    """(u, i, predicted, place): the best unrated items of the stated ``users`` (u).

    Every stated user meets every item, in blocks of about ``USERS`` users whose factors are broadcast.
    """
    from pyspark.sql import Window

    u = factors.rows.join(users.select(F.col("u").alias("id")), "id", "left_semi").select(F.col("id").alias("u"), F.col("f").alias("p"))
    i = factors.cols.select(F.col("id").alias("i"), F.col("f").alias("q"))
    blocks = max(1, -(-u.count() // USERS))
    block = F.pmod(F.xxhash64("u"), F.lit(blocks))
    scored = reduce(DataFrame.unionByName, [i.join(F.broadcast(u.where(block == k))).select("u", "i", _dot(F.col("p"), F.col("q"), rank).alias("predicted")) for k in range(blocks)])
    unseen = scored.join(ratings.select("u", "i"), ["u", "i"], "left_anti")
    w = Window.partitionBy("u").orderBy(F.desc("predicted"), "i")
    return unseen.withColumn("place", F.row_number().over(w)).where(F.col("place") <= top)


def accuracy(predicted: DataFrame) -> DataFrame:
    """One row: rmse and mae of (y, predicted)."""
    e = F.col("y") - F.col("predicted")
    return predicted.agg(F.sqrt(F.avg(e * e)).alias("rmse"), F.avg(F.abs(e)).alias("mae"), F.count(F.lit(1)).alias("n"))
