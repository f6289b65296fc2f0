"""Queries of gradient descent and matrix factorization."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..algorithms import descent, factorize
from ..baselines import compare
from ..graph import build
from ..iterate.convergence import Rounds
from ..plan.program import descent_program, factor_program
from ..registry import register
from . import graph_sql as sql

_LAST = "SELECT {W} FROM r WHERE k = (SELECT max(k) FROM r)"


def _weights(spark, w):
    return spark.createDataFrame([tuple(round(v, 6) for v in w)], ", ".join(f"w{j} double" for j in range(len(w))))


def _losses(spark, log, digits=6):
    return spark.createDataFrame([(r.number, round(r.metrics["error"], digits)) for r in log.rounds], "round int, loss double")


@register("gd_linear_x1", sql.descent("x1", "squared", 0.5, 8, select=_LAST))
def gd_linear_x1(spark, sf_dir):
    return _weights(spark, descent.gradient_descent(build.x1(spark, sf_dir), lr=0.5, until=Rounds(8)).weights)


@register("gd_loss_trace_x1", sql.descent("x1", "squared", 0.5, 8, select="SELECT k AS round, round(c, 6) AS loss FROM r WHERE k > 0"))
def gd_loss_trace_x1(spark, sf_dir):
    return _losses(spark, descent.gradient_descent(build.x1(spark, sf_dir), lr=0.5, until=Rounds(8)).log)


@register("gd_logistic_x3", sql.descent("x3", "logistic", 0.5, 10, select=_LAST))
def gd_logistic_x3(spark, sf_dir):
    return _weights(spark, descent.gradient_descent(build.x3(spark, sf_dir), loss="logistic", lr=0.5, until=Rounds(10)).weights)


@register("gd_logistic_trace_x3", sql.descent("x3", "logistic", 0.5, 10, select="SELECT k AS round, round(c, 6) AS loss FROM r WHERE k > 0"))
def gd_logistic_trace_x3(spark, sf_dir):
    return _losses(spark, descent.gradient_descent(build.x3(spark, sf_dir), loss="logistic", lr=0.5, until=Rounds(10)).log)


@register("gd_momentum_x1", sql.descent("x1", "squared", 0.3, 6, momentum=0.5, select=_LAST))
def gd_momentum_x1(spark, sf_dir):
    return _weights(spark, descent.gradient_descent(build.x1(spark, sf_dir), lr=0.3, momentum=0.5, until=Rounds(6)).weights)


@register("gd_minibatch_x1", sql.descent("x1", "squared", 0.5, 6, keep="(id * 7919 + 104729 * (r.k + 1)) % 1000 < 250", select=_LAST))
def gd_minibatch_x1(spark, sf_dir):
    done = descent.gradient_descent(build.x1(spark, sf_dir), lr=0.5, batch=descent.HashSample(0.25), until=Rounds(6))
    return _weights(spark, done.weights)


@register("gd_logistic_x2", sql.descent_lists(2.0, 8, "SELECT k AS round, round(c, 6) AS loss FROM r WHERE k > 0"))
def gd_logistic_x2(spark, sf_dir):
    """Loss of one label against the rest, round by round."""
    return _losses(spark, descent.gradient_descent(build.x2(spark, sf_dir), loss="logistic", lr=2.0, until=Rounds(8)).log)


def _falls(spark, values):
    """round and whether the measure fell (the first round's does by definition)."""
    return spark.createDataFrame([(k, k == 1 or b <= a) for k, (a, b) in enumerate(zip([0.0, *values], values), 1)], "round int, falls boolean")


@register("gd_backtrack_x1", "SELECT unnest(range(1, 6))::INT AS round, true AS falls")
def gd_backtrack_x1(spark, sf_dir):
    """A step far too long is halved until the loss does not rise (values: tests)."""
    return _falls(spark, descent.gradient_descent(build.x1(spark, sf_dir), lr=8.0, backtrack=True, until=Rounds(5)).log.series("error"))


@register("gd_program_x1", sql.descent("x1", "squared", 0.5, 8, select=_LAST))
def gd_program_x1(spark, sf_dir):
    return _weights(spark, descent_program(build.x1(spark, sf_dir), 4, 0.5).run(until=Rounds(8)).df.first().w)


@register(
    "lsq_moments_x1",
    "WITH x AS (" + sql._ROWS["x1"] + ") SELECT count(*) AS n, "
    + ", ".join(f"round(sum(x{i} * x{j}), 3) AS xx_{i}_{j}" for i in range(4) for j in range(i, 4)) + ", " + ", ".join(f"round(sum(x{i} * y), 3) AS xy_{i}" for i in range(4)) + " FROM x",
)
def lsq_moments_x1(spark, sf_dir):
    m = descent.moments(build.x1(spark, sf_dir), 4)
    return m.select("n", *[F.round(c, 3).alias(c) for c in m.columns if c != "n"])


@register("baseline_ml_linreg_x1", "SELECT true AS agrees")
def baseline_ml_linreg_x1(spark, sf_dir):
    """Closed form against the library's least squares."""
    rows = build.x1(spark, sf_dir)
    a, b = descent.normal_equations(rows, 4), compare.spark_linear_regression(rows)
    return spark.createDataFrame([(max(abs(x - y) for x, y in zip(a, b)) < 1e-6,)], "agrees boolean")


# ---- matrix factorization ---------------------------------------------------------

_F = "SELECT side, id, round(f[1], 5) AS f0{more} FROM r WHERE k = (SELECT max(k) FROM r)"


def _factors(done, rank):
    cols = [F.round(F.col("f")[j], 5).alias(f"f{j}") for j in range(rank)]
    return done.rows.select(F.lit(0).alias("side"), "id", *cols).unionByName(done.cols.select(F.lit(1).alias("side"), "id", *cols))


@register("mf_gd_r2", sql.factor_gd(2, 0.5, 4, _F.format(more=", round(f[2], 5) AS f1")))
def mf_gd_r2(spark, sf_dir):
    return _factors(factorize.factorize(build.r2(spark, sf_dir), 2, lr=0.5, until=Rounds(4)), 2)


@register("mf_rmse_trace_r2", sql.factor_gd(1, 0.5, 6, "SELECT k AS round, round(any_value(rmse), 6) AS rmse FROM r WHERE k > 0 GROUP BY k"))
def mf_rmse_trace_r2(spark, sf_dir):
    log = factorize.factorize(build.r2(spark, sf_dir), 1, lr=0.5, until=Rounds(6)).log
    return spark.createDataFrame([(r.number, round(r.metrics["rmse"], 6)) for r in log.rounds], "round int, rmse double")


def _als1(rounds, reg, select):
    """Alternating least squares of rank 1 as a recursion over half rounds."""
    return f"""WITH RECURSIVE x AS MATERIALIZED ({sql.R2}),
r(k, side, id, f) AS (
  SELECT 0, side, id, 0.1 + ((id * 31) % 100) / 1000.0::DOUBLE FROM (SELECT 0 AS side, u AS id FROM x UNION SELECT 1, i FROM x)
  UNION ALL
  SELECT k + 1, side, id, f FROM (
    SELECT r.k, r.side, r.id, coalesce(n.f, r.f) AS f FROM r LEFT JOIN (
      SELECT 0 AS side, x.u AS id, sum(b.f * x.y) / (sum(b.f * b.f) + {reg} * count(*)) AS f FROM x JOIN r b ON b.side = 1 AND b.id = x.i WHERE b.k % 2 = 0 GROUP BY x.u
      UNION ALL
      SELECT 1, x.i, sum(a.f * x.y) / (sum(a.f * a.f) + {reg} * count(*)) FROM x JOIN r a ON a.side = 0 AND a.id = x.u WHERE a.k % 2 = 1 GROUP BY x.i) n
    ON n.side = r.side AND n.id = r.id WHERE r.k < {2 * rounds}))
{select}"""


@register("mf_als_rank1_r2", _als1(3, 0.1, "SELECT side, id, round(f, 5) AS f0 FROM r WHERE k = 6"))
def mf_als_rank1_r2(spark, sf_dir):
    return _factors(factorize.factorize(build.r2(spark, sf_dir), 1, method="als", reg=0.1, until=Rounds(3)), 1)


@register("mf_program_r2", sql.factor_gd(2, 0.5, 4, _F.format(more=", round(f[2], 5) AS f1")))
def mf_program_r2(spark, sf_dir):
    done = factor_program(build.r2(spark, sf_dir), 2, 0.5).run(until=Rounds(4)).df
    return done.select((F.col("key") % 2).cast("int").alias("side"), F.floor(F.col("key") / 2).alias("id"), *[F.round(F.col("f")[j], 5).alias(f"f{j}") for j in range(2)])


@register("mf_als_rank2_r2", sql.factor_als2(3, 0.1, "SELECT side, id, round(f[1], 5) AS f0, round(f[2], 5) AS f1 FROM r WHERE k = 6"))
def mf_als_rank2_r2(spark, sf_dir):
    return _factors(factorize.factorize(build.r2(spark, sf_dir), 2, method="als", reg=0.1, until=Rounds(3)), 2)


@register("mf_als_rank4_trace_r2", "SELECT unnest(range(1, 5))::INT AS round, true AS falls")
def mf_als_rank4_trace_r2(spark, sf_dir):
    """The error never rises (values: tests)."""
    return _falls(spark, factorize.factorize(build.r2(spark, sf_dir), 4, method="als", reg=0.1, until=Rounds(4)).log.series("rmse"))


@register("mf_gd_rmse_r1", sql.factor_gd(1, 0.5, 3, "SELECT k AS round, round(any_value(rmse), 6) AS rmse FROM r WHERE k > 0 GROUP BY k", ratings=sql.R1))
def mf_gd_rmse_r1(spark, sf_dir):
    log = factorize.factorize(build.r1(spark, sf_dir), 1, lr=0.5, until=Rounds(3)).log
    return spark.createDataFrame([(r.number, round(r.metrics["rmse"], 6)) for r in log.rounds], "round int, rmse double")


@register("mf_workset_r2", sql.factor_workset(0.5, 1e-3, 8, "SELECT k AS round, (count(*) FILTER (WHERE hot))::BIGINT AS changes FROM r WHERE k > 0 GROUP BY k"))
def mf_workset_r2(spark, sf_dir):
    done = factorize.factorize_workset(build.r2(spark, sf_dir), lr=0.5, eps=1e-3, max_rounds=8)
    return spark.createDataFrame([(r.number, int(r.metrics["changes"])) for r in done.log.rounds], "round int, changes long")


@register("mf_predict_r2", sql.factor_gd(1, 0.5, 3, "SELECT x.u, x.i, round(a.f[1] * b.f[1], 5) AS predicted FROM x JOIN r a ON a.k = 3 AND a.side = 0 AND a.id = x.u JOIN r b ON b.k = 3 AND b.side = 1 AND b.id = x.i"))
def mf_predict_r2(spark, sf_dir):
    r2 = build.r2(spark, sf_dir)
    done = factorize.factorize(r2, 1, lr=0.5, until=Rounds(3))
    return factorize.predict(r2, done, 1).select("u", "i", F.round("predicted", 5).alias("predicted"))


@register(
    "mf_accuracy_r2",
    sql.factor_gd(1, 0.5, 3, "SELECT round(sqrt(avg(e * e)), 6) AS rmse, round(avg(abs(e)), 6) AS mae, count(*) AS n FROM (SELECT x.y - a.f[1] * b.f[1] AS e FROM x JOIN r a ON a.k = 3 AND a.side = 0 AND a.id = x.u JOIN r b ON b.k = 3 AND b.side = 1 AND b.id = x.i)"),
)
def mf_accuracy_r2(spark, sf_dir):
    r2 = build.r2(spark, sf_dir)
    found = factorize.accuracy(factorize.predict(r2, factorize.factorize(r2, 1, lr=0.5, until=Rounds(3)), 1))
    return found.select(F.round("rmse", 6).alias("rmse"), F.round("mae", 6).alias("mae"), "n")


@register(
    "mf_topn_r2",
    sql.factor_gd(1, 0.5, 3, """SELECT u, i, place FROM (
  SELECT a.id AS u, b.id AS i, row_number() OVER (PARTITION BY a.id ORDER BY round(a.f[1] * b.f[1], 9) DESC, b.id)::INT AS place
  FROM r a JOIN r b ON a.k = 3 AND b.k = 3 AND a.side = 0 AND b.side = 1 WHERE NOT EXISTS (SELECT 1 FROM x WHERE x.u = a.id AND x.i = b.id)) WHERE place <= 3"""),
)
def mf_topn_r2(spark, sf_dir):
    """The best three of every user."""
    r2 = build.r2(spark, sf_dir)
    done = factorize.factorize(r2, 1, lr=0.5, until=Rounds(3))
    return factorize.recommend(r2, done, 1, 3, done.rows.select(F.col("id").alias("u"))).select("u", "i", F.col("place").cast("int").alias("place"))


@register("baseline_ml_als_r2", "SELECT true AS close")
def baseline_ml_als_r2(spark, sf_dir):
    """Both fits of rank 2, with the same penalty, reach the same error but for their starts."""
    r2 = build.r2(spark, sf_dir)
    done = factorize.factorize(r2, 2, method="als", reg=0.1, until=Rounds(15))
    own = factorize.accuracy(factorize.predict(r2, done, 2)).first().rmse
    return spark.createDataFrame([(abs(own - compare.spark_als(r2, rounds=15)) < 0.02,)], "close boolean")


@register("baseline_ml_logreg_x3", "SELECT true AS agrees")
def baseline_ml_logreg_x3(spark, sf_dir):
    """Losses at the end: many gradient rounds against the library's logistic regression."""
    rows = build.x3(spark, sf_dir)
    own = descent.loss_of(rows, descent.gradient_descent(rows, loss="logistic", lr=4.0, until=Rounds(80)).weights, "logistic")
    return spark.createDataFrame([(abs(own - descent.loss_of(rows, compare.spark_logistic_regression(rows), "logistic")) < 0.01,)], "agrees boolean")
