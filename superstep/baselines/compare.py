"""What the loops are compared with: bounded SQL recursion and the library of Spark itself."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import scratch
from ..algorithms import components

#: Spark ends a recursion beyond a million rows; this one lists every way up to its depth.
_ROW_LIMIT = "spark.sql.cteRecursionRowLimit"


def reach_by_recursion(spark: SparkSession, edges: DataFrame, sources: DataFrame, depth: int) -> DataFrame:
    """(vid, hops) by WITH RECURSIVE.  Only UNION ALL is there, so ways are listed up to a depth and then reduced.

    Computed here, while Spark's limit on the rows of a recursion is off.
    """
    edges.select("src", "dst").createOrReplaceTempView("superstep_arcs")
    sources.select("vid").createOrReplaceTempView("superstep_seeds")
    walked = spark.sql(
        f"""
        WITH RECURSIVE walk(vid, hops) MAX RECURSION LEVEL {depth + 2} AS (
          SELECT vid, 0L FROM superstep_seeds
          UNION ALL
          SELECT a.dst, w.hops + 1 FROM walk w JOIN superstep_arcs a ON a.src = w.vid WHERE w.hops < {depth})
        SELECT vid, min(hops) AS hops FROM walk GROUP BY vid"""
    )
    before = spark.conf.get(_ROW_LIMIT)
    spark.conf.set(_ROW_LIMIT, "-1")
    try:
        return scratch.materialize(walked, "recursion")
    finally:
        spark.conf.set(_ROW_LIMIT, before)


def work_of_modes(spark: SparkSession, vertices: DataFrame, edges: DataFrame, **options) -> DataFrame:
    """round, edges touched by the bulk loop, edges touched by the workset loop."""
    deg = edges.groupBy(F.col("src").alias("_v")).agg(F.count(F.lit(1)).alias("_d"))
    total = edges.count()
    done = components.workset(vertices, edges, contract_after=None, **options)
    # entries that changed in round k are the working set of round k + 1; the log has their number, the
    # degrees of the first round's set are all edges, later ones are measured below
    touched = {1: total}
    by_round: dict[int, int] = {}

    def watch(number: int, delta: DataFrame) -> None:
        by_round[number + 1] = delta.join(deg, F.col("vid") == F.col("_v")).agg(F.sum("_d")).first()[0] or 0

    components.workset_general(vertices, edges, contract_after=None, on_round=watch, **options)
    touched |= by_round
    rows = [(r.number, int(total), int(touched.get(r.number, 0))) for r in done.log.rounds]
    return spark.createDataFrame(rows, "round int, bulk long, workset long")


def spark_als(ratings: DataFrame, rank: int = 2, reg: float = 0.1, rounds: int = 5, seed: int = 1) -> float:
    """RMSE on the training cells of Spark's own alternating least squares."""
    from pyspark.ml.recommendation import ALS

    data = ratings.select(F.col("u").cast("int"), F.col("i").cast("int"), F.col("y").cast("float"))
    model = ALS(rank=rank, regParam=reg, maxIter=rounds, userCol="u", itemCol="i", ratingCol="y", seed=seed).fit(data)
    return model.transform(data).agg(F.sqrt(F.avg((F.col("y") - F.col("prediction")) ** 2))).first()[0]


def spark_linear_regression(rows: DataFrame) -> list[float]:
    """Weights of Spark's own least squares on rows whose first feature is the constant 1."""
    from pyspark.ml.functions import array_to_vector
    from pyspark.ml.regression import LinearRegression

    data = rows.select(array_to_vector(F.slice("x", 2, 1_000)).alias("features"), F.col("y").alias("label"))
    model = LinearRegression(solver="normal").fit(data)
    return [float(model.intercept), *map(float, model.coefficients)]


def spark_logistic_regression(rows: DataFrame) -> list[float]:
    """Weights of Spark's own logistic regression on rows whose first feature is the constant 1."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.functions import array_to_vector

    data = rows.select(array_to_vector(F.slice("x", 2, 1_000)).alias("features"), F.col("y").alias("label"))
    model = LogisticRegression(maxIter=200, tol=1e-10).fit(data)
    return [float(model.intercept), *map(float, model.coefficients)]
