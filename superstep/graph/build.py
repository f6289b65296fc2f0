"""Graphs and matrices on the given tables.

Every builder returns DataFrames; undirected graphs have both directions, no
self loop and no repeated arc.  Ids are longs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import scratch
from ..catalog import OFF, table


@dataclass
class Graph:
    vertices: DataFrame  # vid
    edges: DataFrame  # src, dst [, w]


def symmetrize(edges: DataFrame) -> DataFrame:
    """Both directions, no self loops, distinct; keeps the least ``w`` of an arc if there is one."""
    extra = [c for c in edges.columns if c not in ("src", "dst")]
    turned = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *extra)
    both = edges.select("src", "dst", *extra).union(turned).where("src <> dst")
    if extra:
        return both.groupBy("src", "dst").agg(*[F.min(c).alias(c) for c in extra])
    return both.distinct()


def endpoints(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("vid")).union(edges.select(F.col("dst").alias("vid"))).distinct()


def _undirected(pairs: DataFrame, vertices: DataFrame | None = None) -> Graph:
    edges = symmetrize(pairs)
    return Graph(endpoints(edges) if vertices is None else vertices, edges)


def _lines_of_orders(spark, sf_dir) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey)


def off(c: Column) -> Column:
    return c + F.lit(OFF).cast("long")


def g1(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers and the parts they returned in the first quarter of 1998."""
    chosen = _lines_of_orders(spark, sf_dir).where(
        (F.col("l_returnflag") == "R")
        & (F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz"))
        & (F.col("l_shipdate") < F.lit("1998-04-01").cast("timestamp_ntz"))
    )
    return _undirected(chosen.select(F.col("o_custkey").alias("src"), off(F.col("l_partkey")).alias("dst")))


def g2(spark: SparkSession, sf_dir: str) -> Graph:
    """Users and the interests of their purchases in the first two days."""
    bought = table(spark, sf_dir, "events").where(
        (F.col("event_type") == "purchase") & (F.col("ts") < F.lit("2024-01-03").cast("timestamp_ntz"))
    )
    return _undirected(bought.select(F.col("user_id").alias("src"), off(F.get_json_object("props", "$.k").cast("long")).alias("dst")))


def g3(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers and suppliers."""
    return _undirected(_lines_of_orders(spark, sf_dir).select(F.col("o_custkey").alias("src"), off(F.col("l_suppkey")).alias("dst")))


def g4(spark: SparkSession, sf_dir: str) -> Graph:
    """Events of one user at most two hours apart, in a chain; all events are vertices."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    chained = events.select("event_id", F.lead("event_id").over(w).alias("next"), "ts", F.lead("ts").over(w).alias("next_ts"))
    close = chained.where(F.col("next_ts") - F.col("ts") <= F.expr("INTERVAL '2' HOUR"))
    return _undirected(close.select(F.col("event_id").alias("src"), F.col("next").alias("dst")), events.select(F.col("event_id").alias("vid")))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, t: s + t)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


#: Vectors that one task compares with one other block of as many.
VECTOR_BLOCK = 512


def g5(spark: SparkSession, sf_dir: str, threshold: float = 0.3) -> Graph:
    """Vectors with a cosine above the threshold: exact, block against block, all vectors as vertices."""
    import pandas as pd

    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    blocks = max(1, -(-vectors.count() // VECTOR_BLOCK))
    dealt = vectors.withColumn("_b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    spread = dealt.withColumn("_o", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    paired = spread.withColumn("_i", F.least("_b", "_o")).withColumn("_j", F.greatest("_b", "_o"))

    def compare(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        x = np.array(rows["embedding"].tolist(), dtype=np.float64)
        x /= np.sqrt((x * x).sum(axis=1, keepdims=True))
        ids, block = rows["vec_id"].to_numpy(), rows["_b"].to_numpy()
        a, b = np.flatnonzero(block == key[0]), np.flatnonzero(block == key[1])
        p, q = np.nonzero(x[a] @ x[b].T > threshold)
        found = pd.DataFrame({"src": ids[a][p], "dst": ids[b][q]})
        return found[found.src != found.dst].astype("int64")

    pairs = paired.groupBy("_i", "_j").applyInPandas(compare, "src long, dst long")
    return _undirected(pairs, vectors.select(F.col("vec_id").alias("vid")))


def g6(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents that share a trimmed line of at least 40 characters; all documents are vertices."""
    docs = table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line"))
    lines = lines.where(F.length("line") >= 40).distinct()
    other = lines.select(F.col("doc_id").alias("dst"), "line")
    pairs = lines.withColumnRenamed("doc_id", "src").join(other, "line").where("src < dst").select("src", "dst").distinct()
    return _undirected(pairs, docs.select(F.col("doc_id").alias("vid")))


def g7(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts bought together in large quantities; all parts are vertices."""
    bulk = table(spark, sf_dir, "lineitem").where("l_quantity >= 45").select("l_orderkey", "l_partkey")
    other = bulk.select("l_orderkey", F.col("l_partkey").alias("dst"))
    pairs = bulk.withColumnRenamed("l_partkey", "src").join(other, "l_orderkey").where("src < dst").select("src", "dst").distinct()
    return _undirected(pairs, table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid")))


#: Buckets of time in which the global event order is built.
DAY = 86_400


def successions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event's user with the user of the next event over all users.

    The order is global, so it is cut into days: the window runs inside a day,
    and only the first event of each day meets the last of the day before.
    """
    events = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", F.to_date("ts").alias("day"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    inside = events.select("day", "user_id", F.lead("user_id").over(w).alias("next"))
    edges = events.groupBy("day").agg(
        F.min(F.struct("ts", "event_id", "user_id")).alias("first"), F.max(F.struct("ts", "event_id", "user_id")).alias("last")
    )
    # one row a day: small enough for one ordered window
    across = edges.select(F.col("last.user_id").alias("user_id"), F.lead("first.user_id").over(Window.orderBy("day")).alias("next"))
    return inside.select("user_id", "next").union(across).where("next IS NOT NULL")


def g8(spark: SparkSession, sf_dir: str, self_arcs: bool = False) -> Graph:
    """Users by succession: directed, ``w`` the number of times."""
    arcs = successions(spark, sf_dir).groupBy(F.col("user_id").alias("src"), F.col("next").alias("dst")).agg(F.count(F.lit(1)).cast("double").alias("w"))
    edges = arcs if self_arcs else arcs.where("src <> dst")
    return Graph(endpoints(edges), edges)


def links(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    found = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    return pages.select("page_id", F.regexp_extract("url", r"://([^/?#]*)", 1).alias("host"), found.alias("path"))


def dense_ids(df: DataFrame, *order: str, parts: int | None = None) -> DataFrame:
    """``df`` (distinct rows) with ``dense``, 0, 1, 2 ... in an order, without sorting all in one task.

    Rows are range-partitioned; each is numbered in its range and shifted by the sizes of the ranges before.
    """
    n = parts or max(1, df.sparkSession.sparkContext.defaultParallelism)
    ranged = scratch.materialize(df.repartitionByRange(n, *order).withColumn("_range", F.spark_partition_id()), "ranges")
    sizes = ranged.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"))
    # one row a range
    before = sizes.select(F.col("_range").alias("_r"), F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = ranged.withColumn("_k", F.row_number().over(Window.partitionBy("_range").orderBy(*order)) - 1)
    return inside.join(F.broadcast(before), F.col("_range") == F.col("_r")).select(*df.columns, (F.col("_before") + F.col("_k")).cast("long").alias("dense"))


def names_g9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense ids of the hosts and paths: ``vid`` by name, sources first."""
    pairs = links(spark, sf_dir)
    names = pairs.select(F.lit(0).alias("side"), F.col("host").alias("name")).union(pairs.select(F.lit(1).alias("side"), F.col("path"))).distinct()
    return dense_ids(names, "side", "name").select("side", "name", (F.col("dense") + 1).alias("vid"))


def g9(spark: SparkSession, sf_dir: str) -> Graph:
    """Hosts and the paths their pages link to: directed, no target links on."""
    names = names_g9(spark, sf_dir)
    a = names.where("side = 0").select(F.col("name").alias("host"), F.col("vid").alias("src"))
    b = names.where("side = 1").select(F.col("name").alias("path"), F.col("vid").alias("dst"))
    edges = links(spark, sf_dir).join(a, "host").join(b, "path").select("src", "dst").distinct()
    return Graph(names.select("vid"), edges)


def g10(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts and suppliers, ``w`` the least unit price."""
    lines = table(spark, sf_dir, "lineitem")
    pairs = lines.groupBy(F.col("l_partkey").alias("src"), off(F.col("l_suppkey")).alias("dst")).agg(
        F.min(F.col("l_extendedprice") / F.col("l_quantity")).alias("w")
    )
    return _undirected(pairs)


#: Id ranges of the levels of the hierarchy.
LEVELS = {"region": 1_000_000_000_000, "nation": 2_000_000_000_000, "customer": 3_000_000_000_000, "order": 4_000_000_000_000}


def g11(spark: SparkSession, sf_dir: str) -> Graph:
    """Region, nation, customer, order: directed from parent to child."""
    at = {k: F.lit(v) for k, v in LEVELS.items()}
    nation, customer, orders = (table(spark, sf_dir, t) for t in ("nation", "customer", "orders"))
    edges = (
        nation.select((at["region"] + F.col("n_regionkey")).alias("src"), (at["nation"] + F.col("n_nationkey")).alias("dst"))
        .union(customer.select(at["nation"] + F.col("c_nationkey"), at["customer"] + F.col("c_custkey")))
        .union(orders.select(at["customer"] + F.col("o_custkey"), at["order"] + F.col("o_orderkey")))
    )
    roots = table(spark, sf_dir, "region").select((at["region"] + F.col("r_regionkey")).alias("vid"))
    return Graph(roots.union(edges.select("dst")).distinct(), edges)


def r1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer by part: quantity / 50."""
    return _lines_of_orders(spark, sf_dir).groupBy(F.col("o_custkey").alias("u"), F.col("l_partkey").alias("i")).agg((F.sum("l_quantity") / 50).alias("y"))


def r2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User by interest: mean value / 50."""
    k = F.get_json_object("props", "$.k").cast("long")
    return table(spark, sf_dir, "events").groupBy(F.col("user_id").alias("u"), k.alias("i")).agg((F.avg("value") / 50).alias("y"))


def x1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regression rows of lineitem: x = (1, quantity / 50, discount, tax), y = price / 1e5."""
    lines = table(spark, sf_dir, "lineitem")
    row = (F.col("l_orderkey") * 100 + F.col("l_linenumber")).alias("id")
    x = F.array(F.lit(1.0), F.col("l_quantity") / 50, F.col("l_discount"), F.col("l_tax"))
    return lines.select(row, x.alias("x"), (F.col("l_extendedprice") / 1e5).alias("y"))


def x2(spark: SparkSession, sf_dir: str, label: int = 0) -> DataFrame:
    """Classification rows of embeddings: one label against the rest."""
    vectors = table(spark, sf_dir, "embeddings")
    return vectors.select(F.col("vec_id").alias("id"), F.transform("embedding", lambda v: v.cast("double")).alias("x"), (F.col("label") == label).cast("double").alias("y"))


def x3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document quality: x = (1, ln(1 + n_chars) / 10, toxic), y = quality."""
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "n_chars"), table(spark, sf_dir, "labels")
    x = F.array(F.lit(1.0), F.log1p("n_chars") / 10, F.col("toxic").cast("double"))
    return docs.join(labels, "doc_id").select(F.col("doc_id").alias("id"), x.alias("x"), F.col("quality").cast("double").alias("y"))


BUILDERS = {"g1": g1, "g2": g2, "g3": g3, "g4": g4, "g5": g5, "g6": g6, "g7": g7, "g8": g8, "g9": g9, "g10": g10, "g11": g11}


def default_source(edges: DataFrame) -> DataFrame:
    """One row: the vertex with most arcs out, the lowest id of several."""
    out = edges.groupBy("src").agg(F.count(F.lit(1)).alias("n"))
    return out.agg(F.max(F.struct("n", (-F.col("src")).alias("low"))).alias("top")).select((-F.col("top.low")).alias("vid"))
