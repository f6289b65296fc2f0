"""The relational surface around the loops: scans, joins, aggregates, windows, sets, functions, user functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..algorithms import components as cc
from ..catalog import table
from ..functions.udfs import formula_arrow, formula_iter, formula_pandas, formula_plain, label_mean, neighbours
from ..graph import build
from ..registry import register
from ..sources.files import bucketed_edges, edge_list, round_trip, write_rounds
from ..sources.generator import graph_over
from . import graph_sql as sql


class Tables:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return table(self.spark, self.dir, name)


def q(key: str, oracle: str | None, build_query) -> None:
    register(key, oracle)(lambda spark, sf_dir: build_query(Tables(spark, sf_dir)))


C, n1 = F.col, lambda: F.count(F.lit(1))
r2 = lambda c: F.round(c, 2)
r4 = lambda c: F.round(c, 4)
ts = lambda s: F.lit(s).cast("timestamp_ntz")

# ---- scans, sources, sinks -----------------------------------------------------------

q("scan_parquet_lineitem", "SELECT l_orderkey, l_partkey, l_quantity, l_shipdate FROM lineitem", lambda t: t.lineitem.select("l_orderkey", "l_partkey", "l_quantity", "l_shipdate"))
q("scan_filter_pushdown", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1998-04-01'",
  lambda t: t.lineitem.where((C("l_returnflag") == "R") & (C("l_shipdate") >= ts("1998-01-01")) & (C("l_shipdate") < ts("1998-04-01"))).select("l_orderkey", "l_partkey"))
q("roundtrip_csv_nation", "SELECT * FROM nation", lambda t: round_trip(t.nation, "csv"))
q("roundtrip_json_region", "SELECT * FROM region", lambda t: round_trip(t.region, "json"))
q("roundtrip_orc_supplier", "SELECT * FROM supplier", lambda t: round_trip(t.supplier, "orc"))
q("roundtrip_text_benchmark", "SELECT CAST(item_id AS VARCHAR) AS value FROM benchmark", lambda t: round_trip(t.benchmark.select(C("item_id").cast("string").alias("value")), "text"))
q("roundtrip_partitioned_orders", "SELECT o_orderkey, o_totalprice, o_orderstatus FROM orders WHERE o_orderstatus = 'F'",
  lambda t: round_trip(t.orders.select("o_orderkey", "o_totalprice", "o_orderstatus"), "parquet", by="o_orderstatus").where("o_orderstatus = 'F'"))
q("edge_source_bucketed", f"WITH {sql.graph('g10')} SELECT src, count(*)::BIGINT AS degree FROM e GROUP BY src",
  lambda t: bucketed_edges(build.g10(t.spark, t.dir).edges, 8).groupBy("src").agg(n1().alias("degree")))
q("edge_list_text_parse", f"WITH {sql.graph('g1')} SELECT src, dst FROM e", lambda t: edge_list(build.g1(t.spark, t.dir).edges))
q("python_source_generator", """WITH d AS MATERIALIZED (SELECT c_custkey AS vid, row_number() OVER (ORDER BY c_custkey) - 1 AS k, count(*) OVER () AS n, floor(sqrt(count(*) OVER ()))::BIGINT AS side FROM customer),
a AS (SELECT k AS x, k + 1 AS y FROM d WHERE k + 1 < n UNION ALL SELECT 0, k FROM d WHERE k > 0
  UNION ALL SELECT k, k + 1 FROM d WHERE k < side * side AND k % side < side - 1 UNION ALL SELECT k, k + side FROM d WHERE k + side < side * side)
SELECT p.vid AS src, q.vid AS dst FROM a JOIN d p ON p.k = x JOIN d q ON q.k = y""",
  lambda t: graph_over(t.customer.select("c_custkey"), "chain", "star", "grid"))
q("sink_round_partitions", sql.rounds_of_components("g1", "SELECT k AS round, count(*)::BIGINT AS changes FROM r WHERE k > 0 AND ch GROUP BY k"), lambda t: write_rounds(build.g1(t.spark, t.dir)))


def _noop(t: Tables) -> DataFrame:
    from pyspark.sql import Observation

    seen = Observation("lineitem")
    t.lineitem.observe(seen, n1().alias("rows"), r2(F.sum("l_quantity")).alias("quantity")).write.format("noop").mode("overwrite").save()
    return t.spark.createDataFrame([(seen.get["rows"], seen.get["quantity"])], "rows long, quantity double")


q("noop_sink_metrics", "SELECT count(*) AS rows, round(sum(l_quantity), 2) AS quantity FROM lineitem", _noop)

# ---- projections, filters ---------------------------------------------------------------

q("proj_computed", "SELECT l_orderkey, l_linenumber, floor(l_extendedprice * (1 - l_discount) * (1 + l_tax))::BIGINT AS net FROM lineitem",
  lambda t: t.lineitem.select("l_orderkey", "l_linenumber", F.floor(C("l_extendedprice") * (1 - C("l_discount")) * (1 + C("l_tax"))).alias("net")))
q("proj_struct_fields", "SELECT o_orderkey AS k, o_totalprice AS p FROM orders", lambda t: t.orders.select(F.struct(C("o_orderkey").alias("k"), C("o_totalprice").alias("p")).alias("s")).select(C("s").getField("k").alias("k"), C("s.p").alias("p")))
q("filter_and_or_not", "SELECT o_orderkey FROM orders WHERE (o_orderstatus = 'F' OR o_totalprice > 200000) AND NOT o_orderpriority LIKE '1%'",
  lambda t: t.orders.where(((C("o_orderstatus") == "F") | (C("o_totalprice") > 200000)) & ~C("o_orderpriority").like("1%")).select("o_orderkey"))
q("filter_in_list", "SELECT o_orderkey FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH')", lambda t: t.orders.where(C("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey"))
q("filter_between_dates", "SELECT o_orderkey FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-12-31'", lambda t: t.orders.where(C("o_orderdate").between(ts("1996-01-01"), ts("1996-12-31"))).select("o_orderkey"))
q("filter_like", "SELECT p_partkey FROM part WHERE p_name LIKE '%ring'", lambda t: t.part.where(C("p_name").like("%ring")).select("p_partkey"))
q("filter_null_safe", "SELECT a, b FROM (SELECT user_id AS a, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS b FROM events) WHERE a IS NOT DISTINCT FROM b OR b IS NULL",
  lambda t: t.events.select(C("user_id").alias("a"), F.lead("user_id").over(Window.partitionBy("event_type").orderBy("ts", "event_id")).alias("b")).where(C("a").eqNullSafe(C("b")) | C("b").isNull()))
q("case_when_bucket", "SELECT CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS band, count(*) AS n FROM customer GROUP BY 1",
  lambda t: t.customer.groupBy(F.when(C("c_acctbal") < 0, "debt").when(C("c_acctbal") < 5000, "low").otherwise("high").alias("band")).agg(n1().alias("n")))

# ---- joins ---------------------------------------------------------------------------------

_OC = "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey"
_oc = lambda t, hint=None: t.orders.join(t.customer.hint(hint) if hint else t.customer, C("o_custkey") == C("c_custkey")).select("o_orderkey", "c_name")
q("join_inner_hash", _OC, _oc)
q("join_broadcast", _OC, lambda t: _oc(t, "broadcast"))
q("join_sort_merge", _OC, lambda t: _oc(t, "merge"))
q("join_shuffle_hash", _OC, lambda t: _oc(t, "shuffle_hash"))
_few = lambda t: t.lineitem.where("l_quantity >= 49").select("l_partkey", "l_orderkey")
for _how, _word in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    q(f"join_{_how}", f"SELECT p_partkey, l_orderkey FROM part {_word} JOIN (SELECT * FROM lineitem WHERE l_quantity >= 49) ON p_partkey = l_partkey",
      lambda t, how=_how: t.part.join(_few(t), C("p_partkey") == C("l_partkey"), how).select("p_partkey", "l_orderkey"))
_98 = "SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1999-01-01'"
_o98 = lambda t: t.orders.where((C("o_orderdate") >= ts("1998-01-01")) & (C("o_orderdate") < ts("1999-01-01")))
q("join_semi", f"SELECT c_custkey FROM customer WHERE EXISTS ({_98})", lambda t: t.customer.join(_o98(t), C("o_custkey") == C("c_custkey"), "left_semi").select("c_custkey"))
q("join_anti", f"SELECT c_custkey FROM customer WHERE NOT EXISTS ({_98})", lambda t: t.customer.join(_o98(t), C("o_custkey") == C("c_custkey"), "left_anti").select("c_custkey"))
q("join_cross", "SELECT n_nationkey, r_regionkey FROM nation, region", lambda t: t.nation.join(F.broadcast(t.region)).select("n_nationkey", "r_regionkey"))
q("join_theta_range", "SELECT s_suppkey, c_nationkey FROM supplier JOIN (SELECT c_nationkey, min(c_acctbal) AS lo, avg(c_acctbal) AS hi FROM customer GROUP BY 1) b ON s_acctbal BETWEEN lo AND hi",
  lambda t: t.supplier.join(F.broadcast(t.customer.groupBy("c_nationkey").agg(F.min("c_acctbal").alias("lo"), F.avg("c_acctbal").alias("hi"))), C("s_acctbal").between(C("lo"), C("hi"))).select("s_suppkey", "c_nationkey"))


def _interval(t: Tables) -> DataFrame:
    """Clicks of the user within the 30 minutes before a purchase: equal user and time bucket, then the exact range."""
    epoch = lambda c: F.unix_seconds(C(c).cast("timestamp"))
    e = t.events
    click = e.where("event_type = 'click'").select(C("event_id").alias("click"), C("user_id").alias("_u"), C("ts").alias("_ts"))
    click = click.withColumn("_b", F.floor(epoch("_ts") / 1800))
    buy = e.where("event_type = 'purchase'").select(C("event_id").alias("purchase"), "user_id", "ts")
    buy = buy.withColumn("_b", F.explode(F.array(F.floor(epoch("ts") / 1800), F.floor(epoch("ts") / 1800) - 1)))
    within = (C("_ts") <= C("ts")) & (C("_ts") >= C("ts") - F.expr("INTERVAL '30' MINUTE"))
    return buy.join(click, (buy["_b"] == click["_b"]) & (C("user_id") == C("_u")) & within).select("click", "purchase")


q("join_interval", "SELECT c.event_id AS click, p.event_id AS purchase FROM events p JOIN events c ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts BETWEEN p.ts - INTERVAL 30 MINUTE AND p.ts", _interval)


def _asof(t: Tables) -> DataFrame:
    """The last view at or before each purchase of the user: one sort by user and time, no pairs."""
    e = t.events.where("event_type IN ('view', 'purchase')")
    view = F.when(C("event_type") == "view", C("event_id"))
    w = Window.partitionBy("user_id").orderBy("ts", F.when(C("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = e.select("event_id", "event_type", F.last(view, ignorenulls=True).over(w).alias("view_id"), F.last(F.when(C("event_type") == "view", C("ts")), ignorenulls=True).over(w).alias("view_ts"))
    return seen.where("event_type = 'purchase'").select(C("event_id").alias("purchase"), "view_ts")


q("join_asof", "SELECT p.event_id AS purchase, v.ts AS view_ts FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts", _asof)
q("join_self", f"WITH {sql.graph('g7')} SELECT src, dst FROM e", lambda t: build.g7(t.spark, t.dir).edges)


def _salted(t: Tables) -> DataFrame:
    """A hub's rows are spread over salts, the small side is repeated for each."""
    salts = 8
    big = t.lineitem.select("l_orderkey", "l_linenumber", "l_suppkey").withColumn("_salt", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(salts)))
    small = t.supplier.select("s_suppkey", "s_nationkey").withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return big.join(small, (C("l_suppkey") == C("s_suppkey")) & (big["_salt"] == small["_salt"])).groupBy("s_nationkey").agg(n1().alias("n"))


q("join_skew_salted", "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1", _salted)
q("join_lateral_top1", "SELECT c_custkey, o_orderkey FROM customer JOIN (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey) AS k FROM orders) ON o_custkey = c_custkey WHERE k = 1",
  lambda t: t.customer.join(t.orders.groupBy("o_custkey").agg(F.max(F.struct("o_orderdate", (-C("o_orderkey")).alias("k"))).alias("m")), C("o_custkey") == C("c_custkey")).select("c_custkey", (-C("m.k")).alias("o_orderkey")))

# ---- aggregates ---------------------------------------------------------------------------------

q("agg_hash_sum", "SELECT l_returnflag, l_linestatus, sum(l_quantity) AS quantity, count(*) AS n FROM lineitem GROUP BY ALL", lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("quantity"), n1().alias("n")))
q("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12", lambda t: t.orders.groupBy("o_custkey").agg(n1().alias("n")).where("n > 12"))
q("agg_sort_string_max", "SELECT p_brand, max(p_name) AS name FROM part GROUP BY 1", lambda t: t.part.groupBy("p_brand").agg(F.max("p_name").alias("name")))
q("agg_partial_final_min", f"WITH {sql.graph('g7')} SELECT dst, min(src) AS low FROM e GROUP BY dst", lambda t: build.g7(t.spark, t.dir).edges.groupBy("dst").agg(F.min("src").alias("low")))
q("agg_distinct", "SELECT count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem)", lambda t: t.lineitem.select("l_orderkey", "l_linenumber").distinct().agg(n1().alias("n")))
q("agg_count_distinct_multi", "SELECT count(DISTINCT o_custkey) AS a, count(DISTINCT o_orderpriority) AS b, count(DISTINCT o_orderstatus) AS c FROM orders",
  lambda t: t.orders.agg(F.countDistinct("o_custkey").alias("a"), F.countDistinct("o_orderpriority").alias("b"), F.countDistinct("o_orderstatus").alias("c")))
_ORD = "(SELECT o_orderstatus AS s, o_orderpriority AS p, year(o_orderdate)::INT AS y FROM orders)"


def _view(t: Tables) -> SparkSession:
    t.orders.select(C("o_orderstatus").alias("s"), C("o_orderpriority").alias("p"), F.year("o_orderdate").alias("y")).createOrReplaceTempView("superstep_orders")
    return t.spark


q("agg_grouping_sets", f"SELECT s, p, grouping(s, p)::BIGINT AS g, count(*) AS n FROM {_ORD} GROUP BY GROUPING SETS ((s, p), (s), ())",
  lambda t: _view(t).sql("SELECT s, p, grouping_id(s, p) AS g, count(*) AS n FROM superstep_orders GROUP BY GROUPING SETS ((s, p), (s), ())"))
q("agg_cube", f"SELECT s, y, count(*) AS n FROM {_ORD} GROUP BY CUBE (s, y)", lambda t: _view(t).table("superstep_orders").cube("s", "y").agg(n1().alias("n")))
q("agg_rollup", f"SELECT y, p, count(*) AS n FROM {_ORD} GROUP BY ROLLUP (y, p)", lambda t: _view(t).table("superstep_orders").rollup("y", "p").agg(n1().alias("n")))
q("agg_filter_clause", "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views, count(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM events GROUP BY 1",
  lambda t: t.events.groupBy("user_id").agg(F.count_if(C("event_type") == "view").alias("views"), F.count_if(C("event_type") == "purchase").alias("purchases")))
q("agg_pivot", "SELECT user_id, nullif(count(*) FILTER (WHERE event_type = 'click'), 0) AS click, nullif(count(*) FILTER (WHERE event_type = 'view'), 0) AS view FROM events GROUP BY 1",
  lambda t: t.events.groupBy("user_id").pivot("event_type", ["click", "view"]).agg(n1()))
_cheap = "SELECT l_partkey, {f} AS supplier FROM (SELECT l_partkey, l_suppkey, {g}(l_extendedprice) AS p FROM lineitem GROUP BY 1, 2) GROUP BY 1"
_prices = lambda t, f: t.lineitem.groupBy("l_partkey", "l_suppkey").agg(f("l_extendedprice").alias("p"))
q("agg_min_by", _cheap.format(f="arg_min(l_suppkey, p * 10000 + l_suppkey / 10000)", g="min"), lambda t: _prices(t, F.min).groupBy("l_partkey").agg(F.min_by("l_suppkey", C("p") * 10000 + C("l_suppkey") / 10000).alias("supplier")))
q("agg_max_by", _cheap.format(f="arg_max(l_suppkey, p * 10000 + l_suppkey / 10000)", g="max"), lambda t: _prices(t, F.max).groupBy("l_partkey").agg(F.max_by("l_suppkey", C("p") * 10000 + C("l_suppkey") / 10000).alias("supplier")))
q("agg_argmin_struct", "SELECT l_partkey, m.s AS supplier FROM (SELECT l_partkey, min({'p': l_extendedprice, 's': l_suppkey}) AS m FROM lineitem GROUP BY 1)",
  lambda t: t.lineitem.groupBy("l_partkey").agg(F.min(F.struct("l_extendedprice", "l_suppkey")).alias("m")).select("l_partkey", C("m.l_suppkey").alias("supplier")))
q("agg_collect_sorted", f"WITH {sql.graph('g1')} SELECT src, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS near FROM e GROUP BY src",
  lambda t: build.g1(t.spark, t.dir).edges.groupBy("src").agg(F.array_join(F.transform(F.sort_array(F.collect_set("dst")), lambda x: x.cast("string")), ",").alias("near")))
q("agg_stats", "SELECT round(stddev_samp(l_quantity), 4) AS sd, round(corr(l_quantity, l_extendedprice), 4) AS r, round(covar_pop(l_discount, l_tax), 8) AS cv, round(regr_slope(l_extendedprice, l_quantity), 2) AS slope FROM lineitem",
  lambda t: t.lineitem.agg(r4(F.stddev_samp("l_quantity")).alias("sd"), r4(F.corr("l_quantity", "l_extendedprice")).alias("r"), F.round(F.covar_pop("l_discount", "l_tax"), 8).alias("cv"), r2(F.regr_slope("l_extendedprice", "l_quantity")).alias("slope")))
q("agg_percentile_exact", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median FROM events GROUP BY 1", lambda t: t.events.groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median")))
# within five times the stated error of the exact count; of the percentile, by rank, with an accuracy of 10,000
q("agg_approx_count_distinct", "SELECT true AS within", lambda t: t.events.agg(
    (F.abs(F.approx_count_distinct("user_id", 0.05) - F.countDistinct("user_id")) <= 0.25 * F.countDistinct("user_id")).alias("within")))
q("agg_approx_percentile", "SELECT DISTINCT event_type, true AS within FROM events", lambda t: t.events.join(
    t.events.groupBy(C("event_type").alias("_t")).agg(F.percentile_approx("value", 0.5).alias("_m"), n1().alias("_n")), C("event_type") == C("_t"))
  .groupBy("event_type").agg((F.abs(F.sum((C("value") <= C("_m")).cast("int")) - F.max("_n") / 2) <= F.max("_n") / 1000 + 2).alias("within")))
q("agg_vector_sum", "SELECT label, (i - 1)::INT AS idx, round(avg(embedding[i]::DOUBLE), 4) AS mean FROM embeddings, unnest(generate_series(1, 64)) AS s(i) GROUP BY 1, 2",
  lambda t: t.embeddings.select("label", F.posexplode("embedding").alias("idx", "v")).groupBy("label", "idx").agg(r4(F.avg(C("v").cast("double"))).alias("mean")))

# ---- windows, sorts, sets --------------------------------------------------------------------------

_byprice = lambda: Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
_WP = "WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)"
q("win_row_number", f"SELECT o_orderkey, row_number() OVER w::INT AS k FROM orders {_WP}".replace("OVER w::INT", "OVER w"), lambda t: t.orders.select("o_orderkey", F.row_number().over(_byprice()).alias("k")))
q("win_rank_dense", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)",
  lambda t: t.orders.select("o_orderkey", F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("r"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("d")))
q("win_ntile", f"SELECT o_orderkey, ntile(4) OVER w AS k FROM orders {_WP}", lambda t: t.orders.select("o_orderkey", F.ntile(4).over(_byprice()).alias("k")))
q("win_cume_dist", f"SELECT o_orderkey, round(cume_dist() OVER w, 6) AS c FROM orders {_WP}", lambda t: t.orders.select("o_orderkey", F.round(F.cume_dist().over(_byprice()), 6).alias("c")))
_byts = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_WT = "WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"
q("win_lag_lead", f"SELECT event_id, lag(event_id) OVER w AS a, lead(event_id) OVER w AS b FROM events {_WT}", lambda t: t.events.select("event_id", F.lag("event_id").over(_byts()).alias("a"), F.lead("event_id").over(_byts()).alias("b")))
q("win_running_sum", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 3) AS s FROM events",
  lambda t: t.events.select("event_id", F.round(F.sum("value").over(_byts().rowsBetween(Window.unboundedPreceding, 0)), 3).alias("s")))
q("win_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 24 HOUR PRECEDING AND CURRENT ROW) AS n FROM events",
  lambda t: t.events.withColumn("s", F.unix_micros(C("ts").cast("timestamp"))).select("event_id", n1().over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86_400_000_000, 0)).alias("n")))
q("win_first_last", f"SELECT DISTINCT user_id, first_value(event_id) OVER w AS a, last_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS b FROM events {_WT}",
  lambda t: t.events.select("user_id", F.first_value("event_id").over(_byts()).alias("a"), F.last_value("event_id").over(_byts().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("b")).distinct())
q("win_topk_per_group", "SELECT p_brand, p_partkey, k FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3",
  lambda t: t.part.select("p_brand", "p_partkey", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")).alias("k")).where("k <= 3"))
_SESS = "SELECT event_id, min(event_id) OVER (PARTITION BY user_id, s) AS session FROM (SELECT *, sum(CASE WHEN p IS NULL OR ts - p > INTERVAL 2 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events))"


def _sessions(t: Tables) -> DataFrame:
    new = F.lag("ts").over(_byts()).isNull() | (C("ts") - F.lag("ts").over(_byts()) > F.expr("INTERVAL '2' HOUR"))
    numbered = t.events.select("event_id", "user_id", "ts", new.cast("int").alias("_new")).withColumn("_s", F.sum("_new").over(_byts()))
    return numbered.select("event_id", F.min("event_id").over(Window.partitionBy("user_id", "_s")).alias("session"))


q("win_sessionize", _SESS, _sessions)
q("sessions_as_components", _SESS, lambda t: (lambda g: cc.workset(g.vertices, g.edges).df.select(C("vid").alias("event_id"), C("cid").alias("session")))(build.g4(t.spark, t.dir)))
q("sort_multi_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_orderpriority, o_totalprice DESC, o_orderkey LIMIT 50", lambda t: t.orders.orderBy("o_orderpriority", F.desc("o_totalprice"), "o_orderkey").limit(50).select("o_orderkey", "o_totalprice"))
q("topk_prices", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20", lambda t: t.part.orderBy(F.desc("p_retailprice"), "p_partkey").limit(20).select("p_partkey", "p_retailprice"))
q("sample_mod", "SELECT c_custkey FROM customer WHERE c_custkey % 10 = 3", lambda t: t.customer.where(F.pmod(C("c_custkey"), F.lit(10)) == 3).select("c_custkey"))
_cn, _sn = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
_c, _s = (lambda t: t.customer.select(C("c_nationkey").alias("k"))), (lambda t: t.supplier.select(C("s_nationkey").alias("k")))
for _key, _word, _fn in (("union_all", "UNION ALL", "unionAll"), ("intersect", "INTERSECT", "intersect"), ("except", "EXCEPT", "subtract"), ("except_all", "EXCEPT ALL", "exceptAll"), ("intersect_all", "INTERSECT ALL", "intersectAll")):
    q(f"set_{_key}", f"{_cn} {_word} {_sn}", lambda t, fn=_fn: getattr(_c(t), fn)(_s(t)))
q("set_union", f"{_cn} UNION {_sn}", lambda t: _c(t).union(_s(t)).distinct())

# ---- scalar functions -----------------------------------------------------------------------------------

q("fn_string_basic", "SELECT p_partkey, lower(p_name) AS a, substr(p_name, 2, 4) AS b, replace(p_type, ' ', '_') AS c, concat_ws('-', p_brand, p_size::VARCHAR) AS d, length(trim(p_name)) AS e FROM part",
  lambda t: t.part.select("p_partkey", F.lower("p_name").alias("a"), F.substring("p_name", 2, 4).alias("b"), F.replace(C("p_type"), F.lit(" "), F.lit("_")).alias("c"), F.concat_ws("-", "p_brand", C("p_size").cast("string")).alias("d"), F.length(F.trim("p_name")).alias("e")))
q("fn_regex_links", "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS path FROM pages", lambda t: t.pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("path")))
q("fn_split_explode", "SELECT doc_id, trim(unnest(string_split(text, chr(10))), ' ') AS line FROM documents", lambda t: t.documents.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")))
q("fn_date_parts", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, quarter(o_orderdate) AS qu FROM orders", lambda t: t.orders.select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofmonth("o_orderdate").alias("d"), F.quarter("o_orderdate").alias("qu")))
q("fn_date_trunc", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m FROM orders", lambda t: t.orders.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m")))
q("fn_date_diff", "SELECT l_orderkey, l_linenumber, l_partkey, datediff('day', o_orderdate, l_shipdate)::INT AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey", lambda t: t.lineitem.join(t.orders, C("l_orderkey") == C("o_orderkey")).select("l_orderkey", "l_linenumber", "l_partkey", F.datediff("l_shipdate", "o_orderdate").alias("d")))
q("fn_interval_add", "SELECT o_orderkey, o_orderdate + INTERVAL 1 MONTH AS m, o_orderdate + INTERVAL 36 HOUR AS h FROM orders", lambda t: t.orders.select("o_orderkey", (C("o_orderdate") + F.expr("INTERVAL '1' MONTH")).alias("m"), (C("o_orderdate") + F.expr("INTERVAL '36' HOUR")).alias("h")))
q("fn_math", "SELECT event_id, floor(value)::BIGINT AS f, round(ln(value + 1), 6) AS l, round(exp(value / 1000), 6) AS e, round(pow(value, 0.5), 6) AS p, greatest(value, 50) AS g, least(value, 50) AS s FROM events",
  lambda t: t.events.select("event_id", F.floor("value").alias("f"), F.round(F.log(C("value") + 1), 6).alias("l"), F.round(F.exp(C("value") / 1000), 6).alias("e"), F.round(F.pow("value", F.lit(0.5)), 6).alias("p"), F.greatest("value", F.lit(50.0)).alias("g"), F.least("value", F.lit(50.0)).alias("s")))
q("fn_array_hof", "SELECT vec_id, len([x FOR x IN embedding IF x > 0]) AS n, round(list_sum([abs(x)::DOUBLE FOR x IN embedding]), 3) AS s FROM embeddings",
  lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + F.abs(x).cast("double")), 3).alias("s")))
q("fn_dot_product", "SELECT a.vec_id, round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS d FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 0) b",
  lambda t: t.embeddings.join(F.broadcast(t.embeddings.where("vec_id = 0").select(C("embedding").alias("b")))).select("vec_id", r4(F.aggregate(F.zip_with("embedding", "b", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)).alias("d")))
q("fn_cosine", "SELECT a.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS c FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 0) b",
  lambda t: t.embeddings.join(F.broadcast(t.embeddings.where("vec_id = 0").select(C("embedding").alias("b")))).select("vec_id", r4(build.cosine(C("embedding"), C("b"))).alias("c")))
q("fn_map_build_lookup", "SELECT user_id, nullif(count(*) FILTER (WHERE event_type = 'error'), 0) AS errors FROM events GROUP BY 1",
  lambda t: t.events.groupBy("user_id", "event_type").agg(n1().alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.try_element_at("m", F.lit("error")).alias("errors")))
q("fn_json_get", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events", lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
q("fn_json_struct", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events", lambda t: t.events.select("event_id", F.from_json("props", "k int").getField("k").alias("k")))
q("fn_bucket_mod", "SELECT c_custkey % 16 AS b, count(*) AS n FROM customer GROUP BY 1", lambda t: t.customer.groupBy(F.pmod(C("c_custkey"), F.lit(16)).alias("b")).agg(n1().alias("n")))
q("fn_coalesce_nullif", "SELECT o_orderkey, coalesce(nullif(o_orderstatus, 'O'), 'none') AS s FROM orders", lambda t: t.orders.select("o_orderkey", F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("none")).alias("s")))
q("fn_try_cast", "SELECT p_partkey, try_cast(regexp_extract(p_brand, '([0-9]*)$', 1) AS INT) AS k FROM part", lambda t: t.part.select("p_partkey", F.regexp_extract("p_brand", "([0-9]*)$", 1).try_cast("int").alias("k")))
q("fn_decimal", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(12, 2))) AS VARCHAR) AS s FROM lineitem GROUP BY 1", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.sum(C("l_extendedprice").cast("decimal(12,2)")).cast("string").alias("s")))

# ---- user functions ------------------------------------------------------------------------------------------

_FORM = "SELECT l_orderkey, l_linenumber, l_partkey, floor(l_extendedprice * (1 - l_discount))::BIGINT AS v FROM lineitem"
for _key, _udf in (("udf_scalar", formula_plain), ("udf_arrow", formula_arrow), ("udf_pandas_scalar", formula_pandas), ("udf_pandas_iter", formula_iter)):
    q(_key, _FORM, lambda t, u=_udf: t.lineitem.select("l_orderkey", "l_linenumber", "l_partkey", u("l_extendedprice", "l_discount").alias("v")))
q("udaf_pandas_group", "SELECT event_type, round(avg(value), 4) AS m FROM events GROUP BY 1", lambda t: t.events.groupBy("event_type").agg(label_mean("value").alias("m")))


def _group_max(rows: pd.DataFrame) -> pd.DataFrame:
    return rows.sort_values(["value", "event_id"], ascending=[False, True]).head(1)[["user_id", "event_id"]]


q("udf_group_map", "SELECT user_id, event_id FROM (SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS k FROM events) WHERE k = 1",
  lambda t: t.events.select("user_id", "event_id", "value").groupBy("user_id").applyInPandas(_group_max, "user_id long, event_id long"))


def _both(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"k": [key[0]], "customers": [len(a)], "suppliers": [len(b)]})


q("udf_cogroup_map", "SELECT coalesce(a.k, b.k) AS k, coalesce(x, 0) AS customers, coalesce(y, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS x FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS y FROM supplier GROUP BY 1) b ON a.k = b.k",
  lambda t: _c(t).groupBy("k").cogroup(_s(t).groupBy("k")).applyInPandas(_both, "k int, customers long, suppliers long"))


def _halves(batches):
    import pyarrow.compute as pc

    for b in batches:
        yield b.filter(pc.equal(pc.bit_wise_and(b.column("event_id"), 1), 0)).select(["event_id"])


q("udf_map_in_arrow", "SELECT event_id FROM events WHERE event_id % 2 = 0", lambda t: t.events.select("event_id").mapInArrow(_halves, "event_id long"))


def _udtf(t: Tables) -> DataFrame:
    t.spark.udtf.register("superstep_neighbours", neighbours)
    build.g1(t.spark, t.dir).edges.groupBy("src").agg(F.collect_list("dst").alias("near")).createOrReplaceTempView("superstep_near")
    return t.spark.sql("SELECT n.dst, min(n.cid) AS low FROM superstep_near, LATERAL superstep_neighbours(src, src, near) n GROUP BY n.dst")


q("udtf_neighbors", f"WITH {sql.graph('g1')} SELECT dst, min(src) AS low FROM e GROUP BY dst", _udtf)


def _sql_udf(t: Tables) -> DataFrame:
    t.spark.udf.register("superstep_formula", formula_pandas)
    t.lineitem.createOrReplaceTempView("superstep_lines")
    return t.spark.sql("SELECT l_orderkey, l_linenumber, l_partkey, superstep_formula(l_extendedprice, l_discount) AS v FROM superstep_lines")


q("udf_sql_registered", _FORM, _sql_udf)

