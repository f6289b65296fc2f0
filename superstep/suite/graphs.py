"""Queries of the graph builders, loops, vertex programs, plans, measures and baselines."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algorithms import components as cc
from ..algorithms import dense, paths
from ..algorithms import pagerank as pr
from ..baselines import compare
from ..catalog import table
from ..graph import build, truss, twins
from ..iterate.convergence import Rounds, Threshold
from ..monitor import metrics
from ..plan.program import components_program, core_program, descent_program, factor_program, pagerank_program, paths_program
from ..registry import register
from ..vertex import program as vx
from ..vertex.pandas_program import PandasVertexProgram
from ..vertex.pandas_program import run as run_pandas
from . import graph_sql as sql
from . import plan_sql


def _graph(spark, sf_dir, name):
    return build.BUILDERS[name](spark, sf_dir)


def _shared(spark, sf_dir):
    """The graph g6 without its pairs: all documents, and the lines that several have."""
    docs = table(spark, sf_dir, "documents")
    return docs.select(F.col("doc_id").alias("vid")), twins.lines_of(docs)


def _edges(name, weighted=False):
    cols = "src, dst, floor(w * 1000)::BIGINT AS w" if weighted else "src, dst"

    @register(f"graph_{name}_edges", f"WITH {sql.graph(name)} SELECT {cols} FROM e")
    def query(spark, sf_dir):
        e = _graph(spark, sf_dir, name).edges
        return e.select("src", "dst", F.floor(F.col("w") * 1000).alias("w")) if weighted else e.select("src", "dst")


for _name in ("g1", "g2", "g3", "g4", "g5", "g7", "g9", "g11"):
    _edges(_name)
for _name in ("g8", "g10"):
    _edges(_name, True)



@register(
    "graph_g6_edges",
    """WITH l AS MATERIALIZED (SELECT d, l FROM (SELECT DISTINCT doc_id AS d, trim(unnest(string_split(text, chr(10))), ' ') AS l FROM documents) WHERE length(l) >= 40),
s AS MATERIALIZED (SELECT d, l FROM l WHERE l IN (SELECT l FROM l GROUP BY l HAVING count(*) > 1)),
c AS MATERIALIZED (SELECT d, min(d) OVER (PARTITION BY ls) AS c FROM (SELECT d, list(l ORDER BY l) AS ls FROM s GROUP BY d)),
r AS MATERIALIZED (SELECT d, l FROM s WHERE d IN (SELECT c FROM c))
SELECT 'member' AS kind, d AS src, c AS dst FROM c UNION ALL SELECT DISTINCT 'link', x.d, y.d FROM r x JOIN r y ON x.l = y.l AND x.d < y.d""",
)
def graph_g6_edges(spark, sf_dir):
    """Links between classes of documents with the same shared lines, and who is in a class; copies are not expanded to all pairs."""
    return twins.links(_shared(spark, sf_dir)[1])


# ---- connected components ---------------------------------------------------


def _cc(key, name, run):
    @register(key, sql.components(name))
    def query(spark, sf_dir):
        g = _graph(spark, sf_dir, name)
        return run(g).select("vid", "cid")


for _name in ("g1", "g2", "g4", "g5", "g7"):
    _cc(f"cc_workset_{_name}", _name, lambda g: cc.workset(g.vertices, g.edges).df)
@register("cc_workset_g6", sql.components("g6"))
def cc_workset_g6(spark, sf_dir):
    """Along each line's star instead of all its pairs: the same components."""
    vertices, shared = _shared(spark, sf_dir)
    return cc.workset(vertices, twins.stars(shared)).df.select("vid", "cid")


for _name in ("g1", "g3", "g7"):
    _cc(f"cc_bulk_{_name}", _name, lambda g: cc.bulk(g.vertices, g.edges).df)
_cc("cc_contract_g7", "g7", lambda g: cc.contracted(g.vertices, g.edges))
_cc("cc_naive_g1", "g1", lambda g: cc.naive(g.vertices, g.edges)[0])
_cc("cc_vertex_g1", "g1", lambda g: vx.run(g, vx.MinLabel()).df.withColumnRenamed("value", "cid"))
_cc("cc_general_g1", "g1", lambda g: cc.workset_general(g.vertices, g.edges).df)
_cc("cc_layers_g1", "g1", lambda g: cc.workset_general(g.vertices, g.edges, store="layers").df)
_cc("cc_bucketed_g1", "g1", lambda g: cc.workset_general(g.vertices, g.edges, store="bucketed").df)
_cc("cc_broadcast_g1", "g1", lambda g: cc.workset(g.vertices, g.edges, strategy="broadcast").df)
_cc("cc_program_g1", "g1", lambda g: components_program(g.vertices, g.edges).run().df)
_cc("cc_unhoisted_g1", "g1", lambda g: cc.workset(g.vertices, g.edges, hoisted=False).df)

_cc("cc_auto_g3", "g3", lambda g: cc.workset(g.vertices, g.edges, strategy="auto").df)
_cc("cc_auto_g1", "g1", lambda g: cc.workset(g.vertices, g.edges, strategy="auto").df)
_cc("cc_pruned_g1", "g1", lambda g: cc.workset_pruned(g.vertices, g.edges)[0].df)

for _name in ("g1", "g7"):

    def _sizes(name=_name):
        @register(f"cc_sizes_{name}", sql.components(name, "SELECT cid, count(*)::BIGINT AS size FROM r GROUP BY cid"))
        def query(spark, sf_dir):
            g = _graph(spark, sf_dir, name)
            return cc.sizes(cc.workset(g.vertices, g.edges).df)

    _sizes()


@register("cc_vertex_eq_workset", "SELECT 0::BIGINT AS vid, 0::BIGINT AS cid WHERE false")
def cc_vertex_eq_workset(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    a, b = cc.workset(g.vertices, g.edges).df.select("vid", "cid"), vx.run(g, vx.MinLabel()).df.select("vid", F.col("value").alias("cid"))
    return a.exceptAll(b).unionByName(b.exceptAll(a))


class _PandasMin(PandasVertexProgram):
    value_type = "long"

    def compute(self, vid, value, messages):
        low = min(messages)
        return low if value is None or low < value else None


_cc("cc_pandas_vertex_g2", "g2", lambda g: run_pandas(g, _PandasMin(), g.vertices.select("vid", F.col("vid").alias("value"))).df.select("vid", F.col("value").alias("cid")))
_cc("cc_vertex_dataflow_g1", "g1", lambda g: vx.run(g, vx.MinLabel(), through="dataflow").df.withColumnRenamed("value", "cid"))
_cc("cc_cold_g7", "g7", lambda g: cc.workset(g.vertices, g.edges, store="layers").df)
_cc("cc_hubs_g3", "g3", lambda g: cc.workset(g.vertices, g.edges, hub_rows=200).df)
_cc("cc_unplaced_g1", "g1", lambda g: cc.workset(g.vertices, g.edges.repartition(7), hoisted=False).df)

# ---- PageRank ---------------------------------------------------------------

_R9 = lambda df: df.select("vid", F.round("rank", 9).alias("rank"))


@register("pagerank_bulk_g8", sql.pagerank("g8", 10))
def pagerank_bulk_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return _R9(pr.pagerank(g.vertices, g.edges, until=Rounds(10)).df)


@register("pagerank_bulk_g9", sql.pagerank("g9", 8))
def pagerank_bulk_g9(spark, sf_dir):
    g = _graph(spark, sf_dir, "g9")
    return _R9(pr.pagerank(g.vertices, g.edges, until=Rounds(8)).df)


@register("pagerank_drop_g9", sql.pagerank("g9", 6, dangling="drop"))
def pagerank_drop_g9(spark, sf_dir):
    g = _graph(spark, sf_dir, "g9")
    return _R9(pr.pagerank(g.vertices, g.edges, until=Rounds(6), dangling="drop").df)


@register("pagerank_weighted_g8", sql.pagerank("g8", 8, weight="w"))
def pagerank_weighted_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return _R9(pr.pagerank(g.vertices, g.edges, until=Rounds(8), weight="w").df)


@register("pagerank_personal_g8", sql.pagerank("g8", 8, p="(SELECT vid, CASE WHEN vid % 10 = 0 THEN 1.0 / (SELECT count(*) FROM v WHERE vid % 10 = 0) ELSE 0.0 END AS p FROM v)"))
def pagerank_personal_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    seeds = g.vertices.where("vid % 10 = 0")
    seeds = seeds.join(F.broadcast(seeds.agg(F.count(F.lit(1)).alias("n")))).select("vid", (1.0 / F.col("n")).alias("p"))
    return _R9(pr.pagerank(g.vertices, g.edges, until=Rounds(8), personalize=seeds).df)


@register("pagerank_top10_g8", sql.pagerank("g8", 10, select="SELECT vid, round(rank, 9) AS rank FROM r WHERE k = 10 ORDER BY round(rank, 9) DESC, vid LIMIT 10"))
def pagerank_top10_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return pr.top(_R9(pr.pagerank(g.vertices, g.edges, until=Rounds(10)).df), 10)


@register("pagerank_vertex_g8", sql.pagerank("g8", 8, dangling="drop"))
def pagerank_vertex_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    shares = build.Graph(g.vertices, pr.links(g.edges).withColumnRenamed("share", "w"))
    out = vx.run(shares, vx.RankProgram(g.vertices.count()), until=Rounds(8))
    return out.df.select("vid", F.round("value", 9).alias("rank"))


@register("pagerank_vertex_spread_g9", sql.pagerank("g9", 6))
def pagerank_vertex_spread_g9(spark, sf_dir):
    """Dangling rank is spread through an aggregate over all vertices."""
    g = _graph(spark, sf_dir, "g9")
    shares = build.Graph(g.vertices, pr.links(g.edges).withColumnRenamed("share", "w"))
    flags = g.vertices.join(g.edges.select(F.col("src").alias("_s")).distinct(), F.col("vid") == F.col("_s"), "left").select("vid", F.col("_s").isNull().alias("dangling"))
    return vx.run(shares, vx.SpreadRank(g.vertices.count()), attributes=flags, until=Rounds(6)).df.select("vid", F.round("value", 9).alias("rank"))


@register("pagerank_program_g8", sql.pagerank("g8", 5, dangling="drop"))
def pagerank_program_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return _R9(pagerank_program(g.vertices, pr.links(g.edges), g.vertices.count()).run(until=Rounds(5)).df)


@register("pagerank_error_trace_g8", sql.pagerank("g8", 8, select="SELECT k AS round, round(sum(l1), 9) AS l1 FROM r WHERE k > 0 GROUP BY k"))
def pagerank_error_trace_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return metrics.series(pr.pagerank(g.vertices, g.edges, until=Rounds(8)), "l1", 9)


@register("pagerank_threshold_g8", sql.pagerank("g8", 30, select="SELECT min(k) AS rounds FROM (SELECT k, sum(l1) AS e FROM r WHERE k > 0 GROUP BY k) WHERE e < 0.0005"))
def pagerank_threshold_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    done = pr.pagerank(g.vertices, g.edges, until=Threshold("l1", 5e-4))
    return spark.createDataFrame([(done.rounds,)], "rounds int")


@register("pagerank_workset_g8", sql.pagerank("g8", 150, dangling="drop", select="SELECT vid, round(rank, 6) AS rank FROM r WHERE k = 150"))
def pagerank_workset_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return pr.pagerank_workset(g.vertices, g.edges, eps=1e-11).df.select("vid", F.round("rank", 6).alias("rank"))


# ---- shortest paths -----------------------------------------------------------


def _dist(df):
    return df.select("vid", F.round("dist", 6).alias("dist"))


def _inverse(g):
    return g.edges.select("src", "dst", (1 / F.col("w")).alias("w"))


for _key, _name, _weight in (("sssp_hops_g1", "g1", None), ("sssp_hops_g7", "g7", None), ("sssp_weighted_g10", "g10", "w")):

    def _sssp(key=_key, name=_name, weight=_weight):
        @register(key, sql.paths(name, f"e.{weight}" if weight else "1.0"))
        def query(spark, sf_dir):
            g = _graph(spark, sf_dir, name)
            return _dist(paths.shortest_paths(g.edges, build.default_source(g.edges), weight).df)

    _sssp()


@register("sssp_program_g7", sql.paths("g7", "1.0"))
def sssp_program_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return _dist(paths_program(g.edges, build.default_source(g.edges)).run().df)


@register("sssp_cold_g10", sql.paths("g10", "e.w"))
def sssp_cold_g10(spark, sf_dir):
    """With the state in layers: only improved distances are written."""
    g = _graph(spark, sf_dir, "g10")
    return _dist(paths.shortest_paths(g.edges, build.default_source(g.edges), "w", store="layers").df)


@register("sssp_weighted_g8", sql.paths("g8", "1 / e.w"))
def sssp_weighted_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return _dist(paths.shortest_paths(_inverse(g), build.default_source(g.edges), "w").df)


@register("sssp_bulk_g8", sql.paths("g8", "1 / e.w"))
def sssp_bulk_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return _dist(paths.shortest_paths_bulk(g.vertices, _inverse(g), build.default_source(g.edges), "w").df)


@register("sssp_vertex_g1", sql.paths("g1", "1.0"))
def sssp_vertex_g1(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    start = build.default_source(g.edges).select("vid", F.lit(0.0).alias("value"))
    return vx.run(g, vx.Distance(), start=start).df.select("vid", F.round("value", 6).alias("dist"))


@register("sssp_vertex_g7", sql.paths("g7", "1.0"))
def sssp_vertex_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    start = build.default_source(g.edges).select("vid", F.lit(0.0).alias("value"))
    return vx.run(g, vx.Distance(), start=start).df.select("vid", F.round("value", 6).alias("dist"))


@register("sssp_stats_g7", sql.paths("g7", "1.0", "SELECT count(*) AS reached, max(dist) AS max_dist, sum(dist) AS sum_dist FROM r"))
def sssp_stats_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return paths.eccentricity(paths.shortest_paths(g.edges, build.default_source(g.edges)).df)


for _name, _count in (("g1", 5), ("g7", 3)):

    def _multi(name=_name, count=_count):
        @register(
            f"sssp_multi_{name}",
            f"""WITH RECURSIVE {sql.graph(name)}, s0 AS MATERIALIZED (SELECT DISTINCT src AS vid FROM e ORDER BY src LIMIT {count}),
r(src, vid, dist) USING KEY (src, vid) AS (
  SELECT vid, vid, 0.0::DOUBLE FROM s0
  UNION SELECT r.src, e.dst, min(r.dist + 1) FROM r JOIN e ON e.src = r.vid LEFT JOIN recurring.r AS old ON old.src = r.src AND old.vid = e.dst
  WHERE old.vid IS NULL OR r.dist + 1 < old.dist GROUP BY r.src, e.dst)
SELECT src, vid, dist FROM r""",
        )
        def query(spark, sf_dir):
            g = _graph(spark, sf_dir, name)
            sources = g.edges.select(F.col("src").alias("vid")).distinct().orderBy("vid").limit(count)
            return paths.multi_source(g.edges, sources).df

    _multi()


@register(
    "sssp_parent_g8",
    sql.paths("g8", "1 / e.w", """SELECT q.vid, round(q.dist, 6) AS dist, min(p.vid) AS parent FROM r q LEFT JOIN (e JOIN r p ON p.vid = e.src) ON e.dst = q.vid AND p.dist + 1 / e.w = q.dist AND q.dist > 0
GROUP BY q.vid, q.dist"""),
)
def sssp_parent_g8(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    return paths.shortest_paths(_inverse(g), build.default_source(g.edges), "w", parents=True).df.select("vid", F.round("dist", 6).alias("dist"), "parent")


@register("sssp_bounded_g10", sql.paths("g10", "e.w", limit="AND r.dist + e.w <= 1000"))
def sssp_bounded_g10(spark, sf_dir):
    g = _graph(spark, sf_dir, "g10")
    return _dist(paths.shortest_paths(g.edges, build.default_source(g.edges), "w", max_cost=1000.0).df)


_ROOTS = "SELECT 1000000000000 + r_regionkey AS vid, 0 AS depth FROM region"
_LEVELS = f"""WITH RECURSIVE {sql.graph('g11')}, r(vid, depth) AS ({_ROOTS} UNION ALL SELECT e.dst, r.depth + 1 FROM r JOIN e ON e.src = r.vid)
SELECT vid, depth::BIGINT AS hops FROM r"""


def _roots(spark, sf_dir):
    return table(spark, sf_dir, "region").select((F.lit(build.LEVELS["region"]) + F.col("r_regionkey")).alias("vid"))


@register("bfs_levels_g11", _LEVELS)
def bfs_levels_g11(spark, sf_dir):
    return paths.reach(_graph(spark, sf_dir, "g11").edges, _roots(spark, sf_dir), 10)


@register("bfs_sqlrec_g11", _LEVELS)
def bfs_sqlrec_g11(spark, sf_dir):
    return compare.reach_by_recursion(spark, _graph(spark, sf_dir, "g11").edges, _roots(spark, sf_dir), 3)


def _within(name, hops):
    return f"""WITH RECURSIVE {sql.graph(name)}, {sql.SOURCE}, r(vid, hops) AS (SELECT vid, 0 FROM s0 UNION SELECT e.dst, r.hops + 1 FROM r JOIN e ON e.src = r.vid WHERE r.hops < {hops})
SELECT vid, min(hops)::BIGINT AS hops FROM r GROUP BY vid"""


@register("reach_within3_g7", _within("g7", 3))
def reach_within3_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return paths.reach(g.edges, build.default_source(g.edges), 3)


@register("reach_sqlrec_g1", _within("g1", 4))
def reach_sqlrec_g1(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    return compare.reach_by_recursion(spark, g.edges, build.default_source(g.edges), 4)


# ---- dense subgraphs ----------------------------------------------------------


@register("kcore2_g7", sql.core("g7", 2))
def kcore2_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return dense.k_core(g.vertices, g.edges, 2).df


@register("kcore3_g10", sql.core("g10", 3))
def kcore3_g10(spark, sf_dir):
    g = _graph(spark, sf_dir, "g10")
    return dense.k_core(g.vertices, g.edges, 3).df


@register("kcore2_layers_g7", sql.core("g7", 2))
def kcore2_layers_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return dense.k_core(g.vertices, g.edges, 2, store="layers").df


@register("kcore_program_g7", sql.core("g7", 2))
def kcore_program_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return core_program(g.vertices, g.edges, 2).run().df


@register("kcore_vertex_g7", sql.core("g7", 2))
def kcore_vertex_g7(spark, sf_dir):
    """As a vertex program: values are remaining degrees; a vertex that falls below k speaks once and then ignores."""
    g = _graph(spark, sf_dir, "g7")
    start = dense.degrees(g.vertices, g.edges).withColumnRenamed("deg", "value")
    return vx.run(g, vx.Threshold(2), start=start).df.where("value >= 2").select("vid", F.col("value").alias("deg"))


@register(
    "core_numbers_g7",
    "WITH " + ", ".join(f"c{k} AS (FROM ({sql.core('g7', k)}))" for k in range(1, 7)) + """
SELECT p_partkey AS vid, greatest(0""" + "".join(f", CASE WHEN p_partkey IN (SELECT vid FROM c{k}) THEN {k} ELSE 0 END" for k in range(1, 7)) + ")::INT AS core FROM part",
)
def core_numbers_g7(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return dense.core_numbers(g.vertices, g.edges)


@register("triangles_g7", f"WITH {sql.graph('g7')}, {sql.TRIANGLES} SELECT a, b, c FROM t")
def triangles_g7(spark, sf_dir):
    return dense.triangles(_graph(spark, sf_dir, "g7").edges)


@register("triangles_g6", f"WITH {sql.graph('g6')}, {sql.TRIANGLES} SELECT count(*)::BIGINT AS n FROM t")
def triangles_g6(spark, sf_dir):
    return twins.triangles(_shared(spark, sf_dir)[1])


@register("ktruss4_g6", sql.truss("g6", 4))
def ktruss4_g6(spark, sf_dir):
    return truss.k_truss(_shared(spark, sf_dir)[1], 4)


def _peel(name, eps, select):
    return f"""WITH RECURSIVE {sql.graph(name)},
m(k, vid, rho, n, fell) AS (
  SELECT 0, vid, -1.0::DOUBLE, 0::BIGINT, 0 FROM v
  UNION ALL
  SELECT q.k + 1, q.vid, q.rho, q.n, CASE WHEN q.fell = 0 AND q.d <= {2 * (1 + eps)} * q.rho THEN q.k + 1 ELSE q.fell END FROM (
    SELECT m.k, m.vid, m.fell, d.d, sum(d.d) OVER () / 2 / count(d.d) OVER () AS rho, count(d.d) OVER () AS n
    FROM m LEFT JOIN (SELECT a.vid, count(b.vid) AS d FROM m a LEFT JOIN (e JOIN m b ON b.vid = e.dst AND b.fell = 0) ON e.src = a.vid WHERE a.fell = 0 GROUP BY a.vid) d ON d.vid = m.vid
    WHERE EXISTS (SELECT 1 FROM m WHERE fell = 0)) q),
t AS (SELECT k, any_value(rho) AS density, any_value(n) AS vertices FROM m WHERE k > 0 GROUP BY k),
best AS (SELECT min(k) AS k FROM t WHERE density > (SELECT max(density) FROM t) - 1e-12)
{select}"""


@register("densest_g6", _peel("g6", 0.1, "SELECT vid FROM m WHERE k = (SELECT max(k) FROM m) AND (fell = 0 OR fell >= (SELECT k FROM best))"))
def densest_g6(spark, sf_dir):
    return twins.densest(*_shared(spark, sf_dir))[0]


@register("densest_trace_g6", _peel("g6", 0.1, "SELECT k AS round, round(density, 6) AS density FROM t"))
def densest_trace_g6(spark, sf_dir):
    log = twins.densest(*_shared(spark, sf_dir))[1]
    return spark.createDataFrame([(r.number, round(r.metrics["density"], 6)) for r in log.rounds], "round int, density double")


@register(
    "lpa_g6",
    f"""WITH RECURSIVE {sql.graph('g6')},
r(k, vid, label) AS (
  SELECT 0, vid, vid FROM v
  UNION ALL
  SELECT r.k + 1, r.vid, coalesce(w.label, r.label) FROM r LEFT JOIN (
    SELECT dst, arg_max(label, n * 1000000000.0 - label) AS label FROM (SELECT e.dst, r.label, count(*) AS n FROM r JOIN e ON e.src = r.vid GROUP BY ALL) GROUP BY dst) w ON w.dst = r.vid
  WHERE r.k < 4)
SELECT vid, label FROM r WHERE k = 4""",
)
def lpa_g6(spark, sf_dir):
    return twins.label_propagation(*_shared(spark, sf_dir), 4)


@register(
    "clustering_coeff_g6",
    f"""WITH {sql.graph('g6')}, {sql.TRIANGLES}, n AS (SELECT x AS vid, count(*) AS t FROM (SELECT unnest([a, b, c]) AS x FROM t) GROUP BY x),
d AS (SELECT src AS vid, count(*) AS d FROM e GROUP BY src)
SELECT vid, coalesce(t, 0)::BIGINT AS triangles, round(CASE WHEN d > 1 THEN coalesce(t, 0) / (d * (d - 1) / 2) ELSE 0 END, 6) AS coefficient FROM v LEFT JOIN n USING (vid) LEFT JOIN d USING (vid)""",
)
def clustering_coeff_g6(spark, sf_dir):
    return twins.clustering(*_shared(spark, sf_dir)).withColumn("coefficient", F.round("coefficient", 6))


# ---- measures -------------------------------------------------------------------

_TRACE = "SELECT k AS round, (count(*) FILTER (WHERE ch))::BIGINT AS changes, (count(*) FILTER (WHERE ch))::BIGINT AS frontier FROM r WHERE k > 0 GROUP BY k"
for _name in ("g1", "g7"):

    def _trace(name=_name):
        @register(f"cc_round_trace_{name}", sql.rounds_of_components(name, _TRACE))
        def query(spark, sf_dir):
            g = _graph(spark, sf_dir, name)
            return metrics.trace(cc.workset(g.vertices, g.edges, contract_after=None), "changes", "frontier")

    _trace()


@register("cc_heatmap_g1", sql.rounds_of_components("g1", "SELECT k AS round, (vid % 32)::INT AS bucket, count(*)::BIGINT AS active FROM r WHERE k > 0 AND ch GROUP BY ALL"))
def cc_heatmap_g1(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    heat = metrics.Heatmap("vid", 32)
    cc.workset_general(g.vertices, g.edges, contract_after=None, on_round=heat.observe)
    return heat.frame(spark)


@register("cc_heatmap_g7", sql.rounds_of_components("g7", "SELECT k AS round, (vid % 32)::INT AS bucket, count(*)::BIGINT AS active FROM r WHERE k > 0 AND ch GROUP BY ALL"))
def cc_heatmap_g7(spark, sf_dir):
    """From the round stamps: an entry counts in the rounds in which it changed, so stamps are kept by the general loop."""
    g = _graph(spark, sf_dir, "g7")
    heat = metrics.Heatmap("vid", 32)
    cc.workset_general(g.vertices, g.edges, store="layers", contract_after=None, on_round=heat.observe)
    return heat.frame(spark)


for _name in ("g1", "g7"):

    def _work(name=_name):
        @register(
            f"bulk_vs_workset_work_{name}",
            sql.rounds_of_components(name, "SELECT k + 1 AS round, (SELECT count(*) FROM e)::BIGINT AS bulk, coalesce(sum(d) FILTER (WHERE ch), 0)::BIGINT AS workset FROM r LEFT JOIN (SELECT src, count(*) AS d FROM e GROUP BY src) g ON g.src = vid WHERE k < (SELECT max(k) FROM r) GROUP BY k"),
        )
        def query(spark, sf_dir):
            g = _graph(spark, sf_dir, name)
            return compare.work_of_modes(spark, g.vertices, g.edges)

    _work()


# ---- plans and status -------------------------------------------------------------


def _programs(spark, sf_dir):
    """Every loop program of the suite, by name."""
    g1, g7, g8 = (_graph(spark, sf_dir, n) for n in ("g1", "g7", "g8"))
    start = build.default_source(g7.edges)
    seeds = start.select("vid", F.lit(0.0).alias("value"))
    return {
        "components": components_program(g1.vertices, g1.edges),
        "pagerank": pagerank_program(g8.vertices, pr.links(g8.edges), 150),
        "paths": paths_program(g7.edges, start),
        "core": core_program(g7.vertices, g7.edges, 2),
        "descent": descent_program(build.x1(spark, sf_dir), 4, 0.5),
        "factors": factor_program(build.r2(spark, sf_dir), 2, 0.5),
        "vertex components": vx.dataflow(g1, vx.MinLabel()),
        "vertex pagerank": vx.dataflow(build.Graph(g8.vertices, pr.links(g8.edges).withColumnRenamed("share", "w")), vx.RankProgram(150)),
        "vertex paths": vx.dataflow(g7, vx.Distance(), start=seeds),
    }


_NODES, _EDGES = "id, op, strategy, is_static, partitioning, ordering", "from_id, to_id, ship, local"


@register("plan_nodes_cc", f"""WITH {sql.graph('g1')}, n AS (SELECT (SELECT count(*) FROM v) AS vs, (SELECT count(*) FROM e) AS es)
SELECT {_NODES}, CASE id WHEN 0 THEN vs WHEN 4 THEN vs WHEN 2 THEN 2 * es WHEN 5 THEN least(vs, es / 2) ELSE es END::DOUBLE AS est_rows
FROM n, (VALUES {plan_sql.NODES['components']}) AS t({_NODES})""")
def plan_nodes_cc(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    return components_program(g.vertices, g.edges).plan().nodes_frame(spark).select(*_NODES.split(", "), "est_rows")


@register("plan_edges_cc", f"SELECT {_EDGES} FROM (VALUES {plan_sql.EDGES['components']}) AS t({_EDGES})")
def plan_edges_cc(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    return components_program(g.vertices, g.edges).plan().edges_frame(spark)


@register("plan_nodes_programs", " UNION ALL ".join(f"SELECT '{n}' AS program, {_NODES} FROM (VALUES {v}) AS t({_NODES})" for n, v in plan_sql.NODES.items()))
def plan_nodes_programs(spark, sf_dir):
    """The operators of every program with the strategies that the analysis chose."""
    shown = [p.plan().nodes_frame(spark).select(F.lit(n).alias("program"), *_NODES.split(", ")) for n, p in _programs(spark, sf_dir).items()]
    return reduce(DataFrame.unionByName, shown)


@register("plan_edges_programs", " UNION ALL ".join(f"SELECT '{n}' AS program, {_EDGES} FROM (VALUES {v}) AS t({_EDGES})" for n, v in plan_sql.EDGES.items()))
def plan_edges_programs(spark, sf_dir):
    """How data goes from operator to operator."""
    shown = [p.plan().edges_frame(spark).select(F.lit(n).alias("program"), *_EDGES.split(", ")) for n, p in _programs(spark, sf_dir).items()]
    return reduce(DataFrame.unionByName, shown)


@register("plan_text_pagerank")
def plan_text_pagerank(spark, sf_dir):
    g = _graph(spark, sf_dir, "g8")
    text = pagerank_program(g.vertices, pr.links(g.edges), 150).plan().text()
    return spark.createDataFrame([(k, line) for k, line in enumerate(text.split("\n"))], "line int, text string")


_SIZES = "t AS (SELECT k, (count(*) FILTER (WHERE ch))::DOUBLE AS c, count(*)::DOUBLE AS n FROM r GROUP BY k), l AS (SELECT k, c, n, lag(c) OVER (ORDER BY k) AS b FROM t)"


@register("monitor_rounds_g1", sql.rounds_of_components("g1", f"""SELECT * FROM (WITH {_SIZES}
  SELECT k AS round, 'changes' AS metric, c AS value FROM l WHERE k > 0 UNION ALL SELECT k, 'frontier', c FROM l WHERE k > 0
  UNION ALL SELECT k, 'consumed', b FROM l WHERE k > 0 UNION ALL SELECT k, 'written', n FROM l WHERE k > 0)"""))
def monitor_rounds_g1(spark, sf_dir):
    """The monitor's series without its clock."""
    g = _graph(spark, sf_dir, "g1")
    done = cc.workset(g.vertices, g.edges, contract_after=None, store="rewrite")
    return done.log.frame(spark).where("metric NOT LIKE '%ms'").select("round", "metric", "value")


# ---- builders' helpers ---------------------------------------------------------------


@register("graph_symmetrize", f"WITH {sql.graph('g8')} SELECT src, dst, min(w) AS w FROM (SELECT src, dst, w FROM e UNION ALL SELECT dst, src, w FROM e) GROUP BY ALL")
def graph_symmetrize(spark, sf_dir):
    return build.symmetrize(_graph(spark, sf_dir, "g8").edges)


@register(
    "graph_degrees",
    f"WITH {sql.graph('g8')} SELECT vid, coalesce(o, 0)::BIGINT AS out_degree, coalesce(i, 0)::BIGINT AS in_degree, (coalesce(o, 0) + coalesce(i, 0))::BIGINT AS degree FROM v LEFT JOIN (SELECT src AS vid, count(*) AS o FROM e GROUP BY 1) USING (vid) LEFT JOIN (SELECT dst AS vid, count(*) AS i FROM e GROUP BY 1) USING (vid)",
)
def graph_degrees(spark, sf_dir):
    e = _graph(spark, sf_dir, "g8").edges
    o, i = e.groupBy(F.col("src").alias("a")).agg(F.count(F.lit(1)).alias("o")), e.groupBy(F.col("dst").alias("b")).agg(F.count(F.lit(1)).alias("i"))
    z = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    return o.join(i, F.col("a") == F.col("b"), "full_outer").select(F.coalesce("a", "b").alias("vid"), z("o").alias("out_degree"), z("i").alias("in_degree"), (z("o") + z("i")).alias("degree"))


@register("graph_isolated", f"WITH {sql.graph('g7')} SELECT vid FROM v WHERE vid NOT IN (SELECT src FROM e)")
def graph_isolated(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    return g.vertices.join(g.edges.select(F.col("src").alias("vid")).distinct(), "vid", "left_anti")


@register("graph_relabel_dense", f"WITH {sql.graph('g1')} SELECT vid, (row_number() OVER (ORDER BY vid) - 1)::BIGINT AS dense FROM v")
def graph_relabel_dense(spark, sf_dir):
    return build.dense_ids(_graph(spark, sf_dir, "g1").vertices, "vid")


@register("graph_project_bipartite", f"WITH {sql.graph('g1')} SELECT DISTINCT x.src AS a, y.src AS b FROM e x JOIN e y ON x.dst = y.dst WHERE x.src < y.src AND x.dst >= 1000000000")
def graph_project_bipartite(spark, sf_dir):
    e = _graph(spark, sf_dir, "g1").edges.where("dst >= 1000000000")
    other = e.select(F.col("src").alias("b"), F.col("dst").alias("_d"))
    return e.join(other, F.col("dst") == F.col("_d")).where("src < b").select(F.col("src").alias("a"), "b").distinct()


@register("graph_components_join_back", sql.components("g7", "SELECT p_brand, count(DISTINCT cid)::BIGINT AS components, count(*)::BIGINT AS parts FROM r JOIN part ON p_partkey = vid GROUP BY p_brand"))
def graph_components_join_back(spark, sf_dir):
    g = _graph(spark, sf_dir, "g7")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    found = cc.workset(g.vertices, g.edges).df.join(part, F.col("vid") == F.col("p_partkey"))
    return found.groupBy("p_brand").agg(F.countDistinct("cid").alias("components"), F.count(F.lit(1)).alias("parts"))


# ---- programs shown, variants timed --------------------------------------------------------


@register("explain_program")
def explain_program(spark, sf_dir):
    """program, line, text: the dataflow of each loop program as the plan view prints it."""
    rows = [(name, k, line) for name, p in _programs(spark, sf_dir).items() for k, line in enumerate(p.plan().text().split("\n"))]
    return spark.createDataFrame(rows, "program string, line int, text string")


def _rounds(spark, variants):
    """variant, round, consumed entries, changes; the variants run in turn on one session (``bench.py`` has their times)."""
    rows = []
    for name, run in variants.items():
        log = run().log
        rows += [(name, r.number, int(r.metrics.get("consumed", -1)), int(r.metrics.get("changes", -1))) for r in log.rounds]
    return spark.createDataFrame(rows, "variant string, round int, consumed long, changes long")


def _same(name, *variants, bulk=()):
    """SQL of ``_rounds``; a bulk loop does not say what it consumes."""
    cols = "k AS round, b::BIGINT AS consumed, c::BIGINT AS changes"
    parts = [f"SELECT '{v}' AS variant, {cols} FROM l WHERE k > 0" for v in variants] + [f"SELECT '{v}' AS variant, k AS round, -1 AS consumed, c::BIGINT AS changes FROM l WHERE k > 0" for v in bulk]
    return sql.rounds_of_components(name, f"SELECT * FROM (WITH {_SIZES} {' UNION ALL '.join(parts)})")


for _name in ("g1", "g3"):

    def _modes(name=_name):
        @register("bench_cc_modes" if name == "g1" else f"bench_cc_modes_{name}", _same(name, "workset", bulk=("bulk",)))
        def query(spark, sf_dir):
            """Incremental against bulk, on the sparse and the dense graph."""
            g = _graph(spark, sf_dir, name)
            return _rounds(spark, {"workset": lambda: cc.workset(g.vertices, g.edges), "bulk": lambda: cc.bulk(g.vertices, g.edges)})

    _modes()


@register("bench_cc_vertex_overhead", _same("g1", "dataflow", "vertex"))
def bench_cc_vertex_overhead(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    return _rounds(spark, {"dataflow": lambda: cc.workset(g.vertices, g.edges), "vertex": lambda: vx.run(g, vx.MinLabel())})


@register("bench_hoist", _same("g1", "hoisted", "recomputed"))
def bench_hoist(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    return _rounds(spark, {"hoisted": lambda: cc.workset(g.vertices, g.edges), "recomputed": lambda: cc.workset(g.vertices, g.edges, hoisted=False)})


@register("bench_state_store", _same("g1", "rewrite", "layers", "bucketed"))
def bench_state_store(spark, sf_dir):
    g = _graph(spark, sf_dir, "g1")
    return _rounds(spark, {s: (lambda s=s: cc.workset_general(g.vertices, g.edges, store=s)) for s in ("rewrite", "layers", "bucketed")})
