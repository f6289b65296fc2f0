"""The graphs and the loops in DuckDB's SQL, for checking."""

from __future__ import annotations

OFF = 1_000_000_000

_LO = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_PAIRS = {
    "g1": f"SELECT o_custkey AS a, {OFF} + l_partkey AS b FROM {_LO} WHERE l_returnflag = 'R' AND l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1998-04-01'",
    "g2": f"SELECT user_id AS a, {OFF} + CAST(json_extract_string(props, '$.k') AS BIGINT) AS b FROM events WHERE event_type = 'purchase' AND ts < TIMESTAMP '2024-01-03'",
    "g3": f"SELECT o_custkey AS a, {OFF} + l_suppkey AS b FROM {_LO}",
    "g4": "SELECT event_id AS a, nx AS b FROM (SELECT event_id, ts, lead(event_id) OVER w AS nx, lead(ts) OVER w AS nt FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE nt - ts <= INTERVAL 2 HOUR",
    "g5": """SELECT x.vec_id AS a, y.vec_id AS b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id
      WHERE list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) > 0.3""",
    "g6": """SELECT x.d AS a, y.d AS b FROM (SELECT DISTINCT doc_id AS d, trim(unnest(string_split(text, chr(10))), ' ') AS l FROM documents) x
      JOIN (SELECT DISTINCT doc_id AS d, trim(unnest(string_split(text, chr(10))), ' ') AS l FROM documents) y ON x.l = y.l AND x.d < y.d WHERE length(x.l) >= 40""",
    "g7": "SELECT x.l_partkey AS a, y.l_partkey AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey WHERE x.l_quantity >= 45 AND y.l_quantity >= 45",
}
_VERTICES = {"g4": "SELECT event_id AS vid FROM events", "g5": "SELECT vec_id AS vid FROM embeddings", "g6": "SELECT doc_id AS vid FROM documents", "g7": "SELECT p_partkey AS vid FROM part"}
_ARCS = {
    "g8": "SELECT user_id AS src, nx AS dst, count(*)::DOUBLE AS w FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nx FROM events) WHERE nx IS NOT NULL AND user_id <> nx GROUP BY ALL",
    "g10": f"""SELECT a AS src, b AS dst, w FROM (SELECT l_partkey AS a, {OFF} + l_suppkey AS b, min(l_extendedprice / l_quantity) AS w FROM lineitem GROUP BY ALL)
      UNION ALL SELECT b, a, w FROM (SELECT l_partkey AS a, {OFF} + l_suppkey AS b, min(l_extendedprice / l_quantity) AS w FROM lineitem GROUP BY ALL)""",
    "g11": """SELECT 1000000000000 + n_regionkey AS src, 2000000000000 + n_nationkey AS dst FROM nation
      UNION ALL SELECT 2000000000000 + c_nationkey, 3000000000000 + c_custkey FROM customer
      UNION ALL SELECT 3000000000000 + o_custkey, 4000000000000 + o_orderkey FROM orders""",
}
_G9 = """lk AS MATERIALIZED (SELECT DISTINCT regexp_extract(url, '://([^/?#]*)', 1) AS h, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS p FROM pages),
nm AS MATERIALIZED (SELECT s, n, dense_rank() OVER (ORDER BY s, n)::BIGINT AS vid FROM (SELECT DISTINCT 0 AS s, h AS n FROM lk UNION SELECT DISTINCT 1, p FROM lk)),
e AS MATERIALIZED (SELECT x.vid AS src, y.vid AS dst FROM lk JOIN nm x ON x.s = 0 AND x.n = h JOIN nm y ON y.s = 1 AND y.n = p),
v AS MATERIALIZED (SELECT vid FROM nm)"""


def graph(name: str) -> str:
    """CTEs e (src, dst[, w]) and v (vid)."""
    if name == "g9":
        return _G9
    if name in _PAIRS:
        e = f"pr AS MATERIALIZED ({_PAIRS[name]}), e AS MATERIALIZED (SELECT DISTINCT src, dst FROM (SELECT a AS src, b AS dst FROM pr UNION ALL SELECT b, a FROM pr) WHERE src <> dst)"
    else:
        e = f"e AS MATERIALIZED ({_ARCS[name]})"
    v = _VERTICES.get(name, "SELECT src AS vid FROM e UNION SELECT dst FROM e")
    return f"{e}, v AS MATERIALIZED ({v})"


SOURCE = "s0 AS MATERIALIZED (SELECT src AS vid FROM e GROUP BY src ORDER BY count(*) DESC, src LIMIT 1)"


def components(name: str, select: str = "SELECT vid, cid FROM r") -> str:
    return f"""WITH RECURSIVE {graph(name)},
r(vid, cid) USING KEY (vid) AS (
  SELECT vid, vid FROM v
  UNION
  SELECT e.dst, min(r.cid) FROM r JOIN e ON e.src = r.vid JOIN recurring.r AS old ON old.vid = e.dst WHERE r.cid < old.cid GROUP BY e.dst)
{select}"""


def rounds_of_components(name: str, select: str) -> str:
    """r (k, vid, cid, ch): the whole state of every round, until nothing changes."""
    return f"""WITH RECURSIVE {graph(name)},
r(k, vid, cid, ch) AS (
  SELECT 0, vid, vid, true FROM v
  UNION ALL
  SELECT r.k + 1, r.vid, least(r.cid, coalesce(m.c, r.cid)), coalesce(m.c < r.cid, false)
  FROM r LEFT JOIN (SELECT e.dst, min(r.cid) AS c FROM r JOIN e ON e.src = r.vid GROUP BY e.dst) m ON m.dst = r.vid
  WHERE EXISTS (SELECT 1 FROM r WHERE ch))
{select}"""


def paths(name: str, weight: str, select: str = "SELECT vid, round(dist, 6) AS dist FROM r", limit: str = "") -> str:
    return f"""WITH RECURSIVE {graph(name)}, {SOURCE},
r(vid, dist) USING KEY (vid) AS (
  SELECT vid, 0.0::DOUBLE FROM s0
  UNION
  SELECT e.dst, min(r.dist + {weight}) FROM r JOIN e ON e.src = r.vid LEFT JOIN recurring.r AS old ON old.vid = e.dst
  WHERE (old.vid IS NULL OR r.dist + {weight} < old.dist) {limit} GROUP BY e.dst)
{select}"""


def pagerank(name: str, rounds: int, *, dangling: str = "spread", weight: str = "1.0", d: float = 0.85, p: str | None = None, select: str = "SELECT vid, round(rank, 9) AS rank FROM r WHERE k = (SELECT max(k) FROM r)") -> str:
    p = p or "(SELECT vid, 1.0 / (SELECT count(*) FROM v) AS p FROM v)"
    lost = "coalesce(sum(rank) FILTER (WHERE vid NOT IN (SELECT src FROM e)), 0)" if dangling == "spread" else "max(0)"
    return f"""WITH RECURSIVE {graph(name)}, p AS MATERIALIZED {p},
l AS MATERIALIZED (SELECT src, dst, {weight} / sum({weight}) OVER (PARTITION BY src) AS share FROM e),
r(k, vid, rank, l1) AS (
  SELECT 0, vid, p::DOUBLE, 0.0::DOUBLE FROM p
  UNION ALL
  SELECT q.k + 1, q.vid, q.new, abs(q.new - q.rank) FROM (
    SELECT r.k, r.vid, r.rank, {1 - d} * p.p + {d} * (coalesce(c.s, 0) + g.lost * p.p) AS new
    FROM r JOIN p ON p.vid = r.vid LEFT JOIN (SELECT l.dst, sum(r.rank * l.share) AS s FROM r JOIN l ON l.src = r.vid GROUP BY l.dst) c ON c.dst = r.vid,
      (SELECT {lost} AS lost FROM r) g WHERE r.k < {rounds}) q)
{select}"""


def core(name: str, k: int, rounds: int = 60) -> str:
    """Members of the k-core with their degree in it, by repeated peeling."""
    return f"""WITH RECURSIVE {graph(name)},
m(k, vid) AS (
  SELECT 0, vid FROM v
  UNION ALL
  SELECT n.k + 1, n.src FROM (
    SELECT (SELECT max(k) FROM m) AS k, e.src FROM e JOIN m a ON a.vid = e.src JOIN m b ON b.vid = e.dst GROUP BY e.src HAVING count(*) >= {k}) n
  WHERE n.k < {rounds}),
f AS (SELECT vid FROM m WHERE k = {rounds})
SELECT f.vid, count(*)::BIGINT AS deg FROM f JOIN e ON e.src = f.vid JOIN f g ON g.vid = e.dst GROUP BY f.vid"""


TRIANGLES = """t AS MATERIALIZED (
  SELECT x.src AS a, x.dst AS b, y.dst AS c FROM e x JOIN e y ON y.src = x.dst JOIN e z ON z.src = x.src AND z.dst = y.dst WHERE x.src < x.dst AND x.dst < y.dst)"""


def truss(name: str, k: int, rounds: int = 20) -> str:
    return f"""WITH RECURSIVE {graph(name)}, {TRIANGLES},
m(k, src, dst) AS (
  SELECT 0, src, dst FROM e WHERE src < dst
  UNION ALL
  SELECT n.k + 1, n.s.src, n.s.dst FROM (
    SELECT (SELECT max(k) FROM m) AS k, s FROM (
      SELECT unnest([{{'src': t.a, 'dst': t.b}}, {{'src': t.a, 'dst': t.c}}, {{'src': t.b, 'dst': t.c}}]) AS s
      FROM t JOIN m x ON x.src = t.a AND x.dst = t.b JOIN m y ON y.src = t.a AND y.dst = t.c JOIN m z ON z.src = t.b AND z.dst = t.c)
    GROUP BY s HAVING count(*) >= {k - 2}) n
  WHERE n.k < {rounds}),
f AS (SELECT src, dst FROM m WHERE k = {rounds}),
w AS (SELECT unnest([{{'src': t.a, 'dst': t.b}}, {{'src': t.a, 'dst': t.c}}, {{'src': t.b, 'dst': t.c}}]) AS s
      FROM t JOIN f x ON x.src = t.a AND x.dst = t.b JOIN f y ON y.src = t.a AND y.dst = t.c JOIN f z ON z.src = t.b AND z.dst = t.c)
SELECT f.src, f.dst, count(*)::BIGINT AS sup FROM f JOIN w ON w.s.src = f.src AND w.s.dst = f.dst GROUP BY ALL"""


_ROWS = {
    "x1": "SELECT l_orderkey * 100 + l_linenumber AS id, 1.0::DOUBLE AS x0, l_quantity / 50 AS x1, l_discount AS x2, l_tax AS x3, l_extendedprice / 1e5 AS y FROM lineitem",
    "x3": "SELECT doc_id AS id, 1.0::DOUBLE AS x0, ln(1 + n_chars) / 10 AS x1, toxic::DOUBLE AS x2, quality::DOUBLE AS y FROM documents JOIN labels USING (doc_id)",
}
_DIM = {"x1": 4, "x3": 3}


def descent(rows: str, loss: str, lr: float, rounds: int, *, keep: str = "true", momentum: float = 0.0, select: str) -> str:
    """r (k, w0.., v0.., c): weights and velocity after round k, and the loss before it."""
    d = _DIM[rows]
    s = " + ".join(f"x{j} * r.w{j}" for j in range(d))
    slope = f"(({s}) - y)" if loss == "squared" else f"(1 / (1 + exp(-({s}))) - y)"
    cost = f"pow(({s}) - y, 2) / 2" if loss == "squared" else f"greatest({s}, 0) - ({s}) * y + ln(1 + exp(-abs({s})))"
    w, v, g = ([f"{c}{j}" for j in range(d)] for c in "wvg")
    zero = ", ".join(["0.0::DOUBLE"] * (2 * d + 1))
    sums = ", ".join(f"avg({slope} * x{j}) AS g{j}" for j in range(d))
    held = ", ".join(f"any_value(r.w{j}) AS w{j}, any_value(r.v{j}) AS v{j}" for j in range(d))
    return f"""WITH RECURSIVE x AS MATERIALIZED ({_ROWS[rows]}),
r(k, {', '.join(w)}, {', '.join(v)}, c) AS (
  SELECT 0, {zero}
  UNION ALL
  SELECT k + 1, {', '.join(f'w{j} + ({momentum} * v{j} - {lr} * g{j})' for j in range(d))}, {', '.join(f'{momentum} * v{j} - {lr} * g{j}' for j in range(d))}, c
  FROM (SELECT r.k, {held}, {sums}, avg({cost}) AS c FROM r, x WHERE r.k < {rounds} AND {keep} GROUP BY r.k) q)
{select.replace('{W}', ', '.join(f'round({c}, 6) AS {c}' for c in w))}"""




R2 = "SELECT user_id AS u, CAST(json_extract_string(props, '$.k') AS BIGINT) AS i, avg(value) / 50 AS y FROM events GROUP BY ALL"


R1 = "SELECT o_custkey AS u, l_partkey AS i, sum(l_quantity) / 50 AS y FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"


def factor_gd(rank: int, lr: float, rounds: int, select: str, reg: float = 0.0, ratings: str = R2) -> str:
    """r (k, side, id, f list, rmse): both sides' factors of each round, in one relation."""
    init = ", ".join(f"0.1 + ((id * 31 + {j * 17}) % 100) / 1000.0" for j in range(rank))
    dot = " + ".join(f"a.f[{j + 1}] * b.f[{j + 1}]" for j in range(rank))
    new_a = ", ".join(f"any_value(f)[{j + 1}] + {lr} * (sum(e * g[{j + 1}]) / count(*) - {reg} * any_value(f)[{j + 1}])" for j in range(rank))
    return f"""WITH RECURSIVE x AS MATERIALIZED ({ratings}),
r(k, side, id, f, rmse) AS (
  SELECT 0, side, id, [{init}]::DOUBLE[], 0.0::DOUBLE FROM (SELECT 0 AS side, u AS id FROM x UNION SELECT 1, i FROM x)
  UNION ALL
  SELECT q.k + 1, q.side, q.id, [{new_a}]::DOUBLE[], any_value(q.rmse)
  FROM (
    SELECT k, unnest([{{'side': 0, 'id': u, 'f': p, 'g': q}}, {{'side': 1, 'id': i, 'f': q, 'g': p}}], recursive := true), e, sqrt(avg(e * e) OVER ()) AS rmse
    FROM (SELECT a.k, x.u, x.i, a.f AS p, b.f AS q, x.y - ({dot}) AS e FROM x JOIN r a ON a.side = 0 AND a.id = x.u JOIN r b ON b.side = 1 AND b.id = x.i WHERE a.k < {rounds})) q
  GROUP BY q.k, q.side, q.id)
{select}"""


def factor_als2(rounds: int, reg: float, select: str) -> str:
    """Alternating least squares of rank 2 as a recursion over half rounds; 2 x 2 systems in closed form."""
    init = "0.1 + ((id * 31 + {0}) % 100) / 1000.0"
    half = """SELECT {side} AS side, id, [(b0 * c - b1 * b) / (a * c - b * b), (b1 * a - b0 * b) / (a * c - b * b)] AS f FROM (
        SELECT x.{own} AS id, sum(o.f[1] * o.f[1]) + {reg} * count(*) AS a, sum(o.f[1] * o.f[2]) AS b, sum(o.f[2] * o.f[2]) + {reg} * count(*) AS c,
               sum(o.f[1] * x.y) AS b0, sum(o.f[2] * x.y) AS b1
        FROM x JOIN r o ON o.side = {other} AND o.id = x.{over} WHERE o.k % 2 = {side} GROUP BY x.{own})"""
    return f"""WITH RECURSIVE x AS MATERIALIZED ({R2}),
r(k, side, id, f) AS (
  SELECT 0, side, id, [{init.format(0)}, {init.format(17)}]::DOUBLE[] FROM (SELECT 0 AS side, u AS id FROM x UNION SELECT 1, i FROM x)
  UNION ALL
  SELECT k + 1, side, id, f FROM (
    SELECT r.k, r.side, r.id, coalesce(n.f, r.f) AS f FROM r LEFT JOIN (
      {half.format(side=0, own='u', other=1, over='i', reg=reg)}
      UNION ALL
      {half.format(side=1, own='i', other=0, over='u', reg=reg)}) n
    ON n.side = r.side AND n.id = r.id WHERE r.k < {2 * rounds}))
{select}"""


def factor_workset(lr: float, eps: float, rounds: int, select: str) -> str:
    """r (k, side, id, f, hot): rank 1 by gradient, only ids that moved, or whose partners did, take a step."""
    return f"""WITH RECURSIVE x AS MATERIALIZED ({R2}),
c AS MATERIALIZED (SELECT 0 AS side, u AS id, i AS other, y FROM x UNION ALL SELECT 1, i, u, y FROM x),
r(k, side, id, f, hot) AS (
  SELECT 0, side, id, 0.1 + ((id * 31) % 100) / 1000.0::DOUBLE, true FROM (SELECT DISTINCT side, id FROM c)
  UNION ALL
  SELECT k + 1, side, id, coalesce(n, f), coalesce(abs(n - f) > {eps}, false) FROM (
    SELECT r.k, r.side, r.id, r.f, CASE WHEN r.hot OR g.met THEN r.f + {lr} * g.slope END AS n
    FROM r JOIN (
      SELECT c.side, c.id, avg((c.y - a.f * b.f) * b.f) AS slope, bool_or(b.hot) AS met
      FROM c JOIN r a ON a.side = c.side AND a.id = c.id JOIN r b ON b.side = 1 - c.side AND b.id = c.other GROUP BY c.side, c.id) g
    ON g.side = r.side AND g.id = r.id
    WHERE r.k < {rounds} AND EXISTS (SELECT 1 FROM r WHERE hot)))
{select}"""


def descent_lists(lr: float, rounds: int, select: str) -> str:
    """r (k, c, w list): logistic loss of one label of the embeddings against the rest."""
    return f"""WITH RECURSIVE x AS MATERIALIZED (SELECT embedding::DOUBLE[] AS x, (label = 0)::INT::DOUBLE AS y FROM embeddings),
r(k, c, w) AS (
  SELECT 0, 0.0::DOUBLE, list_transform(range(64), lambda j: 0.0::DOUBLE)
  UNION ALL
  SELECT k + 1, c, list_transform(range(1, 65), lambda j: w[j] - {lr} * g[j]) FROM (
    SELECT any_value(k) AS k, any_value(w) AS w, any_value(c) AS c, list(s ORDER BY j) AS g FROM (
      SELECT j, any_value(k) AS k, any_value(w) AS w, avg(cost) AS c, avg(slope * x[j]) AS s FROM (
        SELECT r.k, r.w, x.x, 1 / (1 + exp(-list_dot_product(x.x, r.w))) - x.y AS slope,
               greatest(list_dot_product(x.x, r.w), 0) - list_dot_product(x.x, r.w) * x.y + ln(1 + exp(-abs(list_dot_product(x.x, r.w)))) AS cost
        FROM r, x WHERE r.k < {rounds}) d, (SELECT unnest(range(1, 65)) AS j) i GROUP BY j)
    HAVING any_value(k) IS NOT NULL))
{select}"""
