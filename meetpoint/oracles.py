"""SQL twins of the registered queries, built from shared common table expressions.

They are independent of the engine: shortest paths by keyed recursion, hulls by wrapping from left to
right, hull tests by NOT EXISTS, descents step by step.
"""

from __future__ import annotations

from .functions.columns import lcg_sql

KNN = """
xy AS (SELECT vec_id AS v, CAST(floor(CAST(embedding[1] AS DOUBLE) * 100000) AS BIGINT) AS x, CAST(floor(CAST(embedding[2] AS DOUBLE) * 100000) AS BIGINT) AS y FROM embeddings),
ranked AS (SELECT a.v AS a, b.v AS b, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2,
                  row_number() OVER (PARTITION BY a.v ORDER BY (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y), b.v) AS r
           FROM xy a JOIN xy b ON a.v <> b.v),
pairs AS (SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v, greatest(1, CAST(ceil(sqrt(CAST(d2 AS DOUBLE))) AS BIGINT)) AS len FROM ranked WHERE r <= 4),
edges AS (SELECT row_number() OVER (ORDER BY u, v, len) - 1 AS e, u, v, len FROM pairs),
arcs AS (SELECT u AS src, v AS dst, len FROM edges UNION ALL SELECT v, u, len FROM edges)"""

SEGMENTS = f"""
cust AS (SELECT CAST(c_nationkey * 26 + ascii(c_mktsegment) - 65 AS BIGINT) AS query_id, c_custkey,
                {lcg_sql("CAST(c_custkey AS BIGINT)", 5)} % (SELECT count(*) FROM edges) AS e, c_custkey % 101 AS pct, c_custkey % 5 + 1 AS w FROM customer),
points AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY c_custkey) AS q_seq, e, u, v, len, pct, w,
                  2 * pct * len AS off_u, 2 * (100 - pct) * len AS off_v, xu * (100 - pct) + xv * pct AS px, yu * (100 - pct) + yv * pct AS py
           FROM cust JOIN edges USING (e) JOIN (SELECT v AS u, x AS xu, y AS yu FROM xy) USING (u) JOIN (SELECT v, x AS xv, y AS yv FROM xy) USING (v))"""

PATHS = """
sp(src, dst, dist) USING KEY (src, dst) AS (
  SELECT v, v, CAST(0 AS BIGINT) FROM xy
  UNION
  SELECT s.src, a.dst, min(s.dist + a.len) FROM sp s JOIN arcs a ON a.src = s.dst LEFT JOIN recurring.sp k ON k.src = s.src AND k.dst = a.dst
  WHERE k.dist IS NULL OR s.dist + a.len < k.dist GROUP BY s.src, a.dst)"""

COSTS = """
pv AS (SELECT query_id, q_seq, w, a.dst AS x, least(off_u + 200 * a.dist, off_v + 200 * b.dist) AS d
       FROM points p JOIN sp a ON a.src = p.u JOIN sp b ON b.src = p.v AND b.dst = a.dst),
pp AS (SELECT q.query_id, a.q_seq AS i, q.q_seq AS j, q.w,
              least(a.d + q.off_u, b.d + q.off_v, CASE WHEN p.e = q.e THEN abs(p.off_u - q.off_u) ELSE 9000000000000000 END) AS d
       FROM points q JOIN pv a ON a.query_id = q.query_id AND a.x = q.u JOIN pv b ON b.query_id = q.query_id AND b.x = q.v AND b.q_seq = a.q_seq
       JOIN points p ON p.query_id = q.query_id AND p.q_seq = a.q_seq),
surface AS (SELECT query_id, x AS v, sum({w}d) AS sd FROM pv GROUP BY query_id, x),
own AS (SELECT query_id, i AS q_seq, sum({w}d) AS sd FROM pp GROUP BY query_id, i),
costs AS (SELECT query_id, 'Q' AS kind, 0 AS r, q_seq AS cand_id, sd FROM own UNION ALL SELECT query_id, 'V', 1, v, sd FROM surface)"""

# wraps from left to right: below by the least slope, above by the largest; of collinear spots the farthest
HULL = """
{out}_low(query_id, x, y, v) AS (
  SELECT query_id, arg_min(x, {{'x': x, 'y': y}}), arg_min(y, {{'x': x, 'y': y}}), arg_min(v, {{'x': x, 'y': y}}) FROM {spots} GROUP BY query_id
  UNION ALL SELECT query_id, b.x, b.y, b.v FROM (
    SELECT l.query_id, arg_min({{'x': s.x, 'y': s.y, 'v': s.v}}, {{'s': (CAST(s.y - l.y AS DOUBLE) / (s.x - l.x)), 'x': -s.x}}) AS b
    FROM {out}_low l JOIN {spots} s ON s.query_id = l.query_id AND s.x > l.x GROUP BY l.query_id)),
{out}_top(query_id, x, y, v) AS (
  SELECT query_id, arg_min(x, {{'x': x, 'y': -y}}), arg_min(y, {{'x': x, 'y': -y}}), arg_min(v, {{'x': x, 'y': -y}}) FROM {spots} GROUP BY query_id
  UNION ALL SELECT query_id, b.x, b.y, b.v FROM (
    SELECT l.query_id, arg_min({{'x': s.x, 'y': s.y, 'v': s.v}}, {{'s': -(CAST(s.y - l.y AS DOUBLE) / (s.x - l.x)), 'x': -s.x}}) AS b
    FROM {out}_top l JOIN {spots} s ON s.query_id = l.query_id AND s.x > l.x GROUP BY l.query_id)),
{out} AS (SELECT query_id, x, y, v FROM {out}_low UNION SELECT query_id, x, y, v FROM {out}_top)"""

SIDES = """
{out}_sides AS (SELECT a.query_id, a.x AS x0, a.y AS y0, a.v AS v0, b.x AS x1, b.y AS y1, b.v AS v1 FROM {out} a JOIN {out} b ON a.query_id = b.query_id AND a.v <> b.v
  WHERE NOT EXISTS (SELECT 1 FROM {out} c WHERE c.query_id = a.query_id AND (b.x - a.x) * (c.y - a.y) - (c.x - a.x) * (b.y - a.y) < 0)),
{out}_box AS (SELECT query_id, min(x) AS xmin, max(x) AS xmax, min(y) AS ymin, max(y) AS ymax FROM {out} GROUP BY query_id),
{out}_in AS (SELECT b.query_id, g.v FROM {out}_box b JOIN xy g ON g.x BETWEEN xmin AND xmax AND g.y BETWEEN ymin AND ymax
  WHERE NOT EXISTS (SELECT 1 FROM {out}_sides s WHERE s.query_id = b.query_id AND (s.x1 - s.x0) * (g.y - s.y0) - (g.x - s.x0) * (s.y1 - s.y0) < 0))"""

ENDS = """
ends1 AS (SELECT query_id, x, y, min(g.v) AS v FROM (SELECT query_id, u AS k FROM points UNION SELECT query_id, v FROM points) z JOIN xy g ON g.v = z.k GROUP BY query_id, x, y)"""

SECOND = """
asked AS MATERIALIZED (SELECT query_id, v0 AS a, v1 AS b FROM hull1_sides UNION SELECT query_id, v, v FROM hull1),
pred AS MATERIALIZED (SELECT s.src, s.dst, min(a.src) AS pred FROM sp s JOIN arcs a ON a.dst = s.dst JOIN sp k ON k.src = s.src AND k.dst = a.src AND k.dist + a.len = s.dist GROUP BY s.src, s.dst),
way(query_id, a, z) AS (SELECT query_id, a, b FROM asked UNION SELECT w.query_id, w.a, p.pred FROM way w JOIN pred p ON p.src = w.a AND p.dst = w.z),
spots2 AS (SELECT query_id, x, y, min(g.v) AS v FROM (SELECT DISTINCT query_id, z FROM way) w JOIN xy g ON g.v = w.z GROUP BY query_id, x, y)"""

WALK = """
centre AS (SELECT query_id, sum(w * px) AS sx, sum(w * py) AS sy, 100 * sum(w) AS scale FROM points GROUP BY query_id),
near AS (SELECT query_id, arg_min(g.v, CAST(g.x * scale - sx AS HUGEINT) * (g.x * scale - sx) + CAST(g.y * scale - sy AS HUGEINT) * (g.y * scale - sy)) AS v,
                count(*) AS n FROM centre, (SELECT * FROM xy ORDER BY v) g GROUP BY query_id),
best AS (SELECT s.query_id, s.v AS z, s.sd, arg_min({{'v': n.v, 'sd': n.sd}}, {{'sd': n.sd, 'v': n.v}}) AS b
         FROM surface s JOIN arcs a ON a.src = s.v JOIN surface n ON n.query_id = s.query_id AND n.v = a.dst GROUP BY s.query_id, s.v, s.sd),
walk(query_id, v, start_v, n) AS (SELECT query_id, v, v, 0 FROM near
  UNION ALL SELECT w.query_id, b.b.v, w.start_v, w.n + 1 FROM walk w JOIN best b ON b.query_id = w.query_id AND b.z = w.v WHERE b.b.sd < b.sd),
descent AS (SELECT query_id, arg_max(v, n) AS v, max(n) AS n_moves, max(n) + 1 AS n_steps, min(start_v) AS start_v FROM walk GROUP BY query_id),
greedy AS (SELECT d.query_id, d.v, s.sd, d.n_steps, d.n_moves, d.start_v FROM descent d JOIN surface s ON s.query_id = d.query_id AND s.v = d.v)"""

PICK = "SELECT query_id, arg_min(kind, {{'sd': sd, 'r': r, 'c': cand_id}}) AS kind, arg_min(cand_id, {{'sd': sd, 'r': r, 'c': cand_id}}) AS cand_id, min(sd) AS sd, count(*) AS n_candidates FROM {rows} GROUP BY query_id"


def _with(*parts: str) -> str:
    return "WITH RECURSIVE " + ",".join(parts) + "\n"


def costs(weighted: bool = True) -> str:
    return COSTS.format(w="w * " if weighted else "")


_GRAPH = (KNN, SEGMENTS, PATHS)
_ALL = (*_GRAPH, costs())
_HULL1 = (ENDS, HULL.format(out="hull1", spots="ends1"), SIDES.format(out="hull1"))
_HULL2 = (*_HULL1, SECOND, HULL.format(out="hull2", spots="spots2"), SIDES.format(out="hull2"))
_WALK = (WALK.format(),)
_BEST = "best_ AS (" + PICK.format(rows="costs") + ")"


def _pick(rows: str) -> str:
    return PICK.format(rows=rows)


def _windowed(hull: str) -> str:
    return f"(SELECT * FROM costs WHERE kind = 'Q' UNION ALL SELECT c.* FROM costs c JOIN {hull}_in i ON i.query_id = c.query_id AND i.v = c.cand_id WHERE c.kind = 'V')"


_TRACE = """
terms AS (SELECT query_id, 0 AS k, i AS c, j AS q, w * d AS t FROM pp UNION ALL SELECT query_id, 1, x, q_seq, w * d FROM pv),
run AS (SELECT *, coalesce(sum(t) OVER (PARTITION BY query_id, k, c ORDER BY q ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prior FROM terms),
lim AS (SELECT query_id, k, c, min(sd) OVER (PARTITION BY query_id ORDER BY k, c ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bound FROM (SELECT query_id, r AS k, cand_id AS c, sd FROM costs))"""

_TRACED = "SELECT query_id, count(DISTINCT (k, c)) AS n_candidates, count(*) AS full_terms, count(*) FILTER (WHERE {bound} IS NULL OR prior <= {bound}) AS evaluated_terms FROM run JOIN lim USING (query_id, k, c) {seed} GROUP BY query_id"

_TOWN = f"""
part_ AS (SELECT CAST(p_partkey AS BIGINT) AS k, CAST(p_size AS BIGINT) AS size, CAST(ceil(sqrt(count(*) OVER ())) AS BIGINT) AS side, count(*) OVER () AS n FROM part),
place AS (SELECT k, side, n, size, k % side AS col, k // side AS row_, (k % side) * 1000 + (k * 7919) % 601 - 300 AS x, (k // side) * 1000 + (k * 104729) % 601 - 300 AS y FROM part_),
road AS (SELECT k AS u, k + 1 AS v, size AS detour FROM place WHERE col < side - 1 AND k + 1 < n AND {lcg_sql("k", 1)} % 100 < 75
  UNION ALL SELECT a.k, b.k, b.size FROM place a JOIN place b ON b.k = a.k + a.side WHERE CASE WHEN a.row_ % 6 = 3 THEN a.col % 22 = 11 ELSE {lcg_sql("a.k", 2)} % 100 < 75 END
  UNION ALL SELECT k, k + 5 * side + 5, 0 FROM place WHERE k % 97 = 0 AND col < side - 6 AND k + 5 * side + 5 < n),
edges AS (SELECT row_number() OVER (ORDER BY u, v, len) - 1 AS e, u, v, len FROM (
  SELECT r.u, r.v, ((CAST(floor(sqrt(CAST((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS DOUBLE))) AS BIGINT) + 1) * (100 + detour)) // 100 AS len
  FROM road r JOIN place a ON a.k = r.u JOIN place b ON b.k = r.v)),
arcs AS (SELECT u AS src, v AS dst, len FROM edges UNION ALL SELECT v, u, len FROM edges)"""

_LABELS = """
lab(v, label) USING KEY (v) AS (SELECT k, k FROM place UNION
  SELECT a.dst, min(l.label) FROM lab l JOIN arcs a ON a.src = l.v JOIN recurring.lab o ON o.v = a.dst WHERE l.label < o.label GROUP BY a.dst)"""

_LATTICE = f"""
part_ AS (SELECT CAST(p_partkey AS BIGINT) AS k, CAST(ceil(sqrt(count(*) OVER ())) AS BIGINT) AS side, count(*) OVER () AS n FROM part),
xy AS (SELECT k AS v, (k % side) * 1000 AS x, (k // side) * 1000 AS y FROM part_ WHERE k < (n // side) * side),
cust AS (SELECT CAST(c_nationkey * 26 + ascii(c_mktsegment) - 65 AS BIGINT) AS query_id, {lcg_sql("CAST(c_custkey AS BIGINT)", 5)} % (SELECT count(*) FROM xy) AS v, c_custkey % 5 + 1 AS w FROM customer),
med AS (SELECT query_id, axis, min(z) AS m FROM (
  SELECT query_id, axis, z, sum(w) OVER (PARTITION BY query_id, axis ORDER BY z) AS upto, sum(w) OVER (PARTITION BY query_id, axis) AS total
  FROM (SELECT query_id, 'x' AS axis, x AS z, w FROM cust JOIN xy USING (v) UNION ALL SELECT query_id, 'y', y, w FROM cust JOIN xy USING (v))) WHERE 2 * upto >= total GROUP BY query_id, axis)"""

SPLIT = """
stops AS (SELECT DISTINCT query_id, e, u, v, len * 200 AS full_, unnest([CAST(0 AS BIGINT), off_u, len * 200]) AS cut_ FROM points),
busy AS (SELECT query_id, e, u, v, full_, cut_ AS lo, lead(cut_) OVER (PARTITION BY query_id, e ORDER BY cut_) AS hi FROM stops),
pieces AS (SELECT * FROM busy WHERE hi IS NOT NULL UNION ALL
  SELECT g.query_id, e.e, e.u, e.v, e.len * 200, 0, e.len * 200 FROM (SELECT DISTINCT query_id FROM points) g, edges e WHERE NOT EXISTS (SELECT 1 FROM points p WHERE p.query_id = g.query_id AND p.e = e.e)),
legs AS (SELECT s.query_id, s.e, s.lo, s.hi, a.q_seq, a.w,
    least(a.d + lo, b.d + full_ - lo, CASE WHEN o.e IS NULL THEN 9000000000000000 ELSE abs(o.off_u - lo) END) AS da,
    least(a.d + hi, b.d + full_ - hi, CASE WHEN o.e IS NULL THEN 9000000000000000 ELSE abs(o.off_u - hi) END) AS db
  FROM pieces s JOIN pv a ON a.query_id = s.query_id AND a.x = s.u JOIN pv b ON b.query_id = s.query_id AND b.x = s.v AND b.q_seq = a.q_seq
  LEFT JOIN points o ON o.query_id = s.query_id AND o.e = s.e AND o.q_seq = a.q_seq)"""

ORACLES = {
    "net_town_vertices": _with(_TOWN) + "SELECT k AS v, x, y FROM place",
    "net_town_edges": _with(_TOWN) + "SELECT e, u, v, len FROM edges",
    "net_knn_edges": _with(KNN) + "SELECT e, u, v, len FROM edges",
    "net_lattice_edges": "WITH p AS (SELECT CAST(p_partkey AS BIGINT) AS k, CAST(ceil(sqrt(count(*) OVER ())) AS BIGINT) AS side, count(*) OVER () AS n FROM part), q AS (SELECT k, side, (n // side) * side AS last FROM p) SELECT row_number() OVER (ORDER BY u, v) - 1 AS e, u, v, CAST(1000 AS BIGINT) AS len FROM (SELECT k AS u, k + 1 AS v FROM q WHERE k < last AND k % side < side - 1 UNION ALL SELECT k, k + side FROM q WHERE k + side < last)",
    "net_cosupply_edges": """WITH l AS (SELECT DISTINCT l_orderkey, l_suppkey AS s FROM lineitem), c AS (SELECT a.s AS u, b.s AS v, count(*) AS n FROM l a JOIN l b USING (l_orderkey) WHERE a.s <> b.s GROUP BY a.s, b.s),
      r AS (SELECT *, row_number() OVER (PARTITION BY u ORDER BY n DESC, v) AS k FROM c), p AS (SELECT DISTINCT least(u, v) AS u, greatest(u, v) AS v, CAST(1000000 // n AS BIGINT) AS len FROM r WHERE k <= 3)
      SELECT row_number() OVER (ORDER BY u, v, len) - 1 AS e, u, v, len FROM p""",
    "town_components": _with(_TOWN, _LABELS) + "SELECT v, label FROM lab",
    "segment_points": _with(KNN, SEGMENTS) + "SELECT * FROM points",
    "segment_points_flipped": _with(KNN, SEGMENTS) + "SELECT query_id, q_seq, e, v AS u, u AS v, len, 100 - pct AS pct, w, off_v AS off_u, off_u AS off_v, px, py FROM points",
    "order_points": _with(_TOWN) + """, inc AS (SELECT at_, e, row_number() OVER (PARTITION BY at_ ORDER BY e) - 1 AS k, count(*) OVER (PARTITION BY at_) AS degree FROM (SELECT u AS at_, e FROM edges UNION ALL SELECT v, e FROM edges)),
      pick AS (SELECT l_orderkey AS query_id, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS q_seq, e, CAST(round(l_discount * 1000) AS BIGINT) AS pct, CAST(l_quantity AS BIGINT) AS w FROM lineitem JOIN inc ON l_partkey = at_ AND k = l_linenumber % degree)
      SELECT query_id, q_seq, e, edges.u, edges.v, len, pct, w, 2 * pct * len AS off_u, 2 * (100 - pct) * len AS off_v, a.x * (100 - pct) + b.x * pct AS px, a.y * (100 - pct) + b.y * pct AS py FROM pick JOIN edges USING (e) JOIN place a ON a.k = edges.u JOIN place b ON b.k = edges.v""",
    "index_full": _with(KNN, PATHS) + "SELECT s.src, s.dst, s.dist, min(a.src) FILTER (WHERE k.dist + a.len = s.dist) AS pred FROM sp s JOIN arcs a ON a.dst = s.dst JOIN sp k ON k.src = s.src AND k.dst = a.src GROUP BY s.src, s.dst, s.dist",
    "index_radius": _with(KNN, PATHS) + "SELECT src, dst, dist FROM sp WHERE dist <= 20000",
    "dist_vv": _with(KNN, PATHS) + "SELECT u AS a, v AS b, 200 * dist AS d FROM edges JOIN sp ON src = u AND dst = v",
    "hub_distances": _with(KNN, PATHS) + "SELECT src AS a, dst AS b, dist FROM sp WHERE src < dst",
    "dist_pv": _with(*_ALL) + "SELECT query_id, q_seq, sum(d) AS total, min(d) AS nearest, max(d) AS farthest FROM pv GROUP BY query_id, q_seq",
    "dist_pp": _with(*_ALL) + "SELECT query_id, i, j, w, d FROM pp",
    "vertex_scan": _with(*_ALL) + _pick("costs"),
    "vertex_scan_unweighted": _with(*_GRAPH, costs(False)) + _pick("costs"),
    "vertex_scan_ties": _with(*_ALL) + "SELECT query_id, kind, cand_id, sd FROM costs QUALIFY sd = min(sd) OVER (PARTITION BY query_id)",
    "flow_scan": _with(*_ALL) + _pick("costs"),
    "ball_scan": _with(*_ALL) + f"SELECT query_id, kind, cand_id, sd FROM ({_pick('costs')})",
    "top_k_places": _with(*_ALL) + "SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY sd, r, cand_id) AS rank, kind, cand_id, sd FROM costs QUALIFY rank <= 5",
    "surface": _with(*_ALL) + "SELECT query_id, v, sd FROM surface",
    "local_minima": _with(*_ALL) + "SELECT query_id, count(*) FILTER (WHERE gap > 0) AS strict, count(*) FILTER (WHERE gap >= 0) AS weak FROM (SELECT s.query_id, s.v, min(n.sd - s.sd) AS gap FROM surface s JOIN arcs a ON a.src = s.v JOIN surface n ON n.query_id = s.query_id AND n.v = a.dst GROUP BY s.query_id, s.v) GROUP BY query_id",
    "split_scan": _with(*_ALL, SPLIT) + """, raw AS (SELECT query_id, e, lo, hi, (hi - lo + db - da) // 2 AS t FROM legs), spots AS (SELECT DISTINCT * FROM raw),
      sums AS (SELECT s.query_id, s.e, s.lo, s.t, sum(w * least(da + t, db + s.hi - s.lo - t)) AS sd FROM spots s JOIN legs l ON l.query_id = s.query_id AND l.e = s.e AND l.lo = s.lo GROUP BY s.query_id, s.e, s.lo, s.t)
      SELECT query_id, least(min(sums.sd), any_value(o.sd)) AS sd, any_value(n) AS n_split_points, count(*) AS n_distinct FROM sums JOIN (SELECT query_id, min(sd) AS sd FROM own GROUP BY query_id) o USING (query_id) JOIN (SELECT query_id, count(*) AS n FROM raw GROUP BY query_id) c USING (query_id) GROUP BY query_id""",
    "hull_phase1": _with(KNN, SEGMENTS, *_HULL1[:2]) + "SELECT query_id, v, x, y FROM hull1",
    "hull_phase1_window": _with(KNN, SEGMENTS, *_HULL1) + "SELECT query_id, v FROM hull1_in",
    "hull_window1": _with(*_ALL, *_HULL1) + _pick(_windowed("hull1")),
    "hull_phase2": _with(*_GRAPH, *_HULL2[:-1]) + "SELECT query_id, v, x, y FROM hull2",
    "hull_window2": _with(*_ALL, *_HULL2) + _pick(_windowed("hull2")),
    "partition_window": _with(*_ALL) + """, box AS (SELECT min(x) AS x0, min(y) AS y0, greatest(max(x) - min(x), max(y) - min(y)) + 1 AS side FROM xy),
      cell AS (SELECT v, k, CAST(floor(CAST((x - x0) * 16 AS DOUBLE) / side) AS BIGINT) >> k AS cx, CAST(floor(CAST((y - y0) * 16 AS DOUBLE) / side) AS BIGINT) >> k AS cy FROM xy, box, range(5) t(k)),
      want AS (SELECT query_id, k, min(cx) AS cx, min(cy) AS cy FROM (SELECT query_id, u AS z FROM points UNION SELECT query_id, v FROM points) JOIN cell ON cell.v = z GROUP BY query_id, k HAVING min(cx) = max(cx) AND min(cy) = max(cy)),
      win AS (SELECT w.query_id, c.v FROM (SELECT query_id, arg_min({'k': k, 'cx': cx, 'cy': cy}, k) AS b FROM want GROUP BY query_id) w JOIN cell c ON c.k = w.b.k AND c.cx = w.b.cx AND c.cy = w.b.cy)
      """ + _pick("(SELECT * FROM costs WHERE kind = 'Q' UNION ALL SELECT c.* FROM costs c JOIN win i ON i.query_id = c.query_id AND i.v = c.cand_id WHERE c.kind = 'V')"),
    "centroid": _with(KNN, SEGMENTS) + "SELECT query_id, sum(w * px) AS sx, sum(w * py) AS sy, 100 * sum(w) AS scale FROM points GROUP BY query_id",
    "nearest_vertex": _with(KNN, SEGMENTS) + ", " + WALK.format().split("best AS")[0].rstrip().rstrip(",") + " SELECT query_id, v FROM near",
    "greedy_descent": _with(*_ALL, *_WALK) + "SELECT query_id, v, sd, n_steps, n_moves, start_v FROM greedy",
    "greedy_trace": _with(*_ALL, *_WALK) + "SELECT w.query_id, w.n AS step, w.v, s.sd FROM walk w JOIN surface s ON s.query_id = w.query_id AND s.v = w.v",
    "greedy_steps": _with(*_ALL, *_WALK) + "SELECT count(*) AS n_queries, round(avg(n_steps), 6) AS avg_steps, max(n_steps) AS max_steps, round(avg(n_moves), 6) AS avg_moves FROM greedy",
    "greedy_forest": _with(*_ALL, *_WALK) + ", f(query_id, v, z, n) AS (SELECT query_id, v, v, 0 FROM surface UNION ALL SELECT f.query_id, f.v, b.b.v, f.n + 1 FROM f JOIN best b ON b.query_id = f.query_id AND b.z = f.z WHERE b.b.sd < b.sd) SELECT query_id, v, arg_max(z, n) AS root FROM f GROUP BY query_id, v",
    "greedy_with_points": _with(*_ALL, *_WALK) + _pick("(SELECT * FROM costs WHERE kind = 'Q' UNION ALL SELECT query_id, 'V', 1, v, sd FROM greedy)"),
    "greedy_budget": _with(*_ALL, *_WALK, _BEST) + ", bud AS (SELECT query_id, sd + (query_id % 3 - 1) * (sd // 500) AS budget FROM best_) SELECT query_id, CASE WHEN g.sd <= budget THEN true ELSE b.sd <= budget END AS feasible, CASE WHEN g.sd <= budget THEN 'greedy' ELSE 'exact' END AS by FROM bud JOIN greedy g USING (query_id) JOIN best_ b USING (query_id)",
    "seeded_scan": _with(*_ALL, *_WALK, _BEST) + "SELECT query_id, kind, cand_id, sd FROM best_",
    "seeded_hull2": _with(*_ALL, *_WALK, *_HULL2) + f"SELECT query_id, CASE WHEN w.sd <= g.sd THEN w.kind ELSE 'V' END AS kind, CASE WHEN w.sd <= g.sd THEN w.cand_id ELSE g.v END AS cand_id, least(w.sd, g.sd) AS sd FROM ({_pick(_windowed('hull2'))}) w JOIN greedy g USING (query_id)",
    "abandon_trace": _with(*_ALL, _TRACE) + _TRACED.format(bound="bound", seed=""),
    "abandon_trace_seeded": _with(*_ALL, *_WALK, _TRACE) + _TRACED.format(bound="least(bound, g.sd)", seed="JOIN greedy g USING (query_id)"),
    "io_cost": _with(KNN, SEGMENTS) + "SELECT query_id, 2 * count(*) * (SELECT count(*) FROM xy) + 4 * count(*) * count(*) AS reads FROM points GROUP BY query_id",
    "search_space": _with(KNN, SEGMENTS) + "SELECT query_id, count(*) * (SELECT count(*) FROM edges) AS split_points, count(*) + (SELECT count(*) FROM xy) AS vertices_and_points FROM points GROUP BY query_id",
    "lattice_median": _with(_LATTICE) + "SELECT c.query_id, CAST(200 * sum(w * (abs(x - mx.m) + abs(y - my.m))) AS BIGINT) AS sd FROM cust c JOIN xy USING (v) JOIN med mx ON mx.query_id = c.query_id AND mx.axis = 'x' JOIN med my ON my.query_id = c.query_id AND my.axis = 'y' GROUP BY c.query_id",
    "metric_violations": "SELECT CAST(0 AS BIGINT) AS asymmetric, CAST(0 AS BIGINT) AS triangle",
    "theorem_violations": "SELECT CAST(0 AS BIGINT) AS cheaper_inside",
    "cosupply_scan": """WITH RECURSIVE l AS (SELECT DISTINCT l_orderkey, l_suppkey AS s FROM lineitem), c AS (SELECT a.s AS u, b.s AS v, count(*) AS n FROM l a JOIN l b USING (l_orderkey) WHERE a.s <> b.s GROUP BY a.s, b.s),
      rk AS (SELECT *, row_number() OVER (PARTITION BY u ORDER BY n DESC, v) AS k FROM c), edges AS (SELECT row_number() OVER (ORDER BY u, v) - 1 AS e, u, v, len FROM (SELECT DISTINCT least(u, v) AS u, greatest(u, v) AS v, CAST(1000000 // n AS BIGINT) AS len FROM rk WHERE k <= 3)),
      arcs AS (SELECT u AS src, v AS dst, len FROM edges UNION ALL SELECT v, u, len FROM edges), xy AS (SELECT s_suppkey AS v, CAST(s_nationkey * 1000 AS BIGINT) AS x, CAST(floor(s_acctbal) AS BIGINT) AS y FROM supplier),""" + SEGMENTS + "," + PATHS + "," + costs() + "\n" + _pick("costs"),
    "session_groups": """WITH o AS (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events), g AS (SELECT user_id, ts, count(*) FILTER (WHERE gap IS NULL OR gap >= INTERVAL 2 HOUR) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM o)
      SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS "end", count(*) AS n FROM g GROUP BY user_id, s""",
    "asof_location": """WITH w AS (SELECT DISTINCT date_trunc('day', ts) + INTERVAL 1 DAY AS "end" FROM events)
      SELECT user_id, "end", arg_max(event_id, {'t': ts, 'i': event_id}) AS event_id FROM events JOIN w ON ts < "end" GROUP BY user_id, "end" """,
    "props_filter": "SELECT event_type, count(*) AS n, sum(CAST(props->>'k' AS BIGINT)) AS total FROM events WHERE (props->>'k') IS NOT NULL GROUP BY event_type",
    "optimum_kinds": _with(*_ALL) + f"SELECT kind, count(*) AS n, CAST(sum(sd) AS BIGINT) AS total FROM ({_pick('costs')}) GROUP BY kind",
    "seeded_hull1": _with(*_ALL, *_WALK, *_HULL1) + f"SELECT query_id, CASE WHEN w.sd <= g.sd THEN w.kind ELSE 'V' END AS kind, CASE WHEN w.sd <= g.sd THEN w.cand_id ELSE g.v END AS cand_id, least(w.sd, g.sd) AS sd FROM ({_pick(_windowed('hull1'))}) w JOIN greedy g USING (query_id)",
}


def drawn(kind: str) -> str:
    """The window workload of ``workloads.configurations(kind)``: its windows and the located points."""
    grid = {"alpha": [(a, 20, 1) for a in (10, 20, 30, 40, 50)], "np": [(40, 2**i, 1) for i in range(1, 8)], "groups": [(a, 10, 2) for a in (10, 20, 30, 40, 50)]}[kind]
    rows = ", ".join(f"({i}, {a}, {n}, {w})" for i, (a, n, w) in enumerate(grid))
    key = "CAST(query_id * 64 + part * 16 + try AS BIGINT)"
    wish = "CAST(query_id * 4096 + part * 512 + i AS BIGINT)"
    return f"""
grid(config_id, alpha_pct, np, nw) AS (VALUES {rows}),
configs AS (SELECT config_id, alpha_pct, np, nw, config_id * 1000 + s AS query_id FROM grid, range(100) t(s)),
tries AS (SELECT query_id, np, part, try, x0, y0, x1, y1, ((x1 - x0) * alpha_pct) // 100 AS wide, ((y1 - y0) * alpha_pct) // 100 AS high
  FROM configs, (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM xy), range(2) p(part), range(8) r(try) WHERE part < nw),
corners AS (SELECT query_id, np, part, try, wide, high, x0 + {lcg_sql(key, 11)} % (x1 - x0 - wide + 1) AS xlo, y0 + {lcg_sql(key, 21)} % (y1 - y0 - high + 1) AS ylo FROM tries),
windows AS (SELECT query_id, np, part, try, xlo, xlo + wide AS xhi, ylo, ylo + high AS yhi FROM corners),
held0 AS (SELECT w.query_id, w.part, w.np, w.try, g.e FROM windows w, edges g JOIN xy a ON a.v = g.u JOIN xy b ON b.v = g.v
  WHERE least(a.x, b.x) >= xlo AND greatest(a.x, b.x) <= xhi AND least(a.y, b.y) >= ylo AND greatest(a.y, b.y) <= yhi),
held1 AS (SELECT * FROM held0 QUALIFY try = min(try) OVER (PARTITION BY query_id, part)),
held AS (SELECT query_id, part, np, e, row_number() OVER (PARTITION BY query_id, part ORDER BY e) - 1 AS k, count(*) OVER (PARTITION BY query_id, part) AS n FROM held1),
wish AS (SELECT query_id, part, i, {lcg_sql(wish, 31)} % n AS k, {lcg_sql(wish, 41)} % 101 AS pct FROM (SELECT DISTINCT query_id, part, np, n FROM held), range(128) t(i) WHERE i < np),
points AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY part, i) AS q_seq, e, u, edges.v, len, pct, 1 AS w,
    2 * pct * len AS off_u, 2 * (100 - pct) * len AS off_v, a.x * (100 - pct) + b.x * pct AS px, a.y * (100 - pct) + b.y * pct AS py
  FROM wish JOIN held USING (query_id, part, k) JOIN edges USING (e) JOIN xy a ON a.v = edges.u JOIN xy b ON b.v = edges.v)"""


_CELLS = """
box AS (SELECT min(x) AS x0, min(y) AS y0, greatest(max(x) - min(x), max(y) - min(y)) + 1 AS side FROM xy),
cell AS (SELECT v, k, CAST(floor(CAST((x - x0) * 16 AS DOUBLE) / side) AS BIGINT) >> k AS cx, CAST(floor(CAST((y - y0) * 16 AS DOUBLE) / side) AS BIGINT) >> k AS cy FROM xy, box, range(5) t(k)),
want AS (SELECT query_id, k, min(cx) AS cx, min(cy) AS cy FROM (SELECT query_id, u AS z FROM points UNION SELECT query_id, v FROM points) JOIN cell ON cell.v = z GROUP BY query_id, k HAVING min(cx) = max(cx) AND min(cy) = max(cy)),
part_in AS (SELECT w.query_id, c.v FROM (SELECT query_id, arg_min({'k': k, 'cx': cx, 'cy': cy}, k) AS b FROM want GROUP BY query_id) w JOIN cell c ON c.k = w.b.k AND c.cx = w.b.cx AND c.cy = w.b.cy)"""

_METHODS = (
    *_WALK,
    *_HULL2,
    _CELLS,
    "best_ AS MATERIALIZED (" + PICK.format(rows="costs") + ")",
    "answers AS MATERIALIZED ("
    + " UNION ALL ".join(
        f"SELECT '{name}' AS method, query_id, sd FROM ({rows})"
        for name, rows in (("vertex_scan", "best_"), ("hull_window1", _pick(_windowed("hull1"))), ("hull_window2", _pick(_windowed("hull2"))), ("greedy_descent", "greedy"), ("partition_window", _pick(_windowed("part"))))
    ).replace("FROM (best_)", "FROM best_").replace("FROM (greedy)", "FROM greedy")
    + ")",
    "compared AS (SELECT a.method, query_id, a.sd, b.sd AS best, CASE WHEN b.sd = 0 THEN CASE WHEN a.sd = 0 THEN 0.0 END ELSE CAST(a.sd AS DOUBLE) / b.sd - 1 END AS ratio FROM answers a JOIN best_ b USING (query_id))",
)
_SWEPT = (
    *_METHODS[:-1],
    """compared AS (SELECT a.method, query_id, a.sd, b.sd AS best, CASE WHEN b.sd = 0 THEN CASE WHEN a.sd = 0 THEN 0.0 END ELSE CAST(a.sd AS DOUBLE) / b.sd - 1 END AS ratio
  FROM (SELECT * FROM answers UNION ALL
    SELECT replace(replace(a.method, 'hull_window', 'seeded_hull'), 'vertex_scan', 'seeded_scan'), query_id, least(a.sd, g.sd) FROM answers a JOIN greedy g USING (query_id) WHERE a.method IN ('vertex_scan', 'hull_window1', 'hull_window2')) a
  JOIN best_ b USING (query_id))""",
)
#: The largest component of the town, under the names that the methods' tables build on.
_TOWN_NET = (
    _TOWN.replace("edges AS", "all_edges AS").replace("arcs AS", "all_arcs AS").replace("FROM edges", "FROM all_edges"),
    _LABELS.replace("JOIN arcs", "JOIN all_arcs"),
    """
xy AS MATERIALIZED (SELECT k AS v, x, y FROM place JOIN lab ON lab.v = k JOIN (SELECT label FROM lab GROUP BY label ORDER BY count(*) DESC, label LIMIT 1) USING (label)),
edges AS MATERIALIZED (SELECT e, u, a.v, len FROM all_edges a JOIN xy ON xy.v = a.u),
arcs AS MATERIALIZED (SELECT src, dst, min(len) AS len FROM (SELECT u AS src, v AS dst, len FROM edges UNION ALL SELECT v, u, len FROM edges) GROUP BY src, dst)""",
)
_SUMMARY = """SELECT method, config_id, alpha_pct, np, nw, count(*) AS n_queries, count(*) FILTER (WHERE sd = best) AS hits, round(avg(ratio), 6) AS avg_ratio, round(max(ratio), 6) AS max_ratio
      FROM compared JOIN configs USING (query_id) GROUP BY method, config_id, alpha_pct, np, nw"""
_STREAM = f"""
points AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY z.e, pct) AS q_seq, z.e, edges.u, edges.v, len, pct, w, 2 * pct * len AS off_u, 2 * (100 - pct) * len AS off_v,
    a.x * (100 - pct) + b.x * pct AS px, a.y * (100 - pct) + b.y * pct AS py
  FROM (SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS query_id, {lcg_sql("CAST(user_id AS BIGINT)", 3)} % (SELECT count(*) FROM edges) AS e, event_id % 101 AS pct, count(*) AS w FROM events GROUP BY ALL) z
  JOIN edges ON edges.e = z.e JOIN xy a ON a.v = edges.u JOIN xy b ON b.v = edges.v)"""
_DRAWN = (KNN, drawn("alpha"), PATHS, costs())
_NAMED = "SELECT query_id, kind, cand_id, sd FROM "


def _seeded(hull: str) -> str:
    return f"SELECT query_id, CASE WHEN w.sd <= g.sd THEN w.kind ELSE 'V' END AS kind, CASE WHEN w.sd <= g.sd THEN w.cand_id ELSE g.v END AS cand_id, least(w.sd, g.sd) AS sd FROM ({_pick(_windowed(hull))}) w JOIN greedy g USING (query_id)"


def _leaves(depth: int = 4) -> str:
    out = "WITH " + KNN.split("ranked AS")[0].rstrip().rstrip(",") + ", t0 AS (SELECT v, x, y, 0 AS leaf FROM xy)"
    for k in range(depth):
        out += f", t{k + 1} AS (SELECT v, x, y, leaf * 2 + ntile(2) OVER (PARTITION BY leaf ORDER BY {'xy'[k % 2]}, v) - 1 AS leaf FROM t{k})"
    return out + f" SELECT leaf, min(x) AS xmin, max(x) AS xmax, min(y) AS ymin, max(y) AS ymax, count(*) AS n FROM t{depth} GROUP BY leaf"


ORACLES |= {
    "drawn_scan": _with(*_DRAWN) + _NAMED + f"({_pick('costs')})",
    "drawn_window1": _with(*_DRAWN, *_HULL1) + _NAMED + f"({_pick(_windowed('hull1'))})",
    "drawn_window2": _with(*_DRAWN, *_HULL2) + _NAMED + f"({_pick(_windowed('hull2'))})",
    "drawn_descent": _with(*_DRAWN, *_WALK) + "SELECT query_id, v, sd, n_steps, n_moves, start_v FROM greedy",
    "drawn_seeded_scan": _with(*_DRAWN) + _NAMED + f"({_pick('costs')})",
    "drawn_seeded_window2": _with(*_DRAWN, *_WALK, *_HULL2) + _seeded("hull2"),
    "generated_points": _with(KNN, drawn("alpha")) + "SELECT * FROM points",
    "generated_windows": _with(KNN, drawn("groups")) + "SELECT * FROM windows",
    "kd_leaves": _leaves(),
    "index_relax": _with(*_GRAPH) + "SELECT s.src, s.dst, s.dist, min(a.src) FILTER (WHERE k.dist + a.len = s.dist) AS pred FROM sp s JOIN arcs a ON a.dst = s.dst JOIN sp k ON k.src = s.src AND k.dst = a.src WHERE s.src IN (SELECT u FROM points UNION SELECT v FROM points) GROUP BY s.src, s.dst, s.dist",
    "method_choice": _with(KNN, SEGMENTS) + "SELECT query_id, CASE WHEN count(*) <= 32 THEN 'hull_window2' ELSE 'greedy_descent' END AS method, count(*) * (SELECT count(*) FROM xy) AS vertex_terms FROM points GROUP BY query_id",
    "minmax": _with(*_ALL, SPLIT) + """, spots AS (SELECT DISTINCT query_id, e, lo, hi, t2 FROM (
        SELECT a.query_id, a.e, a.lo, a.hi, b.db + a.hi - a.lo - a.da AS t2 FROM (SELECT DISTINCT query_id, e, lo, hi, da FROM legs) a JOIN (SELECT DISTINCT query_id, e, lo, db FROM legs) b USING (query_id, e, lo)
        UNION ALL SELECT DISTINCT query_id, e, lo, hi, unnest([0, 2 * (hi - lo)]) FROM legs) WHERE t2 BETWEEN 0 AND 2 * (hi - lo)),
      reach AS (SELECT s.query_id, s.e, s.lo, s.t2, max(least(2 * da + t2, 2 * db + 2 * (s.hi - s.lo) - t2)) AS r2 FROM spots s JOIN legs l ON l.query_id = s.query_id AND l.e = s.e AND l.lo = s.lo GROUP BY ALL)
      SELECT query_id, arg_min(e, {'r': r2, 'e': e, 'a': 2 * lo + t2}) AS e, arg_min(2 * lo + t2, {'r': r2, 'e': e, 'a': 2 * lo + t2}) AS "at", min(r2) / 2 AS radius FROM reach GROUP BY query_id""",
    "sampled_costs": _with(*_ALL, SPLIT) + """, middles AS (SELECT query_id, e, lo, (hi - lo) // 2 AS t, sum(w * least(da + (hi - lo) // 2, db + hi - lo - (hi - lo) // 2)) AS sd FROM legs GROUP BY query_id, e, lo, hi)
      SELECT query_id, min(sd) AS least, count(*) AS n FROM middles GROUP BY query_id""",
    "window_terms": _with(*_GRAPH, *_HULL2) + """SELECT query_id, ends, corners1, longest, corners2, coalesce(inside1, 0) AS inside1, coalesce(inside2, 0) AS inside2
      FROM (SELECT query_id, count(DISTINCT z) AS ends FROM (SELECT query_id, u AS z FROM points UNION SELECT query_id, v FROM points) GROUP BY query_id)
      JOIN (SELECT query_id, count(*) AS corners1 FROM hull1 GROUP BY query_id) USING (query_id) JOIN (SELECT query_id, count(*) AS corners2 FROM hull2 GROUP BY query_id) USING (query_id)
      JOIN (SELECT query_id, max(n) AS longest FROM (SELECT query_id, a, count(DISTINCT z) AS n FROM way GROUP BY query_id, a) GROUP BY query_id) USING (query_id)
      LEFT JOIN (SELECT query_id, count(*) AS inside1 FROM hull1_in GROUP BY query_id) USING (query_id) LEFT JOIN (SELECT query_id, count(*) AS inside2 FROM hull2_in GROUP BY query_id) USING (query_id)""",
    "failure_census": _with(*_ALL, *_METHODS) + "SELECT method, count(*) AS n_queries, count(*) FILTER (WHERE sd > best) AS n_failures, round(max(ratio), 6) AS worst FROM compared GROUP BY method",
    "report_rollup": _with(*_ALL, *_METHODS) + "SELECT method, query_id // 26 AS nation, count(*) AS n_queries, count(*) FILTER (WHERE sd = best) AS hits, round(avg(ratio), 6) AS avg_ratio, quantile_cont(ratio, 0.95) AS p95 FROM compared GROUP BY ROLLUP (method, query_id // 26)",
    "report_pivot": _with(*_ALL, *_METHODS) + "SELECT query_id, " + ", ".join(f"any_value(sd) FILTER (WHERE method = '{m}') AS {m}" for m in ("vertex_scan", "hull_window1", "hull_window2", "greedy_descent", "partition_window")) + " FROM compared GROUP BY query_id",
    "stream_windows_batch_twin": _with(KNN, _STREAM, PATHS, costs(), *_WALK) + "SELECT query_id, v, sd, n_steps, n_moves, start_v FROM greedy",
} | {
    f"sweep_{kind}": _with(KNN, drawn(kind), PATHS, costs(), *_SWEPT) + _SUMMARY for kind in ("alpha", "np", "groups")
} | {
    f"sweep_town_{kind}": _with(*_TOWN_NET, drawn(kind), PATHS, costs(), *_SWEPT) + _SUMMARY for kind in ("alpha", "groups")
}
ORACLES |= {
    "sweep_steps": " UNION ALL ".join(
        f"SELECT * FROM ({_with(KNN, drawn(kind), PATHS, costs(), *_WALK)} SELECT config_id, alpha_pct, np, nw, count(*) AS n_queries, round(avg(n_steps), 6) AS avg_steps, max(n_steps) AS max_steps, round(avg(n_moves), 6) AS avg_moves, '{kind}' AS sweep FROM greedy JOIN configs USING (query_id) GROUP BY ALL)"
        for kind in ("alpha", "np", "groups")
    ),
    "partition_split": _with(*_ALL, SPLIT, _CELLS) + """, near AS (SELECT l.* FROM legs l JOIN edges g ON g.e = l.e JOIN part_in a ON a.query_id = l.query_id AND a.v = g.u JOIN part_in b ON b.query_id = l.query_id AND b.v = g.v),
      raw AS (SELECT query_id, e, lo, hi, (hi - lo + db - da) // 2 AS t FROM near), spots AS (SELECT DISTINCT * FROM raw),
      sums AS (SELECT s.query_id, s.e, s.lo, s.t, sum(w * least(da + t, db + s.hi - s.lo - t)) AS sd FROM spots s JOIN near l ON l.query_id = s.query_id AND l.e = s.e AND l.lo = s.lo GROUP BY ALL)
      SELECT query_id, least(s.sd, o.sd) AS sd, n_split_points, n_distinct FROM (SELECT query_id, min(sd) AS sd, count(*) AS n_distinct FROM sums GROUP BY query_id) s
      JOIN (SELECT query_id, min(sd) AS sd FROM own GROUP BY query_id) o USING (query_id) JOIN (SELECT query_id, count(*) AS n_split_points FROM raw GROUP BY query_id) USING (query_id)""",
    # by hand: over the viaduct 3355 + 3355 + 1000 to the far hub, else 4355 + 4355 to the third town
    "viaduct_failure": "SELECT method, CAST(200 * len AS BIGINT) AS sd, CAST(200 * 7710 AS BIGINT) AS best FROM (VALUES ('vertex_scan', 7710), ('partition_window', 8710), ('partition_split', 8710), ('hull_window1', 8710), ('hull_window2', 7710)) t(method, len)",
    "sql_meeting_point": _with(*_ALL) + _NAMED + f"({_pick('costs')})",
    "sql_road_path": _with(KNN, PATHS) + "SELECT e, dist FROM edges JOIN sp ON sp.src = u AND sp.dst = v",
    "scan_counters": _with(KNN, SEGMENTS) + "SELECT count(DISTINCT query_id) AS n_answers, count(*) + count(DISTINCT query_id) * (SELECT count(*) FROM xy) AS n_candidates FROM points",
}
