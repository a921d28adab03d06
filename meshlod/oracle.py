"""DuckDB twins of the mesh queries, built from the raw tables by plain SQL."""

from __future__ import annotations

import math

from .functions.lod import inside_sql, level_sql

LEVEL, ROW = 1 << 40, 1 << 20

RAW = {
    "grid_line": "SELECT epoch_us(l_shipdate) AS px, CAST(l_partkey AS BIGINT) AS py, CAST(ROUND(l_extendedprice * 100) AS BIGINT) AS pz, CAST(NULL AS BIGINT) AS pid FROM lineitem",
    "grid_event": "SELECT epoch_us(ts) AS px, CAST(user_id AS BIGINT) AS py, CAST(ROUND(value * 100) AS BIGINT) AS pz, event_id AS pid FROM events",
    "scatter_order": "SELECT epoch_us(o_orderdate) AS px, CAST(o_custkey AS BIGINT) AS py, CAST(ROUND(o_totalprice * 100) AS BIGINT) AS pz, o_orderkey AS pid FROM orders",
    "grid_order": "SELECT epoch_us(o_orderdate) AS px, CAST(o_custkey AS BIGINT) AS py, CAST(ROUND(o_totalprice * 100) AS BIGINT) AS pz, o_orderkey AS pid FROM orders",
    "part_sheet": "SELECT CAST(p_partkey AS BIGINT) AS px, CAST(p_size AS BIGINT) AS py, CAST(ROUND(p_retailprice * 100) AS BIGINT) AS pz, p_partkey AS pid FROM part",
    "scatter_emb": "SELECT CAST(ROUND(CAST(embedding[1] AS DOUBLE) * 1000000) AS BIGINT) AS px, CAST(ROUND(CAST(embedding[2] AS DOUBLE) * 1000000) AS BIGINT) AS py, CAST(ROUND(CAST(embedding[3] AS DOUBLE) * 1000000) AS BIGINT) AS pz, vec_id AS pid FROM embeddings",
}


def cells(name: str, side: int) -> str:
    return f"""raw AS ({RAW[name]}),
bnd AS (SELECT min(px) AS bx0, max(px) AS bx1, min(py) AS by0, max(py) AS by1 FROM raw),
cel AS (SELECT CAST((px - bx0) * {side} // (bx1 - bx0 + 1) AS INTEGER) AS gx, CAST((py - by0) * {side} // (by1 - by0 + 1) AS INTEGER) AS gy, px, py, pz, pid FROM raw, bnd)"""


def surface(name: str, side: int, rows: str = "TRUE") -> str:
    """``rows``: which raw rows count, over the bounds of all."""
    return f"""{cells(name, side)},
agg AS (SELECT gx, gy, CAST(sum(pz) AS BIGINT) AS sz, count(*) AS n FROM cel, bnd WHERE {rows} GROUP BY gx, gy),
fil AS (SELECT COALESCE(CAST(sum(sz) // sum(n) AS BIGINT), 0) AS mz FROM agg),
frm AS (SELECT CAST(i % {side} AS INTEGER) AS gx, CAST(i // {side} AS INTEGER) AS gy FROM range({side * side}) AS t(i)),
pts AS (SELECT f.gx, f.gy, COALESCE(a.n, 1) AS n, COALESCE(a.sz, mz) AS sz, a.n IS NULL AS imputed, CAST(f.gy AS BIGINT) * {ROW} + f.gx AS node_id FROM frm AS f LEFT JOIN agg AS a ON f.gx = a.gx AND f.gy = a.gy, fil)"""


def tree(name: str, side: int, rows: str = "TRUE") -> str:
    """CTEs raw .. node: the schedule tree with intervals, labels and the parent's place."""
    top = 2 * int(math.log2(side))
    key = lambda t, c, r: f"CAST({t} AS BIGINT) * {LEVEL} + CAST({r} AS BIGINT) * {ROW} + ({c})"
    return f"""{surface(name, side, rows)},
lev AS (SELECT CAST(i AS INTEGER) AS t FROM range({top + 1}) AS l(i)),
nod AS (SELECT t, gx >> ((t + 1) // 2) AS c, gy >> (t // 2) AS r, CAST(sum(gx * n) AS BIGINT) AS sx, CAST(sum(gy * n) AS BIGINT) AS sy, CAST(sum(sz) AS BIGINT) AS sz, CAST(sum(n) AS BIGINT) AS n,
  count(*) AS leaf_count, min(gx) AS gx0, max(gx) AS gx1, min(gy) AS gy0, max(gy) AS gy1 FROM pts, lev GROUP BY ALL),
nid AS (SELECT *, {key("t", "c", "r")} AS node_id, sx / n AS x, sy / n AS y, sz / n AS z,
  CASE WHEN t < {top} THEN {key("t + 1", "CASE WHEN t % 2 = 0 THEN c >> 1 ELSE c END", "CASE WHEN t % 2 = 1 THEN r >> 1 ELSE r END")} END AS parent_id FROM nod),
rwe AS (SELECT parent_id AS node_id, max(z) - min(z) AS raw_err FROM nid WHERE parent_id IS NOT NULL GROUP BY 1),
nrw AS (SELECT nid.*, COALESCE(raw_err, 0.0) AS raw_err FROM nid LEFT JOIN rwe USING (node_id)),
ere AS (SELECT {key("u.t", "nrw.gx0 >> ((u.t + 1) // 2)", "nrw.gy0 >> (u.t // 2)")} AS node_id, max(raw_err) AS err FROM nrw, lev AS u WHERE u.t >= nrw.t GROUP BY 1),
ent AS (SELECT node_id, CAST(sum(CASE WHEN u.t <= nrw.t THEN 0 WHEN u.t % 2 = 1 THEN ((gx0 >> ((u.t - 1) // 2)) & 1) * ((1 << u.t) - 1) ELSE ((gy0 >> ((u.t - 1) // 2)) & 1) * ((1 << u.t) - 1) END) AS BIGINT) AS path FROM nrw, lev AS u GROUP BY 1),
ner AS (SELECT nrw.*, err, {top} - t + path AS enter FROM nrw JOIN ere USING (node_id) JOIN ent USING (node_id)),
node AS (SELECT a.*, a.enter + 2 * a.leaf_count - 2 AS leave, a.err AS e_low, COALESCE(p.err, CAST('infinity' AS DOUBLE)) AS e_high, p.x AS px, p.y AS py FROM ner AS a LEFT JOIN ner AS p ON a.parent_id = p.node_id),
cap AS (SELECT max(err) AS top_err FROM node)"""


def greedy(name: str, side: int, error: str = "weighted_gap") -> str:
    """CTEs raw .. node: the least-error tree, merge by merge. The state of the recursion is a list of points
    and one of edges; each step takes the least (error, lower id, higher id). The columns of ``node`` are
    those of ``tree``; t is 0 at leaves, else 1."""
    weight = "" if error == "height_gap" else " * sqrt(CAST(least(m[e.a].lc, m[e.b].lc) AS DOUBLE))"
    swap = lambda end: f"CASE WHEN e.{end} = best.a OR e.{end} = best.b THEN made ELSE e.{end} END"
    turn = "(pb.x - pa.x) * (w.y - pa.y) - (pb.y - pa.y) * (w.x - pa.x) > 0"
    wing = lambda side_: f"list_sort(list_transform(list_filter(shared, lambda w: {side_}), lambda w: {{'d': pow(w.x - pa.x, 2) + pow(w.y - pa.y, 2), 'w': w.id}}))[1].w"
    return f"""{surface(name, side)},
{edges()},
RECURSIVE_MARK grw AS (
  SELECT 0 AS step, (SELECT list({{'id': node_id, 'sx': CAST(gx AS BIGINT) * n, 'sy': CAST(gy AS BIGINT) * n, 'sz': sz, 'n': n, 'lc': CAST(1 AS BIGINT), 'ml': node_id, 'x': CAST(gx AS DOUBLE), 'y': CAST(gy AS DOUBLE), 'z': sz / n}} ORDER BY node_id) FROM pts) AS pnt, (SELECT list({{'a': a, 'b': b}}) FROM edge) AS eds,
    CAST(NULL AS BIGINT) AS node_id, CAST(NULL AS BIGINT) AS left_id, CAST(NULL AS BIGINT) AS right_id, CAST(NULL AS DOUBLE) AS raw_err, CAST(NULL AS BIGINT) AS wing_left, CAST(NULL AS BIGINT) AS wing_right
  UNION ALL
  SELECT step + 1, list_append(list_filter(pnt, lambda p: p.id <> best.a AND p.id <> best.b), {{'id': made, 'sx': pa.sx + pb.sx, 'sy': pa.sy + pb.sy, 'sz': pa.sz + pb.sz, 'n': pa.n + pb.n, 'lc': pa.lc + pb.lc, 'ml': least(pa.ml, pb.ml), 'x': (pa.sx + pb.sx) / (pa.n + pb.n), 'y': (pa.sy + pb.sy) / (pa.n + pb.n), 'z': (pa.sz + pb.sz) / (pa.n + pb.n)}}),
    list_distinct(list_filter(list_transform(eds, lambda e: {{'a': least({swap("a")}, {swap("b")}), 'b': greatest({swap("a")}, {swap("b")})}}), lambda e: e.a <> e.b)),
    made, best.a, best.b, best.err, {wing(turn)}, {wing(f"NOT ({turn})")}
  FROM (SELECT *, {1 << 42} + greatest(pa.ml, pb.ml) AS made, list_filter(pnt, lambda p: list_contains(na, p.id) AND list_contains(nb, p.id)) AS shared FROM (
    SELECT *, m[best.a] AS pa, m[best.b] AS pb, list_transform(list_filter(eds, lambda e: e.a = best.a OR e.b = best.a), lambda e: e.a + e.b - best.a) AS na, list_transform(list_filter(eds, lambda e: e.a = best.b OR e.b = best.b), lambda e: e.a + e.b - best.b) AS nb FROM (
      SELECT step, pnt, eds, m, list_sort(list_transform(eds, lambda e: {{'err': abs(m[e.a].z - m[e.b].z){weight}, 'a': e.a, 'b': e.b}}))[1] AS best FROM (SELECT step, pnt, eds, map(list_transform(pnt, lambda p: p.id), pnt) AS m FROM grw WHERE len(eds) > 0))))),
lvs AS (SELECT node_id, CAST(gx AS BIGINT) * n AS sx, CAST(gy AS BIGINT) * n AS sy, sz, n, CAST(1 AS BIGINT) AS leaf_count, CAST(0 AS DOUBLE) AS raw_err, CAST(NULL AS BIGINT) AS left_id, CAST(NULL AS BIGINT) AS right_id, CAST(NULL AS BIGINT) AS wing_left, CAST(NULL AS BIGINT) AS wing_right, 0 AS t FROM pts),
mde AS (SELECT g.node_id, p.sx, p.sy, p.sz, p.n, p.lc AS leaf_count, raw_err, left_id, right_id, wing_left, wing_right, 1 AS t FROM (SELECT *, pnt[len(pnt)] AS p FROM grw WHERE step > 0) AS g),
{_finished("SELECT * FROM lvs UNION ALL SELECT * FROM mde")}"""


def _finished(nodes: str) -> str:
    """CTEs nod .. node, cap over built nodes: parents, monotone errors, intervals, labels, footprints."""
    return f"""nod AS ({nodes}),
par AS (SELECT unnest([left_id, right_id]) AS node_id, node_id AS parent_id FROM nod WHERE left_id IS NOT NULL),
nid AS (SELECT nod.*, parent_id, sx / n AS x, sy / n AS y, sz / n AS z FROM nod LEFT JOIN par USING (node_id)),
RECURSIVE_MARK ups AS (SELECT node_id AS low, node_id AS up, parent_id FROM nid UNION ALL SELECT ups.low, p.node_id, p.parent_id FROM ups JOIN nid AS p ON p.node_id = ups.parent_id),
ere AS (SELECT up AS node_id, max(raw_err) AS err, min(nid.x) FILTER (t = 0) AS gx0, max(nid.x) FILTER (t = 0) AS gx1, min(nid.y) FILTER (t = 0) AS gy0, max(nid.y) FILTER (t = 0) AS gy1 FROM ups JOIN nid ON nid.node_id = low GROUP BY up),
RECURSIVE_MARK lbl AS (SELECT node_id, CAST(0 AS BIGINT) AS enter, left_id, right_id FROM nid WHERE parent_id IS NULL
  UNION ALL SELECT k.node_id, l.enter + 1 + CASE WHEN k.node_id = l.right_id THEN 2 * o.leaf_count - 1 ELSE 0 END, k.left_id, k.right_id FROM lbl AS l JOIN nid AS k ON k.node_id IN (l.left_id, l.right_id) JOIN nid AS o ON o.node_id = l.left_id),
ner AS (SELECT nid.*, err, gx0, gx1, gy0, gy1, enter, enter + 2 * leaf_count - 2 AS leave FROM nid JOIN ere USING (node_id) JOIN (SELECT node_id, enter FROM lbl) USING (node_id)),
node AS (SELECT a.*, a.err AS e_low, COALESCE(p.err, CAST('infinity' AS DOUBLE)) AS e_high, p.x AS px, p.y AS py FROM ner AS a LEFT JOIN ner AS p ON a.parent_id = p.node_id),
cap AS (SELECT max(err) AS top_err FROM node)"""


def edges() -> str:
    """CTE edge over pts."""
    pair = lambda dx, dy: f"SELECT p.node_id AS a, q.node_id AS b FROM pts AS p JOIN pts AS q ON q.gx = p.gx + {dx} AND q.gy = p.gy + {dy}"
    return f"edge AS ({pair(1, 0)} UNION ALL {pair(0, 1)} UNION ALL {pair(1, 1)})"


def links(ties: bool = False) -> str:
    """CTEs anc, pair, link: brute force over all ancestor pairs of every finest edge."""
    return f"{edges()},\n{_links(ties)}"


def _links(ties: bool = False) -> str:
    keep = "lo < hi" if not ties else "TRUE"
    return f"""anc AS (SELECT l.node_id AS leaf, a.node_id, a.e_low, a.e_high, a.enter, a.leave FROM node AS l JOIN node AS a ON l.t = 0 AND l.enter BETWEEN a.enter AND a.leave),
pair AS (SELECT DISTINCT least(p.node_id, q.node_id) AS a, greatest(p.node_id, q.node_id) AS b, greatest(p.e_low, q.e_low) AS lo, least(p.e_high, q.e_high) AS hi
  FROM edge JOIN anc AS p ON p.leaf = edge.a JOIN anc AS q ON q.leaf = edge.b
  WHERE p.node_id <> q.node_id AND NOT (p.enter BETWEEN q.enter AND q.leave) AND NOT (q.enter BETWEEN p.enter AND p.leave)),
link AS (SELECT * FROM pair WHERE {keep})"""


def query_values(rows: list[tuple]) -> str:
    body = ", ".join("(" + ", ".join(f"CAST({v!r} AS DOUBLE)" if k else f"CAST({v} AS INTEGER)" for k, v in enumerate(r)) + ")" for r in rows)
    return f"q(qid, x0, x1, y0, y1, e0, e1, dx, dy) AS (VALUES {body})"


def walked() -> str:
    """CTEs wlk, act: the reference for tilted cuts. Walk from the root, split what is too coarse for
    its place, keep what lies inside. Needs node and q."""
    return f"""RECURSIVE_MARK wlk AS (
  SELECT q.qid, n.node_id, 0 AS round FROM node AS n, q WHERE n.parent_id IS NULL
  UNION ALL
  SELECT w.qid, k.node_id, w.round + 1 FROM wlk AS w JOIN node AS n ON n.node_id = w.node_id JOIN q ON q.qid = w.qid JOIN node AS k ON k.parent_id = n.node_id
  WHERE n.err > {level_sql("n.x", "n.y")} AND n.gx1 >= x0 AND n.gx0 <= x1 AND n.gy1 >= y0 AND n.gy0 <= y1),
act AS (SELECT w.qid, n.* FROM wlk AS w JOIN node AS n USING (node_id) JOIN q ON q.qid = w.qid WHERE (n.err <= {level_sql("n.x", "n.y")} OR n.t = 0) AND {inside_sql("n.x", "n.y")})"""


def sql(*ctes: str, select: str) -> str:
    text = ",\n".join(ctes)
    mark = "RECURSIVE_MARK "
    head = "WITH RECURSIVE " if mark in text else "WITH "
    return head + text.replace(mark, "") + "\n" + select
