"""DuckDB twins of the experiments: the layouts, every method's costs, and their means, from raw tables."""

from __future__ import annotations

from . import oracle as o
from .functions.lod import LEVEL_UNIT, inside_sql, level_sql
from .operators.baselines import ENTRIES
from .plans import layout
from .plans.workloads import LADDER, PAGE_ROWS, TILE, VIEW, places

_MEETS = "n.gx1 >= x0 AND n.gx0 <= x1 AND n.gy1 >= y0 AND n.gy0 <= y1"
_OWN, _UP = level_sql("n.x", "n.y"), level_sql("n.px", "n.py")


def bits_of(side: int, rows_per_page: int = PAGE_ROWS) -> int:
    return layout.bits_for(2 * side * side - 1, rows_per_page)


def directory(side: int, bits: int, rows_per_page: int = PAGE_ROWS, order: str = "zorder", name: str = "") -> str:
    """CTEs pn (nodes with page_id) and dr (the directory) over node; ``name`` ends the CTEs' names."""
    cell = lambda c: f"CAST(least({(1 << bits) - 1}, greatest(0, floor({c} * {1 << bits} / {side}.0))) AS BIGINT)"
    if order == "str":
        tile = f"tx * {1 << bits} + ty"
    elif order == "hilbert":
        # One row of state for each level of the curve, unrolled from the coarsest.
        tile = f"hil{name}(tx, ty)"
    else:
        tile = " + ".join(f"((tx >> {k} & 1) << {2 * k}) + ((ty >> {k} & 1) << {2 * k + 1})" for k in range(bits))
    levels = "SELECT 0 AS level, page_id, rows, x0, x1, y0, y1, e0, e1 FROM pg" + name + "".join(
        f"\nUNION ALL SELECT {k}, tile >> {2 * (k - 1)} AS page_id, CAST(sum(rows) AS BIGINT), min(x0), max(x1), min(y0), max(y1), min(e0), max(e1) FROM pg{name} GROUP BY 2" for k in range(1, bits + 2)
    )
    walk = _hilbert(bits) if order == "hilbert" else None
    tiles = f"tz{name} AS (SELECT *, {tile} AS tile FROM (SELECT *, {cell('x')} AS tx, {cell('y')} AS ty FROM node))" if walk is None else f"tz{name} AS (SELECT t.*, h.d AS tile FROM (SELECT *, {cell('x')} AS tx, {cell('y')} AS ty FROM node) AS t JOIN ({walk}) AS h ON h.x = tx AND h.y = ty)"
    return f"""{tiles},
pn{name} AS (SELECT *, tile * {layout.PAGE} + (row_number() OVER (PARTITION BY tile ORDER BY e_low, node_id) - 1) // {rows_per_page} AS page_id FROM tz{name}),
pg{name} AS (SELECT tile, page_id, count(*) AS rows, min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, min(e_low) AS e0, max(least(e_high, top_err)) AS e1 FROM pn{name}, cap GROUP BY ALL),
lv{name} AS ({levels}),
dr{name} AS (SELECT lv{name}.*, (x1 - x0) / {side} AS w, (y1 - y0) / {side} AS h, (e1 - e0) / top_err AS d FROM lv{name}, cap)"""


def _hilbert(bits: int) -> str:
    """x, y, d: places of all cells on the curve, as values worked out here."""
    rows = []
    for x0 in range(1 << bits):
        for y0 in range(1 << bits):
            x, y, d, s = x0, y0, 0, 1 << bits - 1
            while s:
                rx, ry = int(x & s > 0), int(y & s > 0)
                d += s * s * ((3 * rx) ^ ry)
                if ry == 0:
                    if rx == 1:
                        x, y = s - 1 - x, s - 1 - y
                    x, y = y, x
                s >>= 1
            rows.append(f"({x0}, {y0}, CAST({d} AS BIGINT))")
    return f"SELECT * FROM (VALUES {', '.join(rows)}) AS v(x, y, d)"


def octree(side: int) -> str:
    """CTEs opg (node_id, page_id, id_page) and odr over node."""
    nodes = 2 * side * side - 1
    depth = layout.octree_depth(nodes, PAGE_ROWS)
    axis = lambda c, whole: f"CAST(least({(1 << depth) - 1}, greatest(0, floor({c} * {1 << depth} / {whole}))) AS BIGINT)"
    key = " + ".join(f"((o{i} >> {k} & 1) << {3 * k + i})" for k in range(depth) for i in range(3))
    return f"""oc AS (SELECT *, {key} AS octant FROM (SELECT node_id, x, y, err, {axis("x", side)} AS o0, {axis("y", side)} AS o1, {axis("err", "top_err")} AS o2 FROM node, cap)),
osp AS (SELECT *, rows > {PAGE_ROWS} AND up < {depth} AS split FROM (SELECT CAST(up AS BIGINT) AS up, octant >> CAST(3 * ({depth} - up) AS INTEGER) AS prefix, count(*) AS rows, min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, min(err) AS e0, max(err) AS e1 FROM oc, range({depth + 1}) AS u(up) GROUP BY ALL)),
oin AS (SELECT * FROM osp WHERE up = 0 OR (up - 1, prefix >> 3) IN (SELECT up, prefix FROM osp WHERE split)),
odr AS (SELECT CASE WHEN split THEN {depth} - up ELSE 0 END AS level, up * {layout.OCTANT} + prefix AS page_id, x0, x1, y0, y1, e0, e1 FROM oin),
opg AS (SELECT oc.node_id, l.up * {layout.OCTANT} + l.prefix AS page_id, oc.node_id % {layout.id_pages(nodes)} AS id_page FROM oc, range({depth + 1}) AS u(v) JOIN oin AS l ON NOT l.split AND l.up = u.v AND l.prefix = octant >> CAST(3 * ({depth} - u.v) AS INTEGER))"""


STAT = "sta AS (SELECT round(avg(err) FILTER (t > 0), 3) AS mean_err FROM node)"


def queries(rows: list[tuple[float, object, str, str]]) -> str:
    """CTE q (and param) out of (param, rectangle, e0, e1 in SQL over top_err, mean_err and e0)."""
    values = ", ".join(f"({i}, CAST({p!r} AS DOUBLE), CAST({r.x0!r} AS DOUBLE), CAST({r.x1!r} AS DOUBLE), CAST({r.y0!r} AS DOUBLE), CAST({r.y1!r} AS DOUBLE))" for i, (p, r, _, _) in enumerate(rows))
    case = lambda k: "CASE " + " ".join(f"WHEN qid <= {last} THEN {text}" for text, last in _runs([r[k] for r in rows])) + " END"
    return f"""q AS (SELECT *, CAST({case(3)} AS DOUBLE) AS e1, CAST(0 AS DOUBLE) AS dx, CAST(1 AS DOUBLE) AS dy FROM (SELECT v.*, CAST({case(2)} AS DOUBLE) AS e0, top_err, mean_err FROM (VALUES {values}) AS v(qid, param, x0, x1, y0, y1), cap, sta))"""


def _runs(texts: list[str]) -> list[tuple[str, int]]:
    """Equal neighbours as one, with the place of the last."""
    return [(t, i) for i, t in enumerate(texts) if i + 1 == len(texts) or texts[i + 1] != t]


def tilted_top(angle: float) -> str:
    """The far level of a plane at a share of the largest angle."""
    height = f"(top_err * CAST({LEVEL_UNIT!r} AS DOUBLE))"
    return f"least(top_err, e0 + top_err * ((y1 - y0) * tan(CAST({angle!r} AS DOUBLE) * atan2({height}, y1 - y0)) / {height}))"


def boxed(name: str, k: str) -> str:
    """CTE ``name``: qid, pages, rows_read, rounds of the link mesh by k strips, k in SQL over q."""
    lo, hi = "y0 + (i / k) * (y1 - y0)", "y0 + ((i + 1) / k) * (y1 - y0)"
    return f"""{name}_k AS (SELECT q.*, {k} AS k FROM q),
{name}_s AS (SELECT qid, x0, x1, y0, y1, e0, e1, dx, dy, {lo} AS by0, {hi} AS by1 FROM (SELECT *, unnest(range(k)) AS i FROM {name}_k)),
{name}_b AS (SELECT *, x0 AS bx0, x1 AS bx1, least({level_sql("x0", "by0")}, {level_sql("x0", "by1")}) AS be0, greatest({level_sql("x0", "by0")}, {level_sql("x0", "by1")}) AS be1 FROM {name}_s),
{name}_p AS (SELECT qid, count(*) AS pages FROM {name}_b AS b JOIN dr ON dr.x0 <= bx1 AND dr.x1 >= bx0 AND dr.y0 <= by1 AND dr.y1 >= by0 AND dr.e0 <= be1 AND dr.e1 >= be0 GROUP BY qid),
{name}_f AS (SELECT DISTINCT qid, n.node_id FROM {name}_b AS b JOIN node AS n ON n.x BETWEEN bx0 AND bx1 AND n.y BETWEEN by0 AND by1 AND e_low <= be1 AND (parent_id IS NULL OR e_high > LEAST(be0, {_UP}))),
{name} AS (SELECT p.qid, pages, COALESCE(r, 0) AS rows_read, 1 AS rounds FROM {name}_p AS p LEFT JOIN (SELECT qid, count(*) AS r FROM {name}_f GROUP BY qid) USING (qid))"""


def auto_k(side: int) -> tuple[str, str]:
    """CTE aut (qid, k), the planned number of strips: halved as long as the reduced test gains; and k in SQL."""
    test = f"(n * X + w) * (Y / k * (Z / k) / 2) - (X * hd + whd) > 0"  # noqa: F541
    cte = f"""dst AS (SELECT CAST(count(*) AS DOUBLE) AS n, sum(w) AS w, sum(h * d) AS hd, sum(w * h * d) AS whd FROM dr),
aut AS (SELECT qid, min(k) AS k FROM (SELECT qid, (x1 - x0) / {side} AS X, (y1 - y0) / {side} AS Y, (e1 - e0) / top_err AS Z FROM q), dst, (VALUES (1), (2), (4), (8), (16), (32), (64)) AS s(k) WHERE k = 64 OR NOT ({test}) GROUP BY qid)"""
    return cte, "(SELECT k FROM aut WHERE aut.qid = q.qid)"


def resolved() -> str:
    lo, hi = level_sql("GREATEST(p.x0, q.x0)", "GREATEST(p.y0, q.y0)"), level_sql("LEAST(p.x1, q.x1)", "LEAST(p.y1, q.y1)")
    qualified = lambda text: _qualify(text)
    return f"""rcd AS (SELECT qid, n.node_id FROM node AS n, q WHERE n.x BETWEEN x0 AND x1 AND n.y BETWEEN y0 AND y1 AND e_low <= {_OWN} AND (parent_id IS NULL OR e_high > {_UP})),
rpg AS (SELECT qid, page_id FROM rcd JOIN pn USING (node_id) UNION SELECT qid, page_id FROM dr AS p, q WHERE p.level = 0 AND p.x0 <= q.x1 AND p.x1 >= q.x0 AND p.y0 <= q.y1 AND p.y1 >= q.y0 AND p.e0 <= {qualified(hi)} AND p.e1 >= {qualified(lo)}),
rix AS (SELECT qid, count(*) AS pages FROM dr AS p, q WHERE p.level > 0 AND p.x0 <= q.x1 AND p.x1 >= q.x0 AND p.y0 <= q.y1 AND p.y1 >= q.y0 AND p.e0 <= q.e1 AND p.e1 >= q.e0 GROUP BY qid),
resolved AS (SELECT rix.qid, rix.pages + COALESCE(d, 0) AS pages, COALESCE(r, 0) AS rows_read, 1 AS rounds FROM rix LEFT JOIN (SELECT qid, count(*) AS d FROM rpg GROUP BY qid) USING (qid) LEFT JOIN (SELECT qid, count(*) AS r FROM rcd GROUP BY qid) USING (qid))"""


def _qualify(text: str) -> str:
    """The query's own columns in a level, where another table has columns of the same names."""
    import re

    return re.sub(r"(?<![.\w])(x0|x1|y0|y1|e0|e1|dx|dy)\b", r"q.\1", text)


def visited() -> str:
    """CTEs wlk, act, vis (what the walk fetches), box and rst (what the octree finds and misses)."""
    return f"""{o.walked()},
vis AS (SELECT w.qid, n.node_id, n.parent_id, w.round FROM wlk AS w JOIN node AS n USING (node_id) JOIN q ON q.qid = w.qid WHERE {_MEETS}),
bxx AS (SELECT qid, node_id FROM node AS n, q WHERE {inside_sql("n.x", "n.y")} AND n.err >= e0),
kid AS (SELECT DISTINCT b.qid, k.node_id FROM bxx AS b JOIN node AS k ON k.parent_id = b.node_id WHERE (b.qid, k.node_id) NOT IN (SELECT qid, node_id FROM bxx)),
rst AS (SELECT qid, node_id, 'child' AS part, 0 AS round FROM kid UNION ALL SELECT qid, node_id, 'walk', round FROM vis WHERE (qid, node_id) NOT IN (SELECT qid, node_id FROM bxx) AND (qid, node_id) NOT IN (SELECT qid, node_id FROM kid))"""


def tree_methods() -> str:
    by_id = lambda name, source: f"{name}_i AS (SELECT qid, CAST(sum(p) AS BIGINT) AS more, count(*) AS steps FROM (SELECT qid, round, count(DISTINCT page_id) + count(DISTINCT id_page) AS p FROM {source} JOIN opg USING (node_id) GROUP BY qid, round) GROUP BY qid)"
    return f"""{by_id("tree_walk", "vis")},
tree_walk AS (SELECT qid, more AS pages, r AS rows_read, steps AS rounds FROM tree_walk_i JOIN (SELECT qid, count(*) AS r FROM vis GROUP BY qid) USING (qid)),
{by_id("tree_quadtree", "rst")},
tree_quadtree_b AS (SELECT qid, count(*) AS pages FROM odr AS p, q, cap WHERE p.x0 <= q.x1 AND p.x1 >= q.x0 AND p.y0 <= q.y1 AND p.y1 >= q.y0 AND p.e0 <= cap.top_err AND p.e1 >= q.e0 GROUP BY qid),
tree_quadtree AS (SELECT b.qid, pages + COALESCE(more, 0) AS pages, COALESCE(r, 0) AS rows_read, 1 + COALESCE(steps, 0) AS rounds FROM tree_quadtree_b AS b LEFT JOIN tree_quadtree_i USING (qid) LEFT JOIN (SELECT qid, count(*) AS r FROM (SELECT qid, node_id FROM bxx UNION ALL SELECT qid, node_id FROM rst) GROUP BY qid) USING (qid))"""


def visibility(side: int, tile: int = TILE, view: int = VIEW, rays: int = 32) -> str:
    """CTE vsb: view_cell, tile, samples, seen over pts."""
    per = side // view
    angle = f"ray * CAST({2 * 3.141592653589793 / rays!r} AS DOUBLE)"
    return f"""vcl AS (SELECT CAST(i AS BIGINT) AS view_cell, (i % {view}) * {per} + {per // 2} AS vx, (i // {view}) * {per} + {per // 2} AS vy FROM range({view * view}) AS t(i)),
ray AS (SELECT *, CAST(round(vx + step * cos({angle})) AS INTEGER) AS gx, CAST(round(vy + step * sin({angle})) AS INTEGER) AS gy FROM vcl, range({rays}) AS r(ray), range(1, {side + 1}) AS s(step)),
slp AS (SELECT view_cell, ray, step, (p.gy // {tile}) * {side // tile} + p.gx // {tile} AS tile, (p.sz / p.n - e.sz / e.n) / step AS slope FROM ray JOIN pts AS p ON p.gx = ray.gx AND p.gy = ray.gy JOIN pts AS e ON e.gx = vx AND e.gy = vy),
vsb AS (SELECT view_cell, CAST(tile AS BIGINT) AS tile, count(*) AS samples, count(*) FILTER (before IS NULL OR slope >= before) AS seen FROM (SELECT *, max(slope) OVER (PARTITION BY view_cell, ray ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM slp) GROUP BY view_cell, tile)"""


def visible(side: int, tile: int = TILE, view: int = VIEW) -> str:
    """CTE visibility_tree: pages, rows_read, rounds of the visibility tree over vsb, node and q."""
    per, cells = side // view, side // tile
    levels = cells.bit_length() - 1
    tx, ty = f"((tile % {cells}) * {tile})", f"((tile // {cells}) * {tile})"
    rungs = ", ".join(f"({k}, CAST({s!r} AS DOUBLE))" for k, s in enumerate(LADDER))
    over = lambda c, up: f"((({c} // {cells}) >> {up}) * {cells} + (({c} % {cells}) >> {up}))"
    sizes = "\nUNION ALL ".join(
        f"SELECT {up} AS up, CAST(least({(cells >> up) - 1}, floor(y / {tile << up})) AS BIGINT) * {cells} + CAST(least({(cells >> up) - 1}, floor(x / {tile << up})) AS BIGINT) AS grp, rung, count(*) AS nodes FROM node JOIN ldr ON e_low <= level AND e_high > level WHERE rung >= {2 * up} GROUP BY ALL" for up in range(levels + 1)
    )
    depth, top = 1, -(-view * view // ENTRIES)
    while top > 1:
        depth, top = depth + 1, -(-top // ENTRIES)
    return f"""ldr AS (SELECT rung, top_err * share AS level FROM (VALUES {rungs}) AS v(rung, share), cap),
vws AS (SELECT qid, CAST(least({view - 1}, floor(y0 / {per})) * {view} + least({view - 1}, floor(x0 / {per})) AS BIGINT) AS view_cell FROM q),
met AS (SELECT q.qid, tile, least({len(LADDER) - 1}, COALESCE((SELECT max(rung) FROM ldr WHERE level <= {level_sql(tx, ty)}), 0) + CASE WHEN seen / samples < 0.25 THEN 2 ELSE 0 END) AS rung FROM vsb JOIN vws USING (view_cell) JOIN q USING (qid) WHERE seen > 0 AND {tx} <= x1 AND {tx} + {tile - 1} >= x0 AND {ty} <= y1 AND {ty} + {tile - 1} >= y0),
evy AS (SELECT qid, tile, rung, CAST(up AS INTEGER) AS up, {over("tile", "CAST(up AS INTEGER)")} AS grp FROM met, range({levels + 1}) AS u(up)),
lst AS (SELECT qid, up, grp, min(rung) AS rung FROM evy GROUP BY ALL),
cho AS (SELECT DISTINCT qid, c.up AS up, c.grp AS grp, c.rung AS rung FROM (SELECT qid, tile, max({{'up': up, 'grp': grp, 'rung': l.rung}}) AS c FROM evy JOIN lst AS l USING (qid, up, grp) WHERE l.rung >= 2 * up GROUP BY qid, tile)),
siz AS ({sizes}),
cop AS (SELECT cho.qid, cho.up, cho.grp, COALESCE(nodes, 0) AS nodes FROM cho LEFT JOIN siz USING (up, grp, rung)),
inn AS (SELECT qid, count(*) AS inner_pages FROM (SELECT DISTINCT qid, h.high, {over("grp", "CAST(h.high - up AS INTEGER)")} AS g FROM cho, range(1, {levels + 1}) AS h(high) WHERE h.high > up) GROUP BY qid),
sto AS (SELECT view_cell, CAST(ceil(count(*) FILTER (seen > 0) / {ENTRIES}) AS BIGINT) + {depth} AS vis_pages FROM vsb GROUP BY view_cell),
visibility_tree AS (SELECT vws.qid, CAST(vis_pages + COALESCE(inner_pages, 0) + COALESCE(d, 0) AS BIGINT) AS pages, COALESCE(r, 0) AS rows_read, 2 AS rounds FROM vws JOIN sto USING (view_cell) LEFT JOIN inn USING (qid) LEFT JOIN (SELECT qid, sum(ceil(nodes / {PAGE_ROWS})) AS d, sum(nodes) AS r FROM cop GROUP BY qid) USING (qid))"""


def compared(name: str, side: int, rows: list[tuple[float, object, str, str]], flat: bool) -> str:
    """The whole experiment: means of pages, rows and rounds by parameter value and method."""
    aut, k = auto_k(side)
    parts = [boxed("link_mesh" if flat else "one_box", "1")]
    methods = ["link_mesh" if flat else "one_box", "tree_walk", "tree_quadtree", "visibility_tree"]
    if not flat:
        parts += [boxed("staircase_2", "2"), aut, boxed("staircase_auto", k), resolved()]
        methods += ["staircase_2", "staircase_auto", "resolved"]
    every = " UNION ALL ".join(f"SELECT '{m}' AS method, qid, pages, rows_read, rounds FROM {m}" for m in methods)
    return o.sql(
        o.tree(name, side), STAT, directory(side, bits_of(side)), octree(side), visibility(side), queries(rows), visited(), *parts, tree_methods(), visible(side), "num AS (SELECT param, count(*) AS n FROM q GROUP BY param)",
        select=f"SELECT param, method, CAST(sum(pages) AS BIGINT) / n AS pages, CAST(sum(rows_read) AS BIGINT) / n AS rows_read, CAST(sum(rounds) AS BIGINT) / n AS rounds FROM ({every}) JOIN q USING (qid) JOIN num USING (param) GROUP BY param, method, n",
    )


def experiment(kind: str, side: int, share: float, shares: tuple[float, ...], n: int = 20) -> list[tuple[float, object, str, str]]:
    """Rows for ``queries`` of W1 (roi_flat) to W5 (angle_tilted)."""
    part = lambda v: f"top_err * CAST({v!r} AS DOUBLE)"
    if kind == "roi_flat":
        return [(s, r, "mean_err", "e0") for s in shares for r in places(side, s, n)]
    if kind == "roi_tilted":
        return [(s, r, "mean_err", tilted_top(0.5)) for s in shares for r in places(side, s, n)]
    if kind == "lod_flat":
        return [(v, r, part(v), "e0") for v in shares for r in places(side, share, n)]
    if kind == "quantile_flat":
        return [(v, r, f"(SELECT quantile_disc(err, {v!r}) FROM node WHERE t > 0)", "e0") for v in shares for r in places(side, share, n)]
    if kind == "emin_tilted":
        return [(v, r, part(v), tilted_top(0.5)) for v in shares for r in places(side, share, n)]
    return [(a, r, part(0.01), tilted_top(a)) for a in shares for r in places(side, share, n)]
