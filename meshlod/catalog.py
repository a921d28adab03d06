"""The mesh queries that the driver runs, each with its DuckDB twin where SQL can say it.

A mesh is built once for a session, table folder and side, and kept as Parquet in the shared folder.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracle as o
from . import oracle_bench as ob
from .config import materialize
from .functions import lod, quadric
from .functions.lod import FlatQuery, Rect, TiltedQuery, level_sql, query_table
from .operators import baselines, collapse, faces, flat, labels, links, normalize, refine, tilted, triangulate
from .plans import costmodel, layout, metrics, workloads
from .sources import surfaces

SIDE = 32
SMALL = 16
_KEPT: dict[tuple, DataFrame] = {}

# Fixed levels and rectangles, in cents and cells, for queries whose twins need literals.
E_FLAT = 500_000.0
ROI = Rect(5.0, 20.0, 7.0, 24.0)
ALL = Rect(0.0, 31.0, 0.0, 31.0)
TILT = TiltedQuery(ALL, 100_000.0, 900_000.0)
TILT_ROI = TiltedQuery(ROI, 100_000.0, 900_000.0)
FLATS = [FlatQuery(Rect(2.0 * k, 2.0 * k + 9.0, 1.0 * k, 1.0 * k + 12.0), 100_000.0 * (k + 1)) for k in range(8)]

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def keep(spark: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
    full = (spark.sparkContext.applicationId, *key)
    if full not in _KEPT:
        _KEPT[full] = materialize(make(), str(key[0]))
    return _KEPT[full]


def points(spark, sf_dir, side: int = SIDE, name: str = "grid_line") -> DataFrame:
    return keep(spark, ("points", sf_dir, name, side), lambda: surfaces.grid(spark, sf_dir, name, side))


def mesh(spark, sf_dir, side: int = SIDE, name: str = "grid_line") -> DataFrame:
    return keep(spark, ("mesh", sf_dir, name, side), lambda: collapse.schedule(points(spark, sf_dir, side, name), side))


def mesh_links(spark, sf_dir, side: int = SIDE, name: str = "grid_line", ties: bool = False) -> DataFrame:
    return keep(spark, ("links-ties" if ties else "links", sf_dir, name, side), lambda: links.similar(mesh(spark, sf_dir, side, name), triangulate.grid_edges(points(spark, sf_dir, side, name)), ties))


def listed(spark, sf_dir, side: int = SIDE) -> DataFrame:
    return keep(spark, ("listed", sf_dir, side), lambda: links.lists(mesh(spark, sf_dir, side), mesh_links(spark, sf_dir, side)))


def bench_of(m: DataFrame, side: int) -> workloads.Bench:
    top, mean = m.agg(F.max("err"), F.round(F.avg(F.when(F.col("left_id").isNotNull(), F.col("err"))), 3)).first()
    return workloads.Bench(m, side, top, mean)


_BENCHES: dict[tuple, workloads.Bench] = {}


def bench(spark, sf_dir, side: int = SIDE, name: str = "grid_line") -> workloads.Bench:
    full = (spark.sparkContext.applicationId, sf_dir, name, side)
    if full not in _BENCHES:
        _BENCHES[full] = bench_of(mesh(spark, sf_dir, side, name), side)
    return _BENCHES[full]


LINE = o.tree("grid_line", SIDE)
LINKED = f"{LINE},\n{o.links()}"
TIED = f"{LINE},\n{o.links(True)}"
Q_ALL = o.query_values([lod.as_row(TILT)])
Q_ROI = o.query_values([lod.as_row(TILT_ROI)])


# --- surfaces and finest meshes ---------------------------------------------------------------------


def _surface(name: str, side: int) -> None:
    query(f"surface_{name}", o.sql(o.surface(name, side), select="SELECT node_id, gx, gy, sz / n AS z, CAST(gx AS BIGINT) * n AS sx, CAST(gy AS BIGINT) * n AS sy, sz, n, imputed FROM pts"))(
        lambda spark, sf_dir: surfaces.grid(spark, sf_dir, name, side).select("node_id", "gx", "gy", "z", "sx", "sy", "sz", "n", "imputed")
    )


for _name, _side in (("grid_line", SIDE), ("grid_event", SIDE), ("grid_order", SIDE), ("part_sheet", SMALL)):
    _surface(_name, _side)


def _scattered(name: str, side: int) -> str:
    return o.sql(o.cells(name, side), select=f"SELECT CAST(gy AS BIGINT) * {o.ROW} + gx AS node_id, arg_min(px, pid) AS sx, arg_min(py, pid) AS sy, arg_min(pz, pid) AS sz FROM cel GROUP BY gx, gy")


@query("surface_scatter_order", _scattered("scatter_order", SIDE))
def _(spark, sf_dir):
    return surfaces.scatter(spark, sf_dir, "scatter_order", SIDE).select("node_id", "sx", "sy", "sz")


@query("surface_scatter_emb", _scattered("scatter_emb", SMALL))
def _(spark, sf_dir):
    return surfaces.scatter(spark, sf_dir, "scatter_emb", SMALL).select("node_id", "sx", "sy", "sz")


@query("surface_versions", o.sql(o.cells("grid_event", 8), "st AS (SELECT min(px) AS t0 FROM raw)", select="SELECT CAST((px - t0) // 604800000000 AS INTEGER) AS version, gx, gy, CAST(sum(pz) AS BIGINT) AS sz, count(*) AS n FROM cel, st GROUP BY ALL"))
def _(spark, sf_dir):
    return surfaces.versions(spark, sf_dir, 8, 7)


@query("mesh_edges", o.sql(o.surface("grid_line", SIDE), o.edges(), select="SELECT a, b FROM edge"))
def _(spark, sf_dir):
    return triangulate.grid_edges(points(spark, sf_dir))


@query(
    "mesh_faces",
    o.sql(o.surface("grid_line", SIDE), select=f"SELECT p.node_id AS a, p.node_id + d AS b, p.node_id + {o.ROW + 1} AS c FROM pts AS p, (VALUES (CAST(1 AS BIGINT)), (CAST({o.ROW} AS BIGINT))) AS v(d) WHERE gx < {SIDE - 1} AND gy < {SIDE - 1}"),
)
def _(spark, sf_dir):
    return triangulate.grid_faces(points(spark, sf_dir))


@query("scatter_faces_area", o.sql(o.cells("scatter_order", SIDE), select=f"SELECT (SELECT count(*) FROM (SELECT DISTINCT gx, gy FROM cel)) AS points, 2 * (SELECT count(*) FROM (SELECT DISTINCT gx, gy FROM cel) a JOIN (SELECT DISTINCT gx, gy FROM cel) b ON b.gx = a.gx + 1 AND b.gy = a.gy JOIN (SELECT DISTINCT gx, gy FROM cel) c ON c.gx = a.gx AND c.gy = a.gy + 1 JOIN (SELECT DISTINCT gx, gy FROM cel) d ON d.gx = a.gx + 1 AND d.gy = a.gy + 1) AS faces"))
def _(spark, sf_dir):
    p = surfaces.scatter(spark, sf_dir, "scatter_order", SIDE)
    return p.agg(F.count("*").alias("points")).crossJoin(triangulate.scatter_faces(p).agg(F.count("*").alias("faces")))


# --- the tree ----------------------------------------------------------------------------------------


@query("tree_nodes", o.sql(LINE, select="SELECT node_id, parent_id, x, y, z, raw_err, leaf_count, n, sz FROM node"))
def _(spark, sf_dir):
    return mesh(spark, sf_dir).select("node_id", "parent_id", "x", "y", "z", "raw_err", "leaf_count", "n", "sz")


_ODD = "t % 2 = 1"
_FAR = f"CASE WHEN (c * (1 + t % 2) + 1) < ({SIDE} >> (t // 2)) AND (r * (2 - t % 2) + 1) < ({SIDE} >> ((t - 1) // 2)) THEN CAST(t - 1 AS BIGINT) * {o.LEVEL} + CAST(r * (2 - t % 2) + 1 AS BIGINT) * {o.ROW} + c * (1 + t % 2) + 1 END"
_BEFORE = f"CASE WHEN {_ODD} THEN CASE WHEN r > 0 THEN CAST(t - 1 AS BIGINT) * {o.LEVEL} + CAST(r - 1 AS BIGINT) * {o.ROW} + c * 2 END ELSE CASE WHEN c > 0 THEN CAST(t - 1 AS BIGINT) * {o.LEVEL} + CAST(r * 2 AS BIGINT) * {o.ROW} + c - 1 END END"


@query("tree_wings", o.sql(LINE, select=f"SELECT node_id, CASE WHEN {_ODD} THEN {_FAR} ELSE {_BEFORE} END AS wing_left, CASE WHEN {_ODD} THEN {_BEFORE} ELSE {_FAR} END AS wing_right FROM node WHERE t > 0"))
def _(spark, sf_dir):
    return mesh(spark, sf_dir).where("left_id IS NOT NULL").select("node_id", "wing_left", "wing_right")


@query("tree_footprint", o.sql(LINE, select="SELECT node_id, CAST(gx0 AS DOUBLE) AS fx0, CAST(gx1 AS DOUBLE) AS fx1, CAST(gy0 AS DOUBLE) AS fy0, CAST(gy1 AS DOUBLE) AS fy1 FROM node"))
def _(spark, sf_dir):
    return labels.footprints(mesh(spark, sf_dir)).select("node_id", "fx0", "fx1", "fy0", "fy1")


@query("tree_labels", o.sql(LINE, select="SELECT node_id, enter, leave FROM node"))
def _(spark, sf_dir):
    return mesh(spark, sf_dir).select("node_id", "enter", "leave")


@query("tree_labels_walked", o.sql(o.tree("grid_line", SMALL), select="SELECT node_id, enter, leave FROM node"))
def _(spark, sf_dir):
    return labels.nesting(mesh(spark, sf_dir, SMALL)).select("node_id", "enter", "leave")


@query("tree_depth", o.sql(LINE, select=f"SELECT CAST({2 * 5} - t AS INTEGER) AS depth, count(*) AS nodes FROM node GROUP BY ALL"))
def _(spark, sf_dir):
    return mesh(spark, sf_dir).groupBy("depth").agg(F.count("*").alias("nodes"))


@query("lod_normalised", o.sql(LINE, select="SELECT node_id, raw_err, err, raw_err < err AS raised FROM node"))
def _(spark, sf_dir):
    m = mesh(spark, sf_dir)
    return normalize.monotone(m).select("node_id", "raw_err", "err", (F.col("raw_err") < F.col("err")).alias("raised"))


@query("lod_interval", o.sql(LINE, select="SELECT node_id, e_low, least(e_high, 1e15) AS e_high, e_low = e_high AS empty FROM node"))
def _(spark, sf_dir):
    return normalize.intervals(mesh(spark, sf_dir)).select("node_id", "e_low", F.least("e_high", F.lit(1e15)).alias("e_high"), (F.col("e_low") == F.col("e_high")).alias("empty"))


@query("lod_histogram", o.sql(LINE, select="SELECT CAST(floor(e_low / 100000) AS BIGINT) AS band, count(*) AS nodes, CAST(sum(leaf_count) AS BIGINT) AS leaves FROM node GROUP BY ALL"))
def _(spark, sf_dir):
    return mesh(spark, sf_dir).groupBy(F.floor(F.col("e_low") / 100_000).alias("band")).agg(F.count("*").alias("nodes"), F.sum("leaf_count").alias("leaves"))


# --- links -------------------------------------------------------------------------------------------


@query("links_similar", o.sql(LINKED, select="SELECT a, b, lo, least(hi, 1e15) AS hi FROM link"))
def _(spark, sf_dir):
    return mesh_links(spark, sf_dir).select("a", "b", "lo", F.least("hi", F.lit(1e15)).alias("hi"))


@query("links_lists", o.sql(LINKED, "two AS (SELECT a AS node_id, b AS other FROM link UNION ALL SELECT b, a FROM link)", select="SELECT node.node_id, CAST(count(other) AS BIGINT) AS len, CAST(COALESCE(sum(other % 1000003), 0) AS BIGINT) AS digest FROM node LEFT JOIN two USING (node_id) GROUP BY ALL"))
def _(spark, sf_dir):
    digest = F.aggregate("links", F.lit(0).cast("long"), lambda acc, x: acc + x % 1000003)
    return listed(spark, sf_dir).select("node_id", F.size("links").cast("long").alias("len"), digest.alias("digest"))


_LEN = "SELECT CAST(count(*) AS BIGINT) AS nodes, CAST(sum(len) AS BIGINT) AS entries, CAST(max(len) AS BIGINT) AS longest FROM (SELECT n, count(*) AS len FROM (SELECT a AS n FROM {0} UNION ALL SELECT b FROM {0}) GROUP BY n)"


@query("links_list_length", o.sql(LINKED, select=_LEN.format("link")))
def _(spark, sf_dir):
    return links.lengths(mesh_links(spark, sf_dir))


@query("links_all_levels", o.sql(f"{o.tree('grid_line', SMALL)},\n{o.links()}", select="SELECT a, b FROM pair"))
def _(spark, sf_dir):
    m = mesh(spark, sf_dir, SMALL)
    return links.all_levels(m, triangulate.grid_edges(points(spark, sf_dir, SMALL)))


@query("links_length_compare", " UNION ALL ".join("SELECT * FROM (" + o.sql(f"{o.tree('grid_line', s)},\n{o.links()}", select=f"SELECT CAST({s} AS INTEGER) AS side, (SELECT count(*) FROM link) AS similar, (SELECT count(*) FROM pair) AS every") + ")" for s in (8, 16)))
def _(spark, sf_dir):
    """Same-level lists stay of one length as the mesh grows; all-level lists grow."""
    out = []
    for side in (8, SMALL):
        m, e = mesh(spark, sf_dir, side), triangulate.grid_edges(points(spark, sf_dir, side))
        a, b = mesh_links(spark, sf_dir, side).agg(F.count("*").alias("similar")), links.all_levels(m, e).agg(F.count("*").alias("every"))
        out.append(a.crossJoin(b).select(F.lit(side).alias("side"), "similar", "every"))
    return reduce(DataFrame.union, out)


# --- flat cuts ---------------------------------------------------------------------------------------

_IN = f"x BETWEEN {ROI.x0} AND {ROI.x1} AND y BETWEEN {ROI.y0} AND {ROI.y1}"
_CUT = f"cut AS (SELECT * FROM node WHERE e_low <= {E_FLAT} AND e_high > {E_FLAT} AND {_IN})"
_CUT_EDGES = f"SELECT a, b FROM link WHERE lo <= {E_FLAT} AND hi > {E_FLAT} AND a IN (SELECT node_id FROM cut) AND b IN (SELECT node_id FROM cut)"
Q_FLAT = FlatQuery(ROI, E_FLAT)


@query("flat_cut", o.sql(LINE, _CUT, select="SELECT node_id, x, y, z, e_low, least(e_high, 1e15) AS e_high FROM cut"))
def _(spark, sf_dir):
    return flat.cut(mesh(spark, sf_dir), Q_FLAT).select("node_id", "x", "y", "z", "e_low", F.least("e_high", F.lit(1e15)).alias("e_high"))


@query("flat_cut_edges", o.sql(LINKED, _CUT, select=_CUT_EDGES))
def _(spark, sf_dir):
    return flat.edges(flat.cut(listed(spark, sf_dir), Q_FLAT))


@query("flat_cut_edges_twin", o.sql(LINKED, _CUT, select=_CUT_EDGES))
def _(spark, sf_dir):
    return flat.edges_of_links(mesh_links(spark, sf_dir), flat.cut(mesh(spark, sf_dir), Q_FLAT), E_FLAT)


_WHOLE = f"rep AS (SELECT l.node_id AS leaf, a.node_id AS rep FROM node AS l JOIN node AS a ON l.t = 0 AND l.enter BETWEEN a.enter AND a.leave AND a.e_low <= {E_FLAT} AND a.e_high > {E_FLAT})"


@query("flat_edges_relabelled", o.sql(LINKED, select=f"SELECT a, b FROM link WHERE lo <= {E_FLAT} AND hi > {E_FLAT}"))
def _(spark, sf_dir):
    """The whole cut's edges from the finest edges, relabelled: must equal those of the links."""
    m = mesh(spark, sf_dir)
    active = flat.whole(m, E_FLAT).withColumn("qid", F.lit(0))
    label = m.select("node_id", "enter")
    e = triangulate.grid_edges(points(spark, sf_dir)).join(label.toDF("a", "a_enter"), "a").join(label.toDF("b", "b_enter"), "b")
    return refine.edges(e.select(F.lit(0).alias("qid"), "a_enter", "b_enter"), active).select("a", "b")


_FACE = f"tri AS (SELECT p.node_id AS a, p.node_id + d AS b, p.node_id + {o.ROW + 1} AS c FROM pts AS p, (VALUES (CAST(1 AS BIGINT)), (CAST({o.ROW} AS BIGINT))) AS v(d) WHERE gx < {SIDE - 1} AND gy < {SIDE - 1})"


_CUT_FACES = o.sql(LINE, _FACE, _WHOLE, select="SELECT DISTINCT s[1] AS a, s[2] AS b, s[3] AS c FROM (SELECT list_sort([ra.rep, rb.rep, rc.rep]) AS s FROM tri JOIN rep AS ra ON ra.leaf = tri.a JOIN rep AS rb ON rb.leaf = tri.b JOIN rep AS rc ON rc.leaf = tri.c) WHERE s[1] <> s[2] AND s[2] <> s[3]")


@query("flat_cut_faces", _CUT_FACES)
def _(spark, sf_dir):
    m = mesh(spark, sf_dir)
    active = flat.whole(m, E_FLAT).withColumn("qid", F.lit(0))
    rep = refine.representatives(m.where("left_id IS NULL").select(F.lit(0).alias("qid"), "enter"), active)
    where = m.where("left_id IS NULL").join(rep, "enter").select(F.col("node_id").alias("leaf"), "rep")
    return faces.from_finest(triangulate.grid_faces(points(spark, sf_dir)), where)


@query("flat_faces_triple", o.sql(LINKED, f"e AS (SELECT a, b FROM link WHERE lo <= {E_FLAT} AND hi > {E_FLAT})", select="SELECT p.a, p.b, q.b AS c FROM e AS p JOIN e AS q ON q.a = p.b JOIN e AS s ON s.a = p.a AND s.b = q.b"))
def _(spark, sf_dir):
    e = mesh_links(spark, sf_dir).where((F.col("lo") <= E_FLAT) & (F.col("hi") > E_FLAT)).select("a", "b")
    return faces.by_triple(e)


@query("flat_faces_angle", _CUT_FACES)
def _(spark, sf_dir):
    m = flat.whole(mesh(spark, sf_dir), E_FLAT)
    return faces.by_angle(m, flat.edges_of_links(mesh_links(spark, sf_dir), m, E_FLAT))


@query("flat_cut_many", o.sql(LINE, o.query_values([lod.as_row(q, i) for i, q in enumerate(FLATS)]), select="SELECT qid, node_id, x, y, z FROM node, q WHERE e_low <= e0 AND e_high > e0 AND x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"))
def _(spark, sf_dir):
    return flat.cut_many(mesh(spark, sf_dir), query_table(spark, FLATS)).select("qid", "node_id", "x", "y", "z")


_COVER = "SELECT CAST({0} * {0} AS BIGINT) AS leaves, CAST(sum(n) AS BIGINT) AS n, CAST(sum(sz) AS BIGINT) AS sz FROM pts"


def _cover(m: DataFrame, e: float) -> DataFrame:
    return flat.whole(m, e).agg(F.sum("leaf_count").alias("leaves"), F.sum("n").alias("n"), F.sum("sz").alias("sz"))


@query("flat_cover", o.sql(o.surface("grid_line", SIDE), select=_COVER.format(SIDE)))
def _(spark, sf_dir):
    """Every cut stands for every leaf once and keeps the sums of the raw rows."""
    return _cover(mesh(spark, sf_dir), E_FLAT)


#: Builders with errors and placements, as registered: name, builder, options.
BUILT = {
    "greedy": ("greedy", {}),
    "greedy_height": ("greedy", {"error": "height_gap"}),
    "greedy_vertical": ("greedy", {"error": "vertical", "require_manifold": True}),
    "greedy_quadric": ("greedy", {"error": "quadric", "placement": "optimum"}),
    "greedy_keep": ("greedy", {"placement": "keep"}),
    "greedy_midpoint": ("greedy", {"placement": "midpoint"}),
    "groups": ("groups", {}),
    "groups_vertical": ("groups", {"error": "vertical"}),
    "groups_quadric": ("groups", {"error": "quadric", "placement": "optimum"}),
    "rounds": ("rounds", {}),
    "tiled": ("tiled", {"tile_side": 4}),
    "tiled_quadric": ("tiled", {"tile_side": 4, "error": "quadric"}),
}


def _built(spark, sf_dir, how: str, side: int, name: str = "grid_line") -> DataFrame:
    def make() -> DataFrame:
        p = points(spark, sf_dir, side, name)
        builder, options = BUILT[how]
        if options.get("error") == "quadric" or options.get("placement") == "optimum":
            options = options | {"quadrics": materialize(quadric.initial(p, triangulate.grid_faces(p)), "forms")}
        return collapse.finish(materialize(getattr(collapse, builder)(p, triangulate.grid_edges(p), **options), how))

    return keep(spark, (f"built-{how}", sf_dir, name, side), make)


def _builder(how: str, side: int) -> None:
    query(f"{how}_cover", o.sql(o.surface("grid_line", side), select=_COVER.format(side)))(lambda spark, sf_dir: _cover(_built(spark, sf_dir, how, side), 200_000.0))


for _how in BUILT:
    _builder(_how, SMALL)


def _greedy_links(spark, sf_dir, how: str, side: int, ties: bool = False) -> DataFrame:
    make = lambda: links.similar(_built(spark, sf_dir, how, side), triangulate.grid_edges(points(spark, sf_dir, side)), ties, unroll=8)
    return keep(spark, (f"links-{how}", sf_dir, side, ties), make)


GREEDY = o.greedy("grid_line", SMALL)
E_GREEDY, ROI_SMALL = 120_000.0, Rect(2.0, 11.0, 3.0, 14.0)
_SMALL_CUT = f"cut AS (SELECT * FROM node WHERE e_low <= {E_GREEDY} AND e_high > {E_GREEDY} AND x BETWEEN {ROI_SMALL.x0} AND {ROI_SMALL.x1} AND y BETWEEN {ROI_SMALL.y0} AND {ROI_SMALL.y1})"
TILT_SMALL = TiltedQuery(Rect(0.0, 15.0, 0.0, 15.0), 20_000.0, 400_000.0)


def _greedy_nodes(how: str, error: str) -> None:
    @query(f"{how}_nodes", o.sql(o.greedy("grid_line", SMALL, error), select="SELECT node_id, parent_id, left_id, right_id, wing_left, wing_right, raw_err, err, leaf_count, sz, n FROM node"))
    def _(spark, sf_dir):
        """The least-error tree, node by node, against the merges replayed one at a time in SQL."""
        return _built(spark, sf_dir, how, SMALL).select("node_id", "parent_id", "left_id", "right_id", "wing_left", "wing_right", "raw_err", "err", "leaf_count", "sz", "n")


_greedy_nodes("greedy", "weighted_gap")
_greedy_nodes("greedy_height", "height_gap")


@query("greedy_labels", o.sql(GREEDY, select="SELECT node_id, enter, leave, gx0 AS fx0, gx1 AS fx1, gy0 AS fy0, gy1 AS fy1 FROM node"))
def _(spark, sf_dir):
    return _built(spark, sf_dir, "greedy", SMALL).select("node_id", "enter", "leave", "fx0", "fx1", "fy0", "fy1")


@query("greedy_links", o.sql(GREEDY, o._links(), select="SELECT a, b, lo, least(hi, 1e15) AS hi FROM link"))
def _(spark, sf_dir):
    return _greedy_links(spark, sf_dir, "greedy", SMALL).select("a", "b", "lo", F.least("hi", F.lit(1e15)).alias("hi"))


@query("greedy_flat_cut", o.sql(GREEDY, _SMALL_CUT, select="SELECT node_id, x, y, z FROM cut"))
def _(spark, sf_dir):
    return flat.cut(_built(spark, sf_dir, "greedy", SMALL), FlatQuery(ROI_SMALL, E_GREEDY)).select("node_id", "x", "y", "z")


@query("greedy_flat_edges", o.sql(GREEDY, o._links(), _SMALL_CUT, select=f"SELECT a, b FROM link WHERE lo <= {E_GREEDY} AND hi > {E_GREEDY} AND a IN (SELECT node_id FROM cut) AND b IN (SELECT node_id FROM cut)"))
def _(spark, sf_dir):
    cut = flat.cut(_built(spark, sf_dir, "greedy", SMALL), FlatQuery(ROI_SMALL, E_GREEDY))
    return flat.edges(links.lists(cut, _greedy_links(spark, sf_dir, "greedy", SMALL)))


_SMALL_ACT = o.sql(GREEDY, o.query_values([lod.as_row(TILT_SMALL)]), o.walked(), select="SELECT qid, node_id FROM act")


@query("greedy_tilted_cut", _SMALL_ACT)
def _(spark, sf_dir):
    return tilted.resolved(_built(spark, sf_dir, "greedy", SMALL), query_table(spark, [TILT_SMALL])).select("qid", "node_id")


@query("greedy_tilted_stair", _SMALL_ACT)
def _(spark, sf_dir):
    return tilted.staircase(_built(spark, sf_dir, "greedy", SMALL), [TILT_SMALL], 2).select("qid", "node_id")


@query("greedy_list_length", o.sql(GREEDY, o._links(), select="SELECT (SELECT avg(len) FROM (SELECT n, count(*) AS len FROM (SELECT a AS n FROM link UNION ALL SELECT b FROM link) GROUP BY n)) AS same_level, (SELECT avg(len) FROM (SELECT n, count(*) AS len FROM (SELECT a AS n FROM pair UNION ALL SELECT b FROM pair) GROUP BY n)) AS all_levels"))
def _(spark, sf_dir):
    """Mean list lengths of the least-error tree: same-level about a dozen, all-level many times that."""
    m = _built(spark, sf_dir, "greedy", SMALL)
    e = triangulate.grid_edges(points(spark, sf_dir, SMALL))
    a = links.lengths(_greedy_links(spark, sf_dir, "greedy", SMALL)).select((F.col("entries") / F.col("nodes")).alias("same_level"))
    b = links.lengths(links.all_levels(m, e)).select((F.col("entries") / F.col("nodes")).alias("all_levels"))
    return a.crossJoin(b)


@query("builder_shapes")
def _(spark, sf_dir):
    """Nodes, roots, depth, wings, raised levels and mean error of every registered builder's tree."""
    out = []
    for how in BUILT:
        m = _built(spark, sf_dir, how, SMALL)
        out.append(m.agg(F.count("*").alias("nodes"), F.count_if(F.col("parent_id").isNull()).alias("roots"), F.max("depth").alias("depth"), (F.count("wing_left") + F.count("wing_right")).alias("wings"), F.count_if(F.expr("raw_err < err")).alias("raised"), F.avg("err").alias("mean_err")).select(F.lit(how).alias("builder"), "*"))
    return reduce(DataFrame.union, out)


@query(
    "mesh_versions",
    " UNION ALL ".join(f"SELECT {v} AS version, * FROM (" + o.sql(o.tree("grid_event", 8, f"(px - bx0) // 604800000000 = {v}"), select="SELECT node_id, parent_id, x, y, z, err, least(e_high, 1e15) AS e_high, enter, leave FROM node WHERE (SELECT count(*) FROM pts WHERE NOT imputed) > 0") + ")" for v in range(5)),
)
def _(spark, sf_dir):
    """A mesh for each week of capture, all in one plan with the version beside the node."""
    p = surfaces.fill_versions(surfaces.versions(spark, sf_dir, 8, 7), 8)
    m = collapse.schedule(p, 8, by=("version",))
    return m.select("version", "node_id", "parent_id", "x", "y", "z", "err", F.least("e_high", F.lit(1e15)).alias("e_high"), "enter", "leave")


# --- tilted cuts -------------------------------------------------------------------------------------

_LVL = level_sql("n.x", "n.y")
_UP = level_sql("n.px", "n.py")


@query("tilted_plane_fetch", o.sql(LINE, Q_ROI, select=f"SELECT qid, n.node_id FROM node AS n, q WHERE n.x BETWEEN x0 AND x1 AND n.y BETWEEN y0 AND y1 AND e_low <= {_LVL} AND e_high > {_LVL}"))
def _(spark, sf_dir):
    return tilted.plane_only(mesh(spark, sf_dir), query_table(spark, [TILT_ROI])).select("qid", "node_id")


def _boxes_sql(q: TiltedQuery, k: int) -> str:
    rows = ", ".join("(" + ", ".join(f"CAST({float(v)!r} AS DOUBLE)" for v in b) + ")" for b in tilted.strips(q, k))
    return f"bx(bx0, bx1, by0, by1, be0, be1) AS (VALUES {rows})"


def _fetch_sql(q: TiltedQuery, qsql: str, k: int) -> str:
    return o.sql(LINE, qsql, _boxes_sql(q, k), select=f"SELECT DISTINCT qid, n.node_id FROM node AS n, q, bx WHERE n.x BETWEEN bx0 AND bx1 AND n.y BETWEEN by0 AND by1 AND e_low <= be1 AND (parent_id IS NULL OR e_high > LEAST(be0, {_UP}))")


@query("tilted_one_box_fetch", _fetch_sql(TILT_ROI, Q_ROI, 1))
def _(spark, sf_dir):
    return tilted.staircase_fetch(mesh(spark, sf_dir), [TILT_ROI], 1)[0].select("qid", "node_id")


@query("tilted_stair2_fetch", _fetch_sql(TILT_ROI, Q_ROI, 2))
def _(spark, sf_dir):
    return tilted.staircase_fetch(mesh(spark, sf_dir), [TILT_ROI], 2)[0].select("qid", "node_id")


@query("tilted_stair8_fetch", _fetch_sql(TILT, Q_ALL, 8))
def _(spark, sf_dir):
    return tilted.staircase_fetch(mesh(spark, sf_dir), [TILT], 8)[0].select("qid", "node_id")


_ACT = o.sql(LINE, Q_ALL, o.walked(), select="SELECT qid, node_id, x, y, z FROM act")
_ACT_IDS = o.sql(LINE, Q_ALL, o.walked(), select="SELECT qid, node_id FROM act")
# Edges of the exact cut: finest edges between the leaves' active nodes.
_ACT_EDGES = o.sql(
    LINE, o.edges(), Q_ALL, o.walked(), "rp AS (SELECT l.node_id AS leaf, act.node_id AS rep FROM node AS l JOIN act ON l.t = 0 AND l.enter BETWEEN act.enter AND act.leave)",
    select="SELECT DISTINCT 0 AS qid, least(p.rep, q2.rep) AS a, greatest(p.rep, q2.rep) AS b FROM edge JOIN rp AS p ON p.leaf = edge.a JOIN rp AS q2 ON q2.leaf = edge.b WHERE p.rep <> q2.rep",
)


@query("tilted_one_box_cut", _ACT)
def _(spark, sf_dir):
    return tilted.one_box(mesh(spark, sf_dir), [TILT]).select("qid", "node_id", "x", "y", "z")


@query("tilted_one_box_edges", _ACT_EDGES)
def _(spark, sf_dir):
    return tilted.cut_edges(mesh(spark, sf_dir), mesh_links(spark, sf_dir, ties=True), [TILT], 1)


@query("tilted_stair2_cut", _ACT)
def _(spark, sf_dir):
    return tilted.staircase(mesh(spark, sf_dir), [TILT], 2).select("qid", "node_id", "x", "y", "z")


@query("tilted_stair2_edges", _ACT_EDGES)
def _(spark, sf_dir):
    return tilted.cut_edges(mesh(spark, sf_dir), mesh_links(spark, sf_dir, ties=True), [TILT], 2)


STRIPS = (1, 2, 4, 8)


def tile_queries(spark, sf_dir, dx: float = 0.0) -> DataFrame:
    """A tilted query for each tile of 4 x 4 cells, straight from the table: the rectangle of the cells that have rows,
    levels from full detail up to the tile's relief, which no error by height in it exceeds."""
    cells = surfaces.with_cells(surfaces.raw_points(spark, sf_dir, "grid_line"), SIDE)
    tile = F.expr(f"gy DIV 4 * {SIDE // 4} + gx DIV 4").cast("int").alias("qid")
    bounds = [f(c).cast("double").alias(f"{n}{i}") for n, c in (("x", "gx"), ("y", "gy")) for i, f in ((0, F.min), (1, F.max))]
    levels = [F.lit(0.0).alias("e0"), (F.max("pz") - F.min("pz")).cast("double").alias("e1")]
    return cells.groupBy(tile).agg(*bounds, *levels, F.lit(dx).alias("dx"), F.lit(1.0).alias("dy"))


def _tile_boxes_sql(dx: int) -> tuple[str, ...]:
    """CTEs raw .. bx: the tiles' queries, cut along y, and their strips with the plane's levels at two corners."""
    number = lambda v, n: f"CAST({v} AS DOUBLE) AS {n}"
    columns = ", ".join(number(v, n) for v, n in (("min(gx)", "x0"), ("max(gx)", "x1"), ("min(gy)", "y0"), ("max(gy)", "y1"), (0, "e0"), ("max(pz) - min(pz)", "e1"), (dx, "dx"), (1, "dy")))
    return (
        o.cells("grid_line", SIDE),
        f"q AS (SELECT CAST(gy // 4 * {SIDE // 4} + gx // 4 AS INTEGER) AS qid, {columns} FROM cel WHERE gx IS NOT NULL AND gy IS NOT NULL AND pz IS NOT NULL GROUP BY 1)",
        "st AS (SELECT q.*, k, CAST(i AS INTEGER) AS strip, x0 AS bx0, x1 AS bx1, y0 + i / k * (y1 - y0) AS by0, y0 + (i + 1) / k * (y1 - y0) AS by1 FROM q, (VALUES " + ", ".join(f"({k})" for k in STRIPS) + f") AS v(k), range({max(STRIPS)}) AS s(i) WHERE i < k)",
        f"bx AS (SELECT *, {level_sql('bx0', 'by0')} AS be0, {level_sql('bx1', 'by1')} AS be1 FROM st)",
    )


DIAGONAL = TiltedQuery(ALL, 50_000.0, 1_200_000.0, 1.0, 1.0)
Q_DIAGONAL = o.query_values([lod.as_row(DIAGONAL)])
_DIAGONAL_ACT = o.sql(LINE, Q_DIAGONAL, o.walked(), select="SELECT qid, node_id, x, y, z FROM act")


@query("tilted_diagonal_cut", _DIAGONAL_ACT)
def _(spark, sf_dir):
    """A plane tilted along both axes at once."""
    return tilted.resolved(mesh(spark, sf_dir), query_table(spark, [DIAGONAL])).select("qid", "node_id", "x", "y", "z")


@query("tilted_diagonal_stair", _DIAGONAL_ACT)
def _(spark, sf_dir):
    """The same by strips, whose levels overlap; as many as the full test of the cost model plans."""
    b = bench(spark, sf_dir)
    return tilted.staircase(b.mesh, [DIAGONAL], b.auto([DIAGONAL])).select("qid", "node_id", "x", "y", "z")


@query("tilted_diagonal_ranges", o.sql(*_tile_boxes_sql(1), select="SELECT qid, k, strip, be0 AS e0, be1 AS e1 FROM bx"))
def _(spark, sf_dir):
    """Levels of the strips of the tiles' doubly tilted planes: each spans about half of the whole range and more."""
    return tilted.strip_table(tile_queries(spark, sf_dir, 1.0), STRIPS).select("qid", "k", "strip", F.col("be0").alias("e0"), F.col("be1").alias("e1"))


@query("tilted_stair_auto", _ACT_IDS)
def _(spark, sf_dir):
    b = bench(spark, sf_dir)
    return tilted.staircase(b.mesh, [TILT], b.auto([TILT])).select("qid", "node_id")


@query("tilted_resolved_cut", _ACT)
def _(spark, sf_dir):
    return tilted.resolved(mesh(spark, sf_dir), query_table(spark, [TILT])).select("qid", "node_id", "x", "y", "z")


@query("tilted_resolved_edges", _ACT_EDGES)
def _(spark, sf_dir):
    m = mesh(spark, sf_dir)
    return tilted.resolved_edges(m, mesh_links(spark, sf_dir, ties=True), tilted.resolved(m, query_table(spark, [TILT])))


@query("tilted_rounds", _ACT_IDS)
def _(spark, sf_dir):
    """Refinement as printed: split from the top plane, level by level, inside the fetched set."""
    rows, q = tilted.staircase_fetch(mesh(spark, sf_dir), [TILT], 1, "none")
    return refine.rounds(rows, q, "orphans").select("qid", "node_id")


@query("tilted_distance", o.sql(LINE, "act AS (SELECT n.* FROM node AS n WHERE err <= sqrt(x * x + y * y) * 20000.0 AND (parent_id IS NULL OR e_high > sqrt(px * px + py * py) * 20000.0))", select="SELECT node_id FROM act AS a WHERE NOT EXISTS (SELECT 1 FROM act AS b WHERE a.enter > b.enter AND a.enter <= b.leave)"))
def _(spark, sf_dir):
    """A viewer in the corner allows an error that grows with the distance."""
    return tilted.by_level(mesh(spark, sf_dir), lod.by_distance(0.0, 0.0, 20_000.0)).select("node_id")


_LEVELS = [(Rect(0.0, 12.0, 0.0, 31.0), 60_000.0), (Rect(12.0, 31.0, 0.0, 9.0), 400_000.0)]


def _zone_sql(x: str, y: str) -> str:
    return "CASE " + " ".join(f"WHEN {x} BETWEEN {r.x0} AND {r.x1} AND {y} BETWEEN {r.y0} AND {r.y1} THEN {e}" for r, e in _LEVELS) + " ELSE 1000000.0 END"


@query("tilted_zone_levels", o.sql(LINE, f"act AS (SELECT n.* FROM node AS n WHERE err <= {_zone_sql('x', 'y')} AND (parent_id IS NULL OR e_high > {_zone_sql('px', 'py')}))", select="SELECT node_id FROM act AS a WHERE NOT EXISTS (SELECT 1 FROM act AS b WHERE a.enter > b.enter AND a.enter <= b.leave)"))
def _(spark, sf_dir):
    """One cut of the whole terrain whose level differs by zones."""
    return tilted.by_level(mesh(spark, sf_dir), lod.zones(_LEVELS, 1_000_000.0)).select("node_id")


_ZONES = [FlatQuery(Rect(0.0, 15.0, 0.0, 31.0), 100_000.0), FlatQuery(Rect(15.5, 31.0, 0.0, 15.0), 600_000.0), FlatQuery(Rect(15.5, 31.0, 15.5, 31.0), 1_200_000.0)]


@query("tilted_zones", o.sql(LINE, o.query_values([lod.as_row(q, i) for i, q in enumerate(_ZONES)]), select="SELECT qid, node_id FROM node, q WHERE e_low <= e0 AND e_high > e0 AND x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"))
def _(spark, sf_dir):
    return tilted.zones(mesh(spark, sf_dir), query_table(spark, _ZONES)).select("qid", "node_id")


# --- cost model and layout ---------------------------------------------------------------------------

_TILE = f"CAST(least(3, greatest(0, floor(x * 4 / {SIDE}.0))) AS BIGINT)"
_TILEY = _TILE.replace("floor(x ", "floor(y ")


def _dir_sql(point: bool = False) -> str:
    low, top = ("err", "err") if point else ("e_low", "least(e_high, top_err)")
    key = "(tx & 1) + ((ty & 1) << 1) + ((tx >> 1 & 1) << 2) + ((ty >> 1 & 1) << 3)"
    levels = "\nUNION ALL ".join(
        f"SELECT {k} AS level, {'tile' if k < 2 else f'tile >> {2 * (k - 1)}'} AS page_id, rows, x0, x1, y0, y1, e0, e1 FROM pg" if k == 0 else
        f"SELECT {k}, tile >> {2 * (k - 1)} AS page_id, CAST(sum(rows) AS BIGINT), min(x0), max(x1), min(y0), max(y1), min(e0), max(e1) FROM pg GROUP BY 2"
        for k in range(4)
    ).replace("SELECT 0 AS level, tile AS page_id", "SELECT 0 AS level, page_id", 1)
    return f"""tl AS (SELECT *, {_TILE} AS tx, {_TILEY} AS ty FROM node),
tz AS (SELECT *, {key} AS tile FROM tl),
pn AS (SELECT tz.*, tile * {1 << 32} + (row_number() OVER (PARTITION BY tile ORDER BY {low}, node_id) - 1) // 32 AS page_id FROM tz),
pg AS (SELECT tile, page_id, count(*) AS rows, min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, min({low}) AS e0, max({top}) AS e1 FROM pn, cap GROUP BY ALL),
lv4 AS ({levels}),
dr AS (SELECT lv4.*, (x1 - x0) / {SIDE} AS w, (y1 - y0) / {SIDE} AS h, (e1 - e0) / top_err AS d FROM lv4, cap)"""


@query("page_directory", o.sql(LINE, _dir_sql(), select="SELECT level, page_id, rows, x0, x1, y0, y1, e0, e1 FROM dr"))
def _(spark, sf_dir):
    return bench(spark, sf_dir).dir.select("level", "page_id", "rows", "x0", "x1", "y0", "y1", "e0", "e1")


_TOUCH = "SELECT {0}, count(*) FILTER (level > 0) AS index_pages, count(*) FILTER (level = 0) AS data_pages FROM dr, {1} WHERE dr.x0 <= bx1 AND dr.x1 >= bx0 AND dr.y0 <= by1 AND dr.y1 >= by0 AND dr.e0 <= be1 AND dr.e1 >= be0 GROUP BY ALL"
_FLAT_BOXES = "fb AS (SELECT qid, x0 AS bx0, x1 AS bx1, y0 AS by0, y1 AS by1, e0 AS be0, e0 AS be1 FROM q)"


@query("page_access_flat", o.sql(LINE, _dir_sql(), o.query_values([lod.as_row(q, i) for i, q in enumerate(FLATS)]), _FLAT_BOXES, select=_TOUCH.format("qid", "fb")))
def _(spark, sf_dir):
    b = bench(spark, sf_dir)
    boxes = tilted.box_table(spark, [[(q.rect.x0, q.rect.x1, q.rect.y0, q.rect.y1, q.e, q.e)] for q in FLATS])
    return metrics.page_accesses(layout.search(b.dir, boxes))


def _k_boxes_sql(ks: tuple[int, ...]) -> str:
    rows = ", ".join(f"({i}, " + ", ".join(f"CAST({float(v)!r} AS DOUBLE)" for v in b) + ")" for i, k in enumerate(ks) for b in tilted.strips(TILT_ROI, k))
    return f"fb(qid, bx0, bx1, by0, by1, be0, be1) AS (VALUES {rows})"


@query("page_access_tilted", o.sql(LINE, _dir_sql(), _k_boxes_sql((1, 2, 4, 8)), select=_TOUCH.format("qid", "fb")))
def _(spark, sf_dir):
    boxes = tilted.box_table(spark, [tilted.strips(TILT_ROI, k) for k in (1, 2, 4, 8)])
    return metrics.page_accesses(layout.search(bench(spark, sf_dir).dir, boxes))


def _cost(ks: tuple[int, ...], name: str) -> None:
    est = f"SELECT qid, CAST(round(sum(((bx1 - bx0) / {SIDE}.0 + w) * ((by1 - by0) / {SIDE}.0 + h) * ((be1 - be0) / top_err + d)), 6) AS DOUBLE) AS est_pages FROM dr, fb, cap GROUP BY qid"

    @query(name, o.sql(LINE, _dir_sql(), _k_boxes_sql(ks), select=est))
    def _(spark, sf_dir):
        b = bench(spark, sf_dir)
        boxes = tilted.box_table(spark, [tilted.strips(TILT_ROI, k) for k in ks])
        return costmodel.estimate(b.dir, boxes, b.space).select("qid", F.round("est_pages", 6).alias("est_pages"))


_cost((1,), "cost_one_box")
_cost((1, 2, 4, 8), "cost_two_boxes")


_X, _Y, _Z = (f"CAST({v!r} AS DOUBLE)" for v in ((ALL.x1 - ALL.x0) / SIDE, (ALL.y1 - ALL.y0) / SIDE, TILT.e_max - TILT.e_min))
_SUMS = f"sm AS (SELECT CAST(count(*) AS DOUBLE) AS n, sum(w) AS w, sum(h) AS h, sum(d) AS d, sum(w * h) AS wh, sum(w * d) AS wd, sum(h * d) AS hd, sum(w * h * d) AS whd, max({_Z} / top_err) AS z FROM dr, cap)"
_PAGES = "(n * {x} * {y} * {z} + {x} * {y} * d + {x} * {z} * h + {y} * {z} * w + {x} * hd + {y} * wd + {z} * wh + whd)"


@query(
    "cost_benefit",
    o.sql(LINE, _dir_sql(), _SUMS, select=f"SELECT round({_PAGES.format(x=_X, y=_Y, z='z')} - 2 * {_PAGES.format(x=_X, y=f'({_Y} / 2)', z='(z / 2)')}, 6) AS full_test, round((n * {_X} + w) * ({_Y} * z / 2) - ({_X} * hd + whd), 6) AS reduced_test, round({_Y} * z / 2, 9) AS saved_area FROM sm"),
)
def _(spark, sf_dir):
    """The full and the reduced test of cutting in two, and the area saved: they must agree."""
    b = bench(spark, sf_dir)
    stats = costmodel.Stats.of(b.dir)
    x, y, z = costmodel.sides(TILT, tilted.strips(TILT, 1)[0], b.space)
    saved = costmodel.gain_area(y, z, [(y / 2, z / 2)] * 2)
    full = stats.benefit((x, y, z), [(x, y / 2, z / 2)] * 2)
    return spark.createDataFrame([(round(full, 6), round(stats.benefit_reduced(x, saved), 6), round(saved, 9))], "full_test double, reduced_test double, saved_area double")


@query(
    "cost_best_k",
    o.sql(LINE, _dir_sql(), _SUMS, f"pk AS (SELECT min(k) AS k FROM sm, (VALUES (1), (2), (4), (8), (16), (32), (64)) AS s(k) WHERE k = 64 OR NOT ((n * {_X} + w) * ({_Y} / k * (z / k) / 2) - ({_X} * hd + whd) > 0))", select=f"SELECT CAST(k AS INTEGER) AS planned, round(sqrt({_Y} * z / (({_X} * hd + whd) / ({_X} * n + w))), 6) AS closed_form, CAST(0.5 AS DOUBLE) AS split FROM sm, pk"),
)
def _(spark, sf_dir):
    b = bench(spark, sf_dir)
    stats = costmodel.Stats.of(b.dir)
    return spark.createDataFrame([(costmodel.plan_boxes(TILT, stats, b.space), round(float(costmodel.best_k(TILT, stats, b.space)), 6), costmodel.best_split(1.0, 1.0))], "planned int, closed_form double, split double")


# --- the clustered files and the id index ------------------------------------------------------------


def clustered(spark, sf_dir, side: int = SIDE) -> DataFrame:
    """The mesh as it lies on disk for cuts: sorted by tile and level, partitioned by level band."""
    full = (spark.sparkContext.applicationId, "clustered", sf_dir, side)
    if full not in _KEPT:
        _KEPT[full] = spark.read.parquet(layout.write(bench(spark, sf_dir, side).segments))
    return _KEPT[full]


@query("flat_cut_clustered", o.sql(LINE, _CUT, select="SELECT node_id, x, y, z FROM cut"))
def _(spark, sf_dir):
    """The flat cut from the clustered files: bands above the level are pruned, the rest is pushed down."""
    return flat.cut(clustered(spark, sf_dir).where(layout.bands(E_FLAT)), Q_FLAT).select("node_id", "x", "y", "z")


@query("tilted_resolved_clustered", _ACT_IDS)
def _(spark, sf_dir):
    return tilted.resolved(clustered(spark, sf_dir).where(layout.bands(TILT.e_min, TILT.e_max)), query_table(spark, [TILT])).select("qid", "node_id")


@query("flat_cut_pages", o.sql(LINE, _CUT, select="SELECT node_id, x, y, z FROM cut"))
def _(spark, sf_dir):
    """The flat cut by way of the directory: its pages, then only their rows."""
    b = bench(spark, sf_dir)
    boxes = tilted.box_table(spark, [[(ROI.x0, ROI.x1, ROI.y0, ROI.y1, E_FLAT, E_FLAT)]])
    pages = layout.search(b.dir.where("level = 0"), boxes, b.top)
    return flat.cut(layout.read(clustered(spark, sf_dir), pages), Q_FLAT).select("node_id", "x", "y", "z")


def id_table(spark, sf_dir, side: int = SIDE) -> DataFrame:
    full = (spark.sparkContext.applicationId, "ids", sf_dir, side)
    if full not in _KEPT:
        _KEPT[full] = spark.table(layout.write_ids(mesh(spark, sf_dir, side).select("node_id", "parent_id", "left_id", "right_id", "err"), f"mesh_ids_{zlib.crc32(sf_dir.encode())}_{side}"))
    return _KEPT[full]


@query("id_index_children", o.sql(LINE, _CUT, select="SELECT k.node_id, k.parent_id, k.err FROM node AS k JOIN cut ON k.parent_id = cut.node_id"))
def _(spark, sf_dir):
    """Children of a cut's nodes by the bucketed id table, which isn't shuffled."""
    kids = flat.cut(mesh(spark, sf_dir), Q_FLAT).where("left_id IS NOT NULL").select(F.explode(F.array("left_id", "right_id")).alias("node_id"))
    return id_table(spark, sf_dir).join(kids.repartition(8, "node_id"), "node_id").select("node_id", "parent_id", "err")


@query("octree_directory", o.sql(LINE, ob.octree(SIDE), select="SELECT level, page_id, x0, x1, y0, y1, e0, e1 FROM odr"))
def _(spark, sf_dir):
    return bench(spark, sf_dir).point_dir.select("level", "page_id", "x0", "x1", "y0", "y1", "e0", "e1")


@query("octree_pages", o.sql(LINE, ob.octree(SIDE), select="SELECT node_id, page_id, id_page FROM opg"))
def _(spark, sf_dir):
    return bench(spark, sf_dir).points.select("node_id", "page_id", "id_page")


# --- baselines ---------------------------------------------------------------------------------------

_QF = o.query_values([lod.as_row(q, i) for i, q in enumerate(FLATS)])
_WALK_COST = f"""SELECT w.qid, CAST(max(round) + 1 AS BIGINT) AS rounds, count(*) FILTER (err > {level_sql("n.x", "n.y")} AND t > 0) AS splits, count(*) AS rows_read, count(*) FILTER ((err <= {level_sql("n.x", "n.y")} OR t = 0) AND n.x BETWEEN x0 AND x1 AND n.y BETWEEN y0 AND y1) AS rows_kept
FROM wlk AS w JOIN node AS n USING (node_id) JOIN q ON q.qid = w.qid WHERE n.gx1 >= x0 AND n.gx0 <= x1 AND n.gy1 >= y0 AND n.gy0 <= y1 GROUP BY w.qid"""


@query("walk_level_flat", o.sql(LINE, _QF, select="SELECT qid, node_id FROM node, q WHERE err <= e0 AND e_high > e0 AND x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"))
def _(spark, sf_dir):
    """The walk's result is the flat cut's."""
    return baselines.walk(mesh(spark, sf_dir), query_table(spark, FLATS)).where("final").select("qid", "node_id")


@query("walk_level_tilted", o.sql(LINE, Q_ROI, o.walked(), select="SELECT qid, node_id FROM act"))
def _(spark, sf_dir):
    return baselines.walk(mesh(spark, sf_dir), query_table(spark, [TILT_ROI])).where("final").select("qid", "node_id")


@query("walk_node_fetches", o.sql(LINE, _QF, o.walked(), select=_WALK_COST))
def _(spark, sf_dir):
    return baselines.walk_cost(baselines.walk(mesh(spark, sf_dir), query_table(spark, FLATS)))


_PREFETCH = " UNION ALL ".join(
    f"SELECT {d} AS depth, (SELECT count(DISTINCT round) FROM vis WHERE round % {d} = 0) AS fetches, (SELECT count(*) FROM (SELECT DISTINCT g.node_id FROM vis JOIN node AS v ON v.node_id = vis.node_id JOIN node AS g ON g.enter BETWEEN v.enter AND v.leave AND v.t - g.t < {d} WHERE round % {d} = 0)) AS rows_read" for d in (1, 2, 3, 4)
)


@query("prefetch_tradeoff", o.sql(LINE, o.query_values([lod.as_row(FLATS[3])]), ob.visited(), select=_PREFETCH))
def _(spark, sf_dir):
    """Fewer fetches, more rows, as a fetch brings more generations."""
    m = mesh(spark, sf_dir)
    visited = materialize(baselines.walk(m, query_table(spark, [FLATS[3]])), "visited")
    return reduce(DataFrame.union, [baselines.prefetch_rows(m, visited, d).select(F.lit(d).alias("depth"), "fetches", "rows_read") for d in (1, 2, 3, 4)])


_PARTS = "SELECT qid, node_id, 'box' AS part, 0 AS round FROM bxx UNION ALL SELECT qid, node_id, part, round + 1 FROM rst"


def _quadtree(name: str, qs: list, qsql: str) -> None:
    @query(name, o.sql(LINE, qsql, ob.visited(), select=_PARTS))
    def _(spark, sf_dir):
        return baselines.lod_quadtree(mesh(spark, sf_dir), query_table(spark, qs))


_quadtree("quadtree_flat", FLATS[:4], o.query_values([lod.as_row(q, i) for i, q in enumerate(FLATS[:4])]))
_quadtree("quadtree_tilted", [TILT_ROI], Q_ROI)


@query("quadtree_result", o.sql(LINE, o.query_values([lod.as_row(q, i) for i, q in enumerate(FLATS[:4])]), select="SELECT qid, node_id FROM node, q WHERE e_low <= e0 AND e_high > e0 AND x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"))
def _(spark, sf_dir):
    """The flat cut out of nothing but what the octree plan fetched: complete."""
    m, q = mesh(spark, sf_dir), query_table(spark, FLATS[:4])
    return baselines.quadtree_result(m, q, baselines.lod_quadtree(m, q))


@query("full_lists_flat", o.sql(LINKED, _CUT, select=_CUT_EDGES))
def _(spark, sf_dir):
    """The naive layout gives the same cut from far longer lists: both ends in the cut is enough."""
    m = mesh(spark, sf_dir)
    every = keep(spark, ("all-levels", sf_dir, SIDE), lambda: links.all_levels(m, triangulate.grid_edges(points(spark, sf_dir))))
    ids = flat.cut(m, Q_FLAT).select("node_id")
    return every.join(ids.toDF("a"), "a", "left_semi").join(ids.toDF("b"), "b", "left_semi").select("a", "b")


_VIS = (o.surface("grid_line", SIDE), ob.visibility(SIDE))


@query("visibility_degree", o.sql(*_VIS, select="SELECT view_cell, tile, seen / samples AS degree FROM vsb WHERE seen > 0"))
def _(spark, sf_dir):
    return baselines.stored_visibility(baselines.visibility(points(spark, sf_dir), SIDE, 4, 4))


@query("visibility_hidden_share", o.sql(*_VIS, select="SELECT count(*) AS entries, count(*) FILTER (seen = 0) AS hidden FROM vsb"))
def _(spark, sf_dir):
    v = baselines.visibility(points(spark, sf_dir), SIDE, 4, 4)
    return v.agg(F.count("*").alias("entries"), F.count_if(F.expr("seen = 0")).alias("hidden"))


_STORES = " UNION ALL ".join(f"SELECT '{k}' AS scheme, CAST(sum({text}) AS BIGINT) AS pages FROM (SELECT view_cell, count(*) FILTER (seen > 0) AS e FROM vsb GROUP BY 1)" for k, text in (("indexed_vertical", "ceil(e / 128) + 1"), ("vertical", "ceil(e / 128) + 1"), ("horizontal", "1")))


@query("visibility_schemes", o.sql(*_VIS, select=_STORES))
def _(spark, sf_dir):
    """Pages that the entries of all view cells take under each storage scheme."""
    v = materialize(baselines.visibility(points(spark, sf_dir), SIDE, 4, 4), "visibility")
    each = [baselines.visibility_pages(v, 64, 16, k).agg(F.sum("vis_pages").alias("pages")).select(F.lit(k).alias("scheme"), "pages") for k in baselines.SCHEMES]
    return reduce(DataFrame.union, each)


_QF_ALL = o.query_values([lod.as_row(q, i) for i, q in enumerate(FLATS)])


@query("visibility_tree_flat", o.sql(LINE, ob.visibility(SIDE), _QF_ALL, ob.visible(SIDE), select="SELECT 'visibility_tree' AS method, qid, pages, CAST(rows_read AS BIGINT) AS rows_read, CAST(rounds AS BIGINT) AS rounds FROM visibility_tree"))
def _(spark, sf_dir):
    return bench(spark, sf_dir).visible(FLATS, points(spark, sf_dir))


@query("visibility_copies", o.sql(LINE, ob.visibility(SIDE), _QF_ALL, ob.visible(SIDE), select="SELECT qid, up, grp AS tile, CAST(nodes AS BIGINT) AS nodes FROM cop"))
def _(spark, sf_dir):
    """Which nodes of the tree over the tiles stand for the tiles in sight, and the rows of their copies."""
    b, q = bench(spark, sf_dir), query_table(spark, FLATS)
    vis = baselines.visibility(points(spark, sf_dir), SIDE, 4, 4)
    views = q.selectExpr("qid", "CAST(LEAST(3, FLOOR(y0 / 8)) * 4 + LEAST(3, FLOOR(x0 / 8)) AS BIGINT) AS view_cell")
    return baselines.visibility_tree(b.mesh, vis, q, views, SIDE, 4, [b.top * s for s in workloads.LADDER]).select("qid", "up", "tile", "nodes")


_STEPS = [0.0, 250_000.0, 750_000.0, 1_500_000.0]


@query("pyramid_snap", o.sql(LINE, "st(level) AS (VALUES " + ", ".join(f"(CAST({e!r} AS DOUBLE))" for e in _STEPS) + ")", select="SELECT level, count(*) AS nodes, CAST(sum(leaf_count) AS BIGINT) AS leaves FROM node, st WHERE e_low <= level AND e_high > level GROUP BY level"))
def _(spark, sf_dir):
    m = mesh(spark, sf_dir)
    return baselines.pyramid(m, _STEPS).join(m.select("node_id", "leaf_count"), "node_id").groupBy("level").agg(F.count("*").alias("nodes"), F.sum("leaf_count").alias("leaves"))


# --- measures and workloads --------------------------------------------------------------------------


@query("surface_error", o.sql(LINE, _WHOLE, select="SELECT max(abs(l.z - a.z)) AS worst, count(*) AS n FROM rep JOIN node AS l ON l.node_id = rep.leaf JOIN node AS a ON a.node_id = rep.rep"))
def _(spark, sf_dir):
    m = mesh(spark, sf_dir)
    return metrics.surface_error(m.where("left_id IS NULL").select("node_id", "z", "enter"), flat.whole(m, E_FLAT))


@query("agreement", o.sql(LINE, Q_ALL, o.walked(), select="SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra, count(*) AS both FROM act"))
def _(spark, sf_dir):
    m = mesh(spark, sf_dir)
    exact = baselines.walk(m, query_table(spark, [TILT])).where("final")
    return metrics.agreement(tilted.staircase(m, [TILT], 8), exact, ["qid", "node_id"])


@query("mean_degree", o.sql(LINKED, select=f"SELECT CAST(count(*) AS BIGINT) AS nodes, CAST(sum(deg) AS BIGINT) AS entries, CAST(max(deg) AS BIGINT) AS most FROM (SELECT n, count(*) AS deg FROM (SELECT unnest([a, b]) AS n FROM link WHERE lo <= {E_FLAT} AND hi > {E_FLAT}) GROUP BY n)"))
def _(spark, sf_dir):
    return metrics.degree(mesh_links(spark, sf_dir).where((F.col("lo") <= E_FLAT) & (F.col("hi") > E_FLAT)).select("a", "b"))


_TWENTY = ", ".join(f"({i}, CAST({r.x0!r} AS DOUBLE), CAST({r.x1!r} AS DOUBLE), CAST({r.y0!r} AS DOUBLE), CAST({r.y1!r} AS DOUBLE))" for i, r in enumerate(workloads.places(SIDE, 0.1)))
_TWENTY = f"fb AS (SELECT v.*, top_err * 0.05 AS be0, top_err * 0.3 AS be1 FROM (VALUES {_TWENTY}) AS v(qid, bx0, bx1, by0, by1), cap)"


@query(
    "estimate_error",
    o.sql(LINE, _dir_sql(), _TWENTY, select=f"SELECT (SELECT count(*) FROM dr, fb WHERE dr.x0 <= bx1 AND dr.x1 >= bx0 AND dr.y0 <= by1 AND dr.y1 >= by0 AND dr.e0 <= be1 AND dr.e1 >= be0) AS counted, (SELECT round(sum(((bx1 - bx0) / {SIDE}.0 + w) * ((by1 - by0) / {SIDE}.0 + h) * ((be1 - be0) / top_err + d)), 4) FROM dr, fb, cap) AS estimated"),
)
def _(spark, sf_dir):
    """Counted against estimated pages over twenty places."""
    b = bench(spark, sf_dir)
    boxes = tilted.box_table(spark, [[(r.x0, r.x1, r.y0, r.y1, b.top * 0.05, b.top * 0.3)] for r in workloads.places(SIDE, 0.1)])
    both = metrics.page_accesses(layout.search(b.dir, boxes)).join(costmodel.estimate(b.dir, boxes, b.space), "qid")
    return both.agg(F.sum(F.col("index_pages") + F.col("data_pages")).alias("counted"), F.round(F.sum("est_pages"), 4).alias("estimated"))


@query("box_volume", o.sql(*_tile_boxes_sql(0), select="SELECT qid, k, round(sum((bx1 - bx0) * (by1 - by0) * (be1 - be0)), 3) AS volume FROM bx GROUP BY qid, k"))
def _(spark, sf_dir):
    """What the strips of the tiles' tilted queries span: less, the more there are."""
    boxes = tilted.strip_table(tile_queries(spark, sf_dir), STRIPS)
    return metrics.volume(boxes, "k").select("qid", "k", F.round("volume", 3).alias("volume"))


@query("spark_plan_stats")
def _(spark, sf_dir):
    """What Spark says of the flat cut on the clustered files: files left, exchanges, scans with pushed filters."""
    plan = flat.cut(clustered(spark, sf_dir).where(layout.bands(E_FLAT)), Q_FLAT)
    stats = metrics.spark_stats(plan)
    return spark.createDataFrame([(k, int(v)) for k, v in stats.items()], "what string, n long")


#: The two datasets of the experiments: sides, and the share of the area of the rectangle where it is fixed.
WORK = {"": ("grid_line", 64, 0.05), "_event": ("grid_event", 32, 0.10)}
EXPERIMENTS = {
    "roi_flat": (workloads.roi_flat, True, workloads.ROI_SHARES),
    "lod_flat": (workloads.lod_flat, True, workloads.LEVEL_SHARES),
    "quantile_flat": (workloads.quantile_flat, True, workloads.LEVEL_QUANTILES),
    "roi_tilted": (workloads.roi_tilted, False, workloads.ROI_SHARES),
    "emin_tilted": (workloads.emin_tilted, False, workloads.LEVEL_SHARES),
    "angle_tilted": (workloads.angle_tilted, False, workloads.ANGLE_SHARES),
}


def _run(spark, sf_dir, kind: str, which: str, b: workloads.Bench | None = None) -> DataFrame:
    name, side, share = WORK[which]
    b = b or bench(spark, sf_dir, side, name)
    run, shared = EXPERIMENTS[kind][0], {} if kind.startswith("roi") else {"share": share}
    return run(b, points(spark, sf_dir, b.side, name), **shared)


def _workload(kind: str, which: str) -> None:
    name, side, share = WORK[which]
    _, flat_, shares = EXPERIMENTS[kind]
    query(f"workload_{kind}{which}", ob.compared(name, side, ob.experiment(kind, side, share, shares), flat_))(lambda spark, sf_dir: _run(spark, sf_dir, kind, which))


for _kind in EXPERIMENTS:
    for _which in WORK:
        _workload(_kind, _which)


def _on_built(kind: str, how: str) -> None:
    """The experiment on an error-driven tree, which SQL can't build."""

    @query(f"workload_{kind}_{how}")
    def _(spark, sf_dir):
        return _run(spark, sf_dir, kind, "_event", bench_of(_built(spark, sf_dir, how, SMALL, "grid_event"), SMALL))


for _kind in ("roi_flat", "roi_tilted"):
    _on_built(_kind, "groups")
    _on_built(_kind, "groups_quadric")


def _k_sql(ks: tuple[int, ...] = (1, 2, 4, 8, 16)) -> str:
    name, side, share = WORK["_event"]
    rows = [(0.0, r, "top_err * CAST(0.01 AS DOUBLE)", ob.tilted_top(0.5)) for r in workloads.places(side, 0.2)]
    own, up = level_sql("x", "y"), level_sql("px", "py")
    ctes, parts = [], []
    for k in ks:
        m = f"s{k}"
        ctes += [
            ob.boxed(m, str(k)),
            f"{m}_a AS (SELECT f.qid, n.node_id, enter, leave FROM {m}_f AS f JOIN node AS n USING (node_id) JOIN q ON q.qid = f.qid WHERE e_low <= {own} AND (parent_id IS NULL OR e_high > {up}))",
            f"{m}_c AS (SELECT qid, node_id FROM {m}_a AS a WHERE NOT EXISTS (SELECT 1 FROM {m}_a AS b WHERE a.qid = b.qid AND a.enter > b.enter AND a.enter <= b.leave))",
            f"{m}_e AS (SELECT sum(((bx1 - bx0) / {side} + w) * ((by1 - by0) / {side} + h) * ((be1 - be0) / cap.top_err + d)) AS est FROM dr, {m}_b, cap)",
        ]
        parts.append(f"SELECT 'staircase' AS method, {k} AS k, (SELECT CAST(sum(pages) AS BIGINT) FROM {m}) AS pages, (SELECT round(est, 4) FROM {m}_e) AS est_pages, (SELECT CAST(sum(rows_read) AS BIGINT) FROM {m}) AS rows_read, (SELECT count(*) FROM {m}_c) AS rows_kept, (SELECT count(*) FROM act WHERE (qid, node_id) NOT IN (SELECT qid, node_id FROM {m}_c)) AS missing, (SELECT count(*) FROM {m}_c WHERE (qid, node_id) NOT IN (SELECT qid, node_id FROM act)) AS extra")
    ctes += [ob.resolved(), f"rca AS (SELECT r.qid, node_id, enter, leave FROM rcd AS r JOIN node USING (node_id)), rcc AS (SELECT qid, node_id FROM rca AS a WHERE NOT EXISTS (SELECT 1 FROM rca AS b WHERE a.qid = b.qid AND a.enter > b.enter AND a.enter <= b.leave))"]
    parts.append("SELECT 'resolved', 0, (SELECT CAST(sum(pages) AS BIGINT) FROM resolved), NULL, (SELECT CAST(sum(rows_read) AS BIGINT) FROM resolved), (SELECT count(*) FROM rcc), (SELECT count(*) FROM act WHERE (qid, node_id) NOT IN (SELECT qid, node_id FROM rcc)), (SELECT count(*) FROM rcc WHERE (qid, node_id) NOT IN (SELECT qid, node_id FROM act))")
    return o.sql(o.tree(name, side), ob.STAT, ob.directory(side, ob.bits_of(side)), ob.queries(rows), o.walked(), *ctes, select=" UNION ALL ".join(parts))


@query("workload_k_sweep", _k_sql())
def _(spark, sf_dir):
    name, side, _ = WORK["_event"]
    b = bench(spark, sf_dir, side, name)
    return workloads.k_sweep(b, [workloads.tilt(b, r, b.top * 0.01, 0.5) for r in workloads.places(side, 0.2)])


def _packing_sql() -> str:
    values = ", ".join(f"({i}, CAST({r.x0!r} AS DOUBLE), CAST({r.x1!r} AS DOUBLE), CAST({r.y0!r} AS DOUBLE), CAST({r.y1!r} AS DOUBLE))" for i, r in enumerate(workloads.places(SIDE, 0.1)))
    ctes, parts = [ob.STAT, f"fb AS (SELECT v.*, mean_err AS e FROM (VALUES {values}) AS v(qid, bx0, bx1, by0, by1), sta)"], []
    for order in ("zorder", "hilbert", "str"):
        for size in (16, 32, 64):
            n = f"_{order}{size}"
            ctes.append(ob.directory(SIDE, ob.bits_of(SIDE, size), size, order, n))
            parts.append(f"SELECT '{order}' AS packing, {size} AS rows_per_page, count(*) FILTER (level > 0) AS index_pages, count(*) FILTER (level = 0) AS data_pages FROM dr{n} AS p, fb WHERE p.x0 <= bx1 AND p.x1 >= bx0 AND p.y0 <= by1 AND p.y1 >= by0 AND p.e0 <= e AND p.e1 >= e")
    return o.sql(LINE, *ctes, select=" UNION ALL ".join(parts))


@query("workload_packing", _packing_sql())
def _(spark, sf_dir):
    b = bench(spark, sf_dir)
    return workloads.packing_sweep(b.mesh, SIDE, b.top, [FlatQuery(r, b.mean) for r in workloads.places(SIDE, 0.1)])


@query("workload_theta_max", o.sql(LINE, select=f"SELECT share, round(atan2(top_err * CAST({lod.LEVEL_UNIT!r} AS DOUBLE), sqrt(share) * {SIDE - 1}), 9) AS theta_max FROM cap, (VALUES " + ", ".join(f"(CAST({s!r} AS DOUBLE))" for s in workloads.ROI_SHARES) + ") AS v(share)"))
def _(spark, sf_dir):
    """The largest angle for each size of the rectangle, by the mesh's own largest level."""
    b = bench(spark, sf_dir)
    return spark.createDataFrame([(float(s), round(lod.largest_angle(s**0.5 * (SIDE - 1), b.top), 9)) for s in workloads.ROI_SHARES], "share double, theta_max double")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flat cut with its edges in one plan: node rows with the ends of their mesh edges."""
    p = surfaces.grid(spark, sf_dir, "grid_line", SMALL)
    m = collapse.schedule(p, SMALL)
    linked = links.similar(materialize(m, "mesh"), triangulate.grid_edges(p))
    q = FlatQuery(Rect(2.0, 13.0, 2.0, 13.0), E_FLAT)
    nodes = flat.cut(links.lists(m, linked), q)
    near = flat.edges(nodes).select(F.explode(F.array("a", "b")).alias("node_id"), "a", "b").groupBy("node_id").agg(F.count("*").alias("degree"))
    return nodes.join(near, "node_id", "left").select("node_id", "x", "y", "z", "e_low", F.coalesce("degree", F.lit(0)).alias("degree"))
