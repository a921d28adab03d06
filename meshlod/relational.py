"""The relational surface around the mesh: scans, joins, aggregates, windows, sets, scalar functions,
user functions and sinks on the given tables, each with a DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import catalog as c
from . import oracle as o
from .config import read_table, scratch
from .functions import lod
from .functions.lod import Rect
from .operators import flat, tilted
from .sources import surfaces

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return read_table(spark, sf_dir, name)


CENTS = lambda v: F.expr(f"CAST(ROUND({v} * 100) AS BIGINT)")
CELL = f"({o.cells('grid_event', 8)}) "
EV = o.cells("grid_event", 8)
EV_T = f"{EV},\nev AS (SELECT e.*, k.gx, k.gy, (k.gy // 4) * 2 + k.gx // 4 AS tile FROM events AS e JOIN cel AS k ON k.pid = e.event_id)"


def events_tiled(spark, sf_dir) -> DataFrame:
    cells = surfaces.with_cells(surfaces.raw_points(spark, sf_dir, "grid_event"), 8).select(F.col("pid").alias("event_id"), "gx", "gy", F.expr("(gy DIV 4) * 2 + gx DIV 4").alias("tile"))
    return t(spark, sf_dir, "events").join(cells, "event_id")


# --- scans, filters ----------------------------------------------------------------------------------


@query("scan_projected", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_partkey < 100")
def _(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").where("l_quantity >= 45 AND l_partkey < 100").select("l_orderkey", "l_partkey", "l_quantity")


@query("scan_json_props", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events WHERE CAST(json_extract(props, '$.k') AS BIGINT) < 5")
def _(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.from_json("props", "k BIGINT").alias("p")).select("event_id", F.col("p.k").alias("k")).where("k < 5")


def _round_trip(kind: str) -> None:
    @query(f"scan_{kind}_round_trip", "SELECT p_partkey, p_name, p_size FROM part")
    def _(spark, sf_dir):
        path = scratch(spark, kind)
        rows = t(spark, sf_dir, "part").select("p_partkey", "p_name", "p_size")
        rows.write.format(kind).option("header", True).save(path)
        return spark.read.format(kind).schema(rows.schema).option("header", True).load(path)


for _kind in ("csv", "json", "orc"):
    _round_trip(_kind)


@query("filter_roi", o.sql(c.LINE, select="SELECT node_id, x, y FROM node WHERE x BETWEEN 3 AND 9 AND y BETWEEN 20 AND 28"))
def _(spark, sf_dir):
    return c.mesh(spark, sf_dir).where("x BETWEEN 3 AND 9 AND y BETWEEN 20 AND 28").select("node_id", "x", "y")


@query("filter_interval", o.sql(c.LINE, select="SELECT node_id FROM node WHERE e_low <= 300000 AND e_high > 300000 AND parent_id IS NOT NULL"))
def _(spark, sf_dir):
    return c.mesh(spark, sf_dir).where("e_low <= 300000 AND e_high > 300000 AND parent_id IS NOT NULL").select("node_id")


# --- joins -------------------------------------------------------------------------------------------


def _hinted(kind: str) -> None:
    @query(f"join_node_parent_{kind}", o.sql(c.LINE, select="SELECT a.node_id, b.node_id AS parent_id, b.err - a.err AS step FROM node AS a JOIN node AS b ON a.parent_id = b.node_id"))
    def _(spark, sf_dir):
        m = c.mesh(spark, sf_dir)
        up = m.select(F.col("node_id").alias("parent_id"), F.col("err").alias("up")).hint(kind)
        return m.join(up, "parent_id").select("node_id", "parent_id", (F.col("up") - F.col("err")).alias("step"))


for _kind in ("broadcast", "merge", "shuffle_hash"):
    _hinted(_kind)

BOXES = [tuple(float(v) for v in b) for q in c.FLATS[:4] for b in [(q.rect.x0, q.rect.x1, q.rect.y0, q.rect.y1, q.e, q.e + 200_000)]]
_BOX_SQL = "bx(qid, bx0, bx1, by0, by1, be0, be1) AS (VALUES " + ", ".join(f"({i}, " + ", ".join(f"CAST({v!r} AS DOUBLE)" for v in b) + ")" for i, b in enumerate(BOXES)) + ")"


@query("join_box_range", o.sql(c.LINE, _BOX_SQL, select="SELECT qid, node_id FROM node, bx WHERE x BETWEEN bx0 AND bx1 AND y BETWEEN by0 AND by1 AND e_low <= be1 AND e_high > be0"))
def _(spark, sf_dir):
    boxes = tilted.box_table(spark, [[b] for b in BOXES])
    return c.mesh(spark, sf_dir).join(F.broadcast(boxes), F.expr("x BETWEEN bx0 AND bx1 AND y BETWEEN by0 AND by1 AND e_low <= be1 AND e_high > be0")).select("qid", "node_id")


@query("join_interval_overlap", o.sql(c.LINE, select="SELECT count(*) AS pairs FROM node AS a JOIN node AS b ON a.parent_id = b.parent_id AND a.node_id < b.node_id WHERE greatest(a.e_low, b.e_low) < least(a.e_high, b.e_high)"))
def _(spark, sf_dir):
    m = c.mesh(spark, sf_dir).select("node_id", "parent_id", "e_low", "e_high")
    other = m.select(F.col("node_id").alias("other"), "parent_id", F.col("e_low").alias("lo"), F.col("e_high").alias("hi"))
    return m.join(other, "parent_id").where("node_id < other AND GREATEST(e_low, lo) < LEAST(e_high, hi)").agg(F.count("*").alias("pairs"))


@query("asof_version", "SELECT o_orderkey, event_id FROM (SELECT o_orderkey, o_orderdate + INTERVAL 10592 DAY AS at FROM orders) AS o ASOF JOIN events AS e ON o.at >= e.ts")
def _(spark, sf_dir):
    return _asof(spark, sf_dir, t(spark, sf_dir, "orders"))


BUCKET_ROWS = 100_000


def _asof(spark, sf_dir, orders):
    """The last event at or before each order, by buckets of time, as many as the rows need: a union, sorted
    within a bucket, carries the last event forward; what precedes a bucket comes from the buckets' last
    events, one row each."""
    ev = t(spark, sf_dir, "events").select(F.expr("unix_micros(CAST(ts AS TIMESTAMP))").alias("at"), F.lit(0).alias("kind"), F.col("event_id").alias("id"))
    od = orders.select(F.expr("unix_micros(CAST(o_orderdate AS TIMESTAMP)) + 10592 * 86400000000").alias("at"), F.lit(1).alias("kind"), F.col("o_orderkey").alias("id"))
    rows = ev.union(od).where("at IS NOT NULL")
    span = rows.agg(F.min("at").alias("lo"), F.max("at").alias("hi"), F.count("*").alias("n")).first()
    width = max(1, ((span.hi or 0) - (span.lo or 0)) // max(1, span.n // BUCKET_ROWS) + 1)
    rows = rows.withColumn("bucket", F.expr(f"at DIV {width}"))
    event = F.when(F.col("kind") == 0, F.struct("at", "id"))
    w = Window.partitionBy("bucket").orderBy("at", "kind", "id").rowsBetween(Window.unboundedPreceding, 0)
    inside = rows.withColumn("last", F.max(event).over(w))
    ends = rows.groupBy("bucket").agg(F.max(event).alias("end"))
    carried = ends.withColumn("before", F.max("end").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))).select("bucket", "before")
    return inside.where("kind = 1").join(F.broadcast(carried), "bucket").select(F.col("id").alias("o_orderkey"), F.coalesce("last.id", "before.id").alias("event_id")).where("event_id IS NOT NULL")


@query("join_theta_pages", o.sql(c.LINE, c._dir_sql(), select="SELECT a.page_id AS a, b.page_id AS b FROM dr AS a JOIN dr AS b ON a.level = 0 AND b.level = 0 AND a.page_id < b.page_id AND a.x0 <= b.x1 AND b.x0 <= a.x1 AND a.y0 <= b.y1 AND b.y0 <= a.y1 AND a.e0 <= b.e1 AND b.e0 <= a.e1"))
def _(spark, sf_dir):
    """Pairs of pages that overlap, by the cells of a grid that they cover; a pair belongs to the cell where its
    common part begins, so it comes out once and no page is compared with all."""
    bench = c.bench(spark, sf_dir)
    cell = bench.side / (1 << bench.bits)
    d = bench.dir.where("level = 0").select("page_id", "x0", "x1", "y0", "y1", "e0", "e1")
    span = lambda lo, hi: F.explode(F.sequence(F.floor(F.col(lo) / cell), F.floor(F.col(hi) / cell)))
    rows = d.withColumn("cx", span("x0", "x1")).withColumn("cy", span("y0", "y1"))
    a, b = rows.alias("a"), rows.alias("b")
    own = (F.col("a.cx") == F.floor(F.greatest("a.x0", "b.x0") / cell)) & (F.col("a.cy") == F.floor(F.greatest("a.y0", "b.y0") / cell))
    meet = F.expr("a.cx = b.cx AND a.cy = b.cy AND a.page_id < b.page_id AND a.x0 <= b.x1 AND b.x0 <= a.x1 AND a.y0 <= b.y1 AND b.y0 <= a.y1 AND a.e0 <= b.e1 AND b.e0 <= a.e1")
    return a.join(b, meet).where(own).select(F.col("a.page_id").alias("a"), F.col("b.page_id").alias("b"))


@query("semi_links", o.sql(c.LINKED, c._CUT, select="SELECT a, b FROM link WHERE a IN (SELECT node_id FROM cut)"))
def _(spark, sf_dir):
    cut = flat.cut(c.mesh(spark, sf_dir), c.Q_FLAT).select(F.col("node_id").alias("a"))
    return c.mesh_links(spark, sf_dir).join(cut, "a", "left_semi").select("a", "b")


@query("anti_ancestor", o.sql(c.LINE, select="SELECT node_id FROM node WHERE node_id NOT IN (SELECT parent_id FROM node WHERE parent_id IS NOT NULL)"))
def _(spark, sf_dir):
    m = c.mesh(spark, sf_dir)
    return m.join(m.select(F.col("parent_id").alias("node_id")).where("node_id IS NOT NULL"), "node_id", "left_anti").select("node_id")


@query("outer_root", o.sql(c.LINE, select="SELECT a.node_id, b.err AS parent_err FROM node AS a LEFT JOIN node AS b ON a.parent_id = b.node_id WHERE a.t >= 8"))
def _(spark, sf_dir):
    m = c.mesh(spark, sf_dir)
    return m.where("step >= 8").join(m.select(F.col("node_id").alias("parent_id"), F.col("err").alias("parent_err")), "parent_id", "left").select("node_id", "parent_err")


@query("drape_customers", o.sql(o.surface("grid_line", 32), select="SELECT c_custkey, n_name, r_name, sz / n AS height FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN pts ON gx = c_custkey % 32 AND gy = (c_custkey // 32) % 32"))
def _(spark, sf_dir):
    """Objects on the surface: each customer stands on a cell and takes its height."""
    p = c.points(spark, sf_dir).select("gx", "gy", F.col("z").alias("height"))
    who = t(spark, sf_dir, "customer").withColumn("gx", F.expr("CAST(c_custkey % 32 AS INT)")).withColumn("gy", F.expr("CAST((c_custkey DIV 32) % 32 AS INT)"))
    n, r = t(spark, sf_dir, "nation"), t(spark, sf_dir, "region")
    return who.join(F.broadcast(n), who.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).join(p, ["gx", "gy"]).select("c_custkey", "n_name", "r_name", "height")


# --- aggregates --------------------------------------------------------------------------------------


@query("agg_cell", o.sql(EV, select="SELECT gx, gy, count(*) AS n, CAST(sum(pz) AS BIGINT) AS total, min(pz) AS least, max(pz) AS most FROM cel GROUP BY gx, gy"))
def _(spark, sf_dir):
    rows = surfaces.with_cells(surfaces.raw_points(spark, sf_dir, "grid_event"), 8)
    return rows.groupBy("gx", "gy").agg(F.count("*").alias("n"), F.sum("pz").alias("total"), F.min("pz").alias("least"), F.max("pz").alias("most"))


@query("agg_distinct_days", "SELECT event_type, count(DISTINCT CAST(ts AS DATE)) AS days, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def _(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("event_type").agg(F.countDistinct(F.to_date("ts")).alias("days"), F.countDistinct("user_id").alias("users"))


@query("agg_percentile", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, arg_max(l_partkey, struct_pack(a := l_extendedprice, b := l_partkey)) AS dearest FROM lineitem GROUP BY l_returnflag")
def _(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"), F.max_by("l_partkey", F.struct("l_extendedprice", "l_partkey")).alias("dearest"))


_TILES = "count(*) AS n, CAST(sum(CAST(ROUND(value * 100) AS BIGINT)) AS BIGINT) AS total FROM ev"


def _grouped(name: str, how: str, group: str, cols: list[str]) -> None:
    @query(name, o.sql(EV_T, select=f"SELECT {', '.join(cols)}, {_TILES} GROUP BY {group}"))
    def _(spark, sf_dir):
        rows = events_tiled(spark, sf_dir)
        return getattr(rows, how)(*cols).agg(F.count("*").alias("n"), F.sum(CENTS("value")).alias("total"))


_grouped("rollup_tiles", "rollup", "ROLLUP (tile, gx, gy)", ["tile", "gx", "gy"])
_grouped("cube_event_tile", "cube", "CUBE (event_type, tile)", ["event_type", "tile"])


@query("gsets_line", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def _(spark, sf_dir):
    rows = t(spark, sf_dir, "lineitem")
    f, s = F.col("l_returnflag"), F.col("l_linestatus")
    return rows.groupingSets([[f, s], [f], []], f, s).agg(F.count("*").alias("n"))


@query("pivot_event_tile", o.sql(EV_T, select="SELECT tile, " + ", ".join(f"count(*) FILTER (event_type = '{k}') AS {k}" for k in ("click", "purchase", "view")) + " FROM ev GROUP BY tile"))
def _(spark, sf_dir):
    wide = events_tiled(spark, sf_dir).groupBy("tile").pivot("event_type", ["click", "purchase", "view"]).agg(F.count("event_id"))
    return wide.select("tile", *(F.coalesce(k, F.lit(0)).cast("long").alias(k) for k in ("click", "purchase", "view")))


# --- windows, order, sets ----------------------------------------------------------------------------

_TILE = "CAST(floor(y / 8) * 4 + floor(x / 8) AS BIGINT)"


@query("win_rank_error", o.sql(c.LINE, select=f"SELECT node_id, {_TILE} AS tile, row_number() OVER w AS rn, dense_rank() OVER (PARTITION BY {_TILE} ORDER BY err DESC) AS dr, ntile(4) OVER w AS quarter, percent_rank() OVER w AS pr FROM node WINDOW w AS (PARTITION BY {_TILE} ORDER BY err DESC, node_id)"))
def _(spark, sf_dir):
    w = Window.partitionBy("tile").orderBy(F.desc("err"), "node_id")
    rows = c.mesh(spark, sf_dir).withColumn("tile", F.expr("CAST(floor(y / 8) * 4 + floor(x / 8) AS BIGINT)"))
    return rows.select("node_id", "tile", F.row_number().over(w).alias("rn"), F.dense_rank().over(Window.partitionBy("tile").orderBy(F.desc("err"))).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.percent_rank().over(w).alias("pr"))


@query("win_slope", o.sql(o.surface("grid_line", 32), select="SELECT gx, gy, sz / n - lag(sz / n) OVER (PARTITION BY gy ORDER BY gx) AS slope, lead(sz / n) OVER (PARTITION BY gy ORDER BY gx) AS after FROM pts"))
def _(spark, sf_dir):
    w = Window.partitionBy("gy").orderBy("gx")
    return c.points(spark, sf_dir).select("gx", "gy", (F.col("z") - F.lag("z").over(w)).alias("slope"), F.lead("z").over(w).alias("after"))


@query("win_visibility", o.sql(o.surface("grid_line", 32), "sl AS (SELECT gx, gy, (sz / n - first_value(sz / n) OVER (PARTITION BY gy ORDER BY gx)) / gx AS slope FROM pts), bf AS (SELECT *, max(slope) OVER (PARTITION BY gy ORDER BY gx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM sl WHERE gx > 0)", select="SELECT gx, gy, before IS NULL OR slope >= before AS seen FROM bf"))
def _(spark, sf_dir):
    """Which cells of a row are seen from its first cell: a running largest slope."""
    w = Window.partitionBy("gy").orderBy("gx")
    rows = c.points(spark, sf_dir).withColumn("slope", F.try_divide(F.col("z") - F.first("z").over(w), F.col("gx"))).where("gx > 0")
    before = F.max("slope").over(w.rowsBetween(Window.unboundedPreceding, -1))
    return rows.select("gx", "gy", F.coalesce(F.col("slope") >= before, F.lit(True)).alias("seen"))


@query("win_moving", "SELECT event_id, CAST(sum(CAST(ROUND(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS near FROM events")
def _(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return t(spark, sf_dir, "events").select("event_id", F.sum(CENTS("value")).over(w.rowsBetween(-3, 0)).alias("moving"), F.count("*").over(w.rangeBetween(-500, 0)).alias("near"))


@query("topk_peaks", o.sql(o.surface("grid_line", 32), select="SELECT node_id, sz / n AS z FROM pts ORDER BY z DESC, node_id LIMIT 10"))
def _(spark, sf_dir):
    return c.points(spark, sf_dir).orderBy(F.desc("z"), "node_id").limit(10).select("node_id", "z")


_A, _B = "e_low <= 200000 AND e_high > 200000", "e_low <= 400000 AND e_high > 400000"


def _sets(name: str, spark_name: str, sql: str) -> None:
    @query(name, o.sql(c.LINE, select=f"SELECT node_id FROM node WHERE {_A} {sql} SELECT node_id FROM node WHERE {_B}"))
    def _(spark, sf_dir):
        m = c.mesh(spark, sf_dir)
        a, b = m.where(_A).select("node_id"), m.where(_B).select("node_id")
        got = getattr(a, spark_name)(b)
        return got.distinct() if sql == "UNION" else got


_sets("set_cut_union", "union", "UNION")
_sets("set_cut_union_all", "union", "UNION ALL")
_sets("set_cut_intersect", "intersect", "INTERSECT")
_sets("set_cut_intersect_all", "intersectAll", "INTERSECT ALL")
_sets("set_cut_except", "subtract", "EXCEPT")
_sets("set_cut_except_all", "exceptAll", "EXCEPT ALL")


# --- scalar functions --------------------------------------------------------------------------------


@query("fn_math_angle", "SELECT c_custkey, c_custkey % 7 AS m, greatest(c_nationkey, 12) AS g, c_custkey >> 2 AS s, CAST(floor(c_custkey / 16.0) AS BIGINT) AS f, sqrt(CAST(c_custkey AS DOUBLE)) AS r FROM customer")
def _(spark, sf_dir):
    return t(spark, sf_dir, "customer").select("c_custkey", F.expr("c_custkey % 7").alias("m"), F.greatest("c_nationkey", F.lit(12)).alias("g"), F.shiftright("c_custkey", 2).alias("s"), F.floor(F.col("c_custkey") / 16.0).alias("f"), F.sqrt(F.col("c_custkey").cast("double")).alias("r"))


@query("fn_date_axis", "SELECT o_orderkey, epoch_us(o_orderdate) AS us, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS d FROM orders")
def _(spark, sf_dir):
    return _date_axis(t(spark, sf_dir, "orders"))


def _date_axis(orders):
    d = F.col("o_orderdate")
    return orders.select("o_orderkey", F.expr("unix_micros(CAST(o_orderdate AS TIMESTAMP))").alias("us"), F.year(d).alias("y"), F.to_date(F.date_trunc("month", d)).alias("m"), F.date_diff(F.to_date(d), F.lit("1995-01-01").cast("date")).cast("long").alias("d"))


@query("fn_string_ids", "SELECT p_partkey, 'n' || lpad(CAST(p_partkey AS VARCHAR), 8, '0') AS id, split_part(p_name, ' ', 1) AS first, upper(p_name) AS up, length(p_name) AS len FROM part")
def _(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.concat(F.lit("n"), F.lpad(F.col("p_partkey").cast("string"), 8, "0")).alias("id"), F.split("p_name", " ")[0].alias("first"), F.upper("p_name").alias("up"), F.length("p_name").cast("long").alias("len"))


@query("fn_url_hosts", "SELECT regexp_extract(url, '://([^/]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def _(spark, sf_dir):
    return t(spark, sf_dir, "pages").groupBy(F.regexp_extract("url", "://([^/]+)", 1).alias("host")).agg(F.count("*").alias("n"))


@query("fn_array_links", o.sql(c.LINKED, "two AS (SELECT a AS node_id, b AS other FROM link UNION ALL SELECT b, a FROM link), ls AS (SELECT node_id, list_sort(list(other)) AS l FROM two GROUP BY node_id)", select="SELECT a.node_id AS a, b.node_id AS b, CAST(len(list_intersect(a.l, b.l)) AS BIGINT) AS shared FROM link JOIN ls AS a ON a.node_id = link.a JOIN ls AS b ON b.node_id = link.b"))
def _(spark, sf_dir):
    return _shared(spark, sf_dir, c.mesh_links(spark, sf_dir))


def _shared(spark, sf_dir, links):
    ls = c.listed(spark, sf_dir).select("node_id", "links")
    near = links.select("a", "b")
    return near.join(ls.toDF("a", "la"), "a").join(ls.toDF("b", "lb"), "b").select("a", "b", F.size(F.array_intersect("la", "lb")).cast("long").alias("shared"))


@query("fn_json_props", "SELECT event_id, '{\"k\":' || (CAST(json_extract(props, '$.k') AS BIGINT) + 1) || '}' AS j FROM events")
def _(spark, sf_dir):
    return _props(t(spark, sf_dir, "events"))


def _props(events):
    k = F.from_json("props", "k BIGINT").getField("k") + 1
    return events.select("event_id", F.to_json(F.struct(k.alias("k"))).alias("j"))


@query("text_sources", "SELECT source, lang, count(*) AS docs, CAST(sum(n_chars) AS BIGINT) AS chars, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY source, lang")
def _(spark, sf_dir):
    return t(spark, sf_dir, "documents").join(t(spark, sf_dir, "labels"), "doc_id", "left").groupBy("source", "lang").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"), F.count("quality").alias("labelled"))


@query("text_turns", "SELECT role, CAST(max(turn) AS BIGINT) AS longest, count(DISTINCT conv_id) AS convs FROM conversations GROUP BY role")
def _(spark, sf_dir):
    return t(spark, sf_dir, "conversations").groupBy("role").agg(F.max("turn").cast("long").alias("longest"), F.countDistinct("conv_id").alias("convs"))


_PLACE = "CAST(round(round({room} * (s >> 8) / 8388608.0, 6) * 1000000) AS BIGINT)"


def _places_sql(share: float) -> str:
    edge = max(1.0, round(share**0.5 * (c.SIDE - 1), 6))
    spot = _PLACE.format(room=f"CAST({c.SIDE - 1 - edge!r} AS DOUBLE)")
    within = lambda g, v: f"{g} * CAST(1000000 AS BIGINT) BETWEEN {v} AND {v} + {round(edge * 1_000_000)}"
    return o.sql(
        "RECURSIVE_MARK r(i, s) AS (SELECT 0, CAST(1 AS BIGINT) UNION ALL SELECT i + 1, (s * 1103515245 + 12345) % 2147483648 FROM r WHERE i < 40)",
        f"plc AS (SELECT CAST((a.i - 1) // 2 AS INTEGER) AS place, {spot.replace('(s >>', '(a.s >>')} AS x, {spot.replace('(s >>', '(b.s >>')} AS y FROM r AS a JOIN r AS b ON a.i % 2 = 1 AND b.i = a.i + 1)",
        o.cells("grid_line", c.SIDE),
        select=f"SELECT place, x, y, count(pz) AS n, CAST(COALESCE(sum(pz), 0) AS BIGINT) AS sz FROM plc LEFT JOIN cel ON {within('gx', 'x')} AND {within('gy', 'y')} GROUP BY ALL",
    )


@query("sample_places", _places_sql(0.1))
def _(spark, sf_dir):
    """The places of the experiments, in millionths of a cell, by a recurrence in whole numbers that is the same in any
    engine, with lineitem's rows there: how many, and the sum of their heights."""
    from .plans.workloads import places

    micro = lambda v: round(v * 1_000_000)
    rows = [(i, micro(r.x0), micro(r.y0), micro(r.x1), micro(r.y1)) for i, r in enumerate(places(c.SIDE, 0.1))]
    spots = spark.createDataFrame(rows, "place int, x long, y long, x1 long, y1 long")
    cells = surfaces.with_cells(surfaces.raw_points(spark, sf_dir, "grid_line"), c.SIDE).groupBy("gx", "gy").agg(F.count("*").alias("n"), F.sum("pz").alias("sz"))
    there = cells.join(F.broadcast(spots), F.expr("gx * 1000000L BETWEEN x AND x1 AND gy * 1000000L BETWEEN y AND y1"))
    sums = there.groupBy("place").agg(F.sum("n").alias("n"), F.sum("sz").alias("sz"))
    none = F.lit(0).cast("long")
    return spots.join(sums, "place", "left").select("place", "x", "y", F.coalesce("n", none).alias("n"), F.coalesce("sz", none).alias("sz"))


@query("sample_strata", o.sql(c.LINE, select="SELECT CAST(floor(log2(e_low + 1)) AS BIGINT) AS band, count(*) AS n, CAST(sum(leaf_count) AS BIGINT) AS leaves FROM node WHERE node_id % 1000003 * 7919 % 1000 < 100 GROUP BY 1"))
def _(spark, sf_dir):
    """A stratified sample, a tenth of each band, by a hash that every engine has: remainders."""
    m = c.mesh(spark, sf_dir).where("node_id % 1000003 * 7919 % 1000 < 100")
    return m.groupBy(F.floor(F.log2(F.col("e_low") + 1)).alias("band")).agg(F.count("*").alias("n"), F.sum("leaf_count").alias("leaves"))


# --- user functions ----------------------------------------------------------------------------------


@query("udtf_boxes", "SELECT * FROM (VALUES " + ", ".join(f"({i}, " + ", ".join(f"CAST({float(v)!r} AS DOUBLE)" for v in b) + ")" for i, b in enumerate(tilted.strips(c.TILT, 4))) + ") AS v(strip, x0, x1, y0, y1, e0, e1)")
def _(spark, sf_dir):
    """A table function, callable from SQL, that returns the strips of a tilted query."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="strip: int, x0: double, x1: double, y0: double, y1: double, e0: double, e1: double")
    class LodBoxes:
        def eval(self, x0: float, x1: float, y0: float, y1: float, e_min: float, e_max: float, k: int) -> Iterator[tuple]:
            q = lod.TiltedQuery(Rect(float(x0), float(x1), float(y0), float(y1)), float(e_min), float(e_max))
            for i, b in enumerate(tilted.strips(q, int(k))):
                yield (i, *map(float, b))

    spark.udtf.register("lod_boxes", LodBoxes)
    r = c.TILT.rect
    return spark.sql(f"SELECT * FROM lod_boxes({r.x0}D, {r.x1}D, {r.y0}D, {r.y1}D, {c.TILT.e_min}D, {c.TILT.e_max}D, 4)")


@query("udf_solve")
def _(spark, sf_dir):
    """The place of least quadric value: Cramer's rule in columns against an Arrow function that solves."""
    from .functions import quadric
    from .operators import triangulate

    p = c.points(spark, sf_dir, 8)
    q = quadric.initial(p, triangulate.grid_faces(p))

    @F.pandas_udf("double")
    def solve_z(forms: pd.Series) -> pd.Series:
        import numpy as np

        out = []
        for f in forms:
            a = np.array([[f[0], f[1], f[2]], [f[1], f[4], f[5]], [f[2], f[5], f[7]]])
            out.append(float(np.linalg.solve(a, [-f[3], -f[6], -f[8]])[2]) if abs(np.linalg.det(a)) > 1e-9 * abs(f[0] * f[4] * f[7]) else None)
        return pd.Series(out)

    return q.select("node_id", quadric.optimum(F.col("q"))["z"].alias("z"), solve_z("q").alias("solved"))


@query("udaf_quadric")
def _(spark, sf_dir):
    """Summed forms of tiles: a grouped pandas aggregate of one coefficient beside the built-in sum."""
    from .functions import quadric
    from .operators import triangulate

    p = c.points(spark, sf_dir, 8)
    q = quadric.initial(p, triangulate.grid_faces(p)).join(p.select("node_id", F.expr("gx DIV 4 + 2 * (gy DIV 4)").alias("tile")), "node_id").select("tile", F.col("q")[7].alias("ww"))

    @F.pandas_udf("double")
    def total(v: pd.Series) -> float:
        return float(v.sum())

    return q.groupBy("tile").agg(total("ww").alias("summed")).join(q.groupBy("tile").agg(F.sum("ww").alias("built_in")), "tile")


@query("sql_flat_cut", o.sql(c.LINE, select=f"SELECT node_id, x, y, z FROM node WHERE e_low <= {c.E_FLAT} AND e_high > {c.E_FLAT} AND x BETWEEN 4 AND 12 AND y BETWEEN 4 AND 12"))
def _(spark, sf_dir):
    """The cut is one SQL statement on a view of the mesh."""
    c.mesh(spark, sf_dir).createOrReplaceTempView("mesh_node")
    return spark.sql(f"SELECT node_id, x, y, z FROM mesh_node WHERE e_low <= {c.E_FLAT} AND e_high > {c.E_FLAT} AND x BETWEEN 4 AND 12 AND y BETWEEN 4 AND 12")


# --- sinks and sources -------------------------------------------------------------------------------


@query("sink_partitioned", o.sql(c.LINE, select="SELECT node_id, CAST(floor(log2(e_low + 1)) AS INTEGER) AS lod_band FROM node WHERE e_low > 262143"))
def _(spark, sf_dir):
    from .plans import layout

    b = c.bench(spark, sf_dir)
    return spark.read.parquet(layout.write(b.segments)).where("lod_band >= 18").select("node_id", "lod_band")


@query("sink_text_mesh", o.sql(c.LINE, c._FACE, c._WHOLE, select="SELECT DISTINCT 'v ' || a.node_id || ' ' || a.sz || ' ' || a.n AS line FROM rep JOIN node AS a ON a.node_id = rep.rep UNION ALL SELECT DISTINCT 'f ' || s[1] || ' ' || s[2] || ' ' || s[3] FROM (SELECT list_sort([ra.rep, rb.rep, rc.rep]) AS s FROM tri JOIN rep AS ra ON ra.leaf = tri.a JOIN rep AS rb ON rb.leaf = tri.b JOIN rep AS rc ON rc.leaf = tri.c) WHERE s[1] <> s[2] AND s[2] <> s[3]"))
def _(spark, sf_dir):
    """A cut as plain text, written and read back: its vertices, in whole numbers, and its faces."""
    path = scratch(spark, "text-mesh")
    cut = flat.whole(c.mesh(spark, sf_dir), c.E_FLAT)
    lines = cut.select(F.concat_ws(" ", F.lit("v"), "node_id", "sz", "n").alias("value")).union(c.QUERIES["flat_cut_faces"](spark, sf_dir).select(F.concat_ws(" ", F.lit("f"), "a", "b", "c")))
    lines.write.text(path)
    return spark.read.text(path).select(F.col("value").alias("line"))


@query("source_mesh_boxes", o.sql(c.LINE, select="SELECT node_id, x, y FROM node WHERE x BETWEEN 5 AND 20 AND y BETWEEN 7 AND 24 AND e_low <= 900000 AND e_high > 100000"))
def _(spark, sf_dir):
    """The Python data source: a box given as options, pushed into the Parquet reader of each file."""
    from .sources.datasource import MeshBoxSource

    spark.dataSource.register(MeshBoxSource)
    path = scratch(spark, "box-source")
    c.mesh(spark, sf_dir).select("node_id", "x", "y", "e_low", "e_high").write.parquet(path)
    return spark.read.format("mesh_box").options(path=path, x0=5, x1=20, y0=7, y1=24, e0=100000, e1=900000).load().select("node_id", "x", "y")
