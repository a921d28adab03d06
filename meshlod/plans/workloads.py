"""The experiments: places, sizes, levels and angles, and the cost of every method on them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import materialize
from ..functions.lod import LEVEL_UNIT, FlatQuery, Rect, TiltedQuery, level_sql, query_table, tilted_by_angle
from ..operators import baselines, refine, tilted
from . import costmodel, layout, metrics

ROI_SHARES = (0.01, 0.02, 0.05, 0.10, 0.15, 0.20)
LEVEL_SHARES = (0.005, 0.01, 0.02, 0.05, 0.10, 0.20)
LEVEL_QUANTILES = (0.25, 0.5, 0.75, 0.9)
ANGLE_SHARES = (0.1, 0.25, 0.5, 0.75, 1.0)
PAGE_ROWS = 32
TILE, VIEW = 4, 4
LADDER = (0.0, 0.02, 0.05, 0.1, 0.2, 0.5)


def places(side: int, share: float, n: int = 20, seed: int = 1) -> list[Rect]:
    """``n`` squares of a share of the area, placed by a whole-number recurrence (the same everywhere)."""
    edge = max(1.0, round((share**0.5) * (side - 1), 6))
    room = side - 1 - edge
    out, state = [], seed
    for _ in range(n):
        spot = []
        for _ in range(2):
            state = (state * 1_103_515_245 + 12_345) % (1 << 31)
            spot.append(round(room * (state >> 8) / (1 << 23), 6))
        out.append(Rect(spot[0], spot[0] + edge, spot[1], spot[1] + edge))
    return out


class Bench:
    """A mesh with its two layouts: pages of segments for the link mesh; an octree of points and an index of
    ids for the collapse tree. Both directories and all methods are charged alike: an index page for each
    group of pages that is looked into, a data page for each page, anew in every fetch."""

    def __init__(self, mesh: DataFrame, side: int, top: float, mean: float):
        self.mesh, self.side, self.top, self.mean = mesh, side, top, mean
        self.space = costmodel.Space(side, side, top)
        n = mesh.count()
        self.bits = layout.bits_for(n, PAGE_ROWS)
        self.segments = materialize(layout.pack(mesh, side, self.bits, PAGE_ROWS), "segments")
        self.dir = materialize(layout.directory(self.segments, side, top, self.bits), "directory")
        points, cells = layout.octree(mesh, side, top, layout.octree_depth(n, PAGE_ROWS), PAGE_ROWS)
        self.points = materialize(points.withColumn("id_page", layout.id_page(n)), "octree")
        self.point_dir = materialize(cells, "octree-directory")
        self._vis: DataFrame | None = None

    def boxed(self, name: str, queries: list, ks: list[int]) -> DataFrame:
        """Link mesh by k boxes: pages from the directory, rows from the fetch."""
        spark = self.mesh.sparkSession
        as_tilted = [q if isinstance(q, TiltedQuery) else TiltedQuery(q.rect, q.e, q.e) for q in queries]
        boxes = tilted.box_table(spark, [tilted.strips(q, k) for q, k in zip(as_tilted, ks, strict=True)])
        qs = query_table(spark, as_tilted)
        fetched = tilted.fetch(self.mesh, qs, boxes)
        cost = metrics.page_accesses(layout.search(self.dir, boxes))
        read = fetched.groupBy("qid").agg(F.count("*").alias("rows_read"))
        return cost.join(read, "qid", "left").select(F.lit(name).alias("method"), "qid", (F.col("index_pages") + F.col("data_pages")).alias("pages"), F.coalesce("rows_read", F.lit(0)).cast("long").alias("rows_read"), F.lit(1).cast("long").alias("rounds"))

    def resolved(self, queries: list) -> DataFrame:
        """The label-resolved plan: all candidates, before any is dropped, and the pages that hold one or meet
        the plane; the index is looked into as for one box. Lists hold the labels of their nodes, so
        link ends need no reads."""
        spark = self.mesh.sparkSession
        qs = query_table(spark, queries)
        rows = materialize(tilted.candidates(self.mesh, qs).select("qid", "node_id"), "candidates")
        holding = rows.join(self.segments.select("node_id", "page_id"), "node_id").select("qid", "page_id")
        p = self.dir.where("level = 0").select("page_id", *(F.col(c).alias(f"p_{c}") for c in ("x0", "x1", "y0", "y1", "e0", "e1")))
        meets = f"p_x0 <= x1 AND p_x1 >= x0 AND p_y0 <= y1 AND p_y1 >= y0 AND p_e0 <= {level_sql('LEAST(p_x1, x1)', 'LEAST(p_y1, y1)')} AND p_e1 >= {level_sql('GREATEST(p_x0, x0)', 'GREATEST(p_y0, y0)')}"
        data = holding.union(p.join(F.broadcast(qs), F.expr(meets)).select("qid", "page_id")).distinct().groupBy("qid").agg(F.count("*").alias("data_pages"))
        whole = qs.selectExpr("qid", "0 AS strip", "x0 AS bx0", "x1 AS bx1", "y0 AS by0", "y1 AS by1", "e0 AS be0", "e1 AS be1")
        index = metrics.page_accesses(layout.search(self.dir.where("level > 0"), whole)).select("qid", "index_pages")
        read = rows.groupBy("qid").agg(F.count("*").alias("rows_read"))
        out = index.join(data, "qid", "left").join(read, "qid", "left")
        return out.select(F.lit("resolved").alias("method"), "qid", (F.col("index_pages") + F.coalesce("data_pages", F.lit(0))).cast("long").alias("pages"), F.coalesce("rows_read", F.lit(0)).cast("long").alias("rows_read"), F.lit(1).cast("long").alias("rounds"))

    def _by_id(self, fetched: DataFrame) -> DataFrame:
        """qid, more, steps: pages of rows fetched by id, of the id index and of the data, round by round."""
        at = fetched.select("qid", "node_id", "round").join(self.points.select("node_id", "page_id", "id_page"), "node_id")
        each = at.groupBy("qid", "round").agg((F.countDistinct("page_id") + F.countDistinct("id_page")).alias("p"))
        return each.groupBy("qid").agg(F.sum("p").alias("more"), F.count("*").alias("steps"))

    def walked(self, queries: list) -> DataFrame:
        """Level by level from the root, each level one fetch by id."""
        visited = materialize(baselines.walk(self.mesh, query_table(self.mesh.sparkSession, queries)).select("qid", "node_id", "round"), "visited")
        read = visited.groupBy("qid").agg(F.count("*").alias("rows_read"))
        return self._by_id(visited).join(read, "qid").select(F.lit("tree_walk").alias("method"), "qid", F.col("more").alias("pages"), "rows_read", F.col("steps").alias("rounds"))

    def quadtree(self, queries: list) -> DataFrame:
        """One search of the octree, then the missing nodes by id, a level of the tree in each round."""
        spark = self.mesh.sparkSession
        qs = query_table(spark, queries)
        fetched = materialize(baselines.lod_quadtree(self.mesh, qs), "quadtree")
        boxes = qs.selectExpr("qid", "0 AS strip", "x0 AS bx0", "x1 AS bx1", "y0 AS by0", "y1 AS by1", "e0 AS be0", f"{self.top!r}D AS be1")
        box = metrics.page_accesses(layout.search(self.point_dir, boxes))
        read = fetched.groupBy("qid").agg(F.count("*").alias("rows_read"))
        out = box.join(read, "qid", "left").join(self._by_id(fetched.where("part <> 'box'")), "qid", "left")
        return out.select(F.lit("tree_quadtree").alias("method"), "qid", (F.col("index_pages") + F.col("data_pages") + F.coalesce("more", F.lit(0))).alias("pages"), F.coalesce("rows_read", F.lit(0)).cast("long").alias("rows_read"), (1 + F.coalesce("steps", F.lit(0))).cast("long").alias("rounds"))

    def visible(self, queries: list, points: DataFrame, tile: int = TILE, view: int = VIEW, scheme: str = "indexed_vertical") -> DataFrame:
        """Visibility tree: the view cell's entries, the tree above the chosen copies, and the copies, whole
        whatever the rectangle; the viewer stands at the rectangle's corner."""
        spark = self.mesh.sparkSession
        qs = query_table(spark, queries)
        if self._vis is None:
            self._vis = materialize(baselines.visibility(points, self.side, tile, view), "visibility")
        per, cells = self.side // view, self.side // tile
        views = qs.selectExpr("qid", f"CAST(LEAST({view - 1}, FLOOR(y0 / {per})) * {view} + LEAST({view - 1}, FLOOR(x0 / {per})) AS BIGINT) AS view_cell")
        got = materialize(baselines.visibility_tree(self.mesh, self._vis, qs, views, self.side, tile, [self.top * s for s in LADDER]), "copies")
        stored = views.join(baselines.visibility_pages(self._vis, cells * cells, view * view, scheme), "view_cell").select("qid", "vis_pages")
        data = got.groupBy("qid").agg(F.sum(F.ceil(F.col("nodes") / PAGE_ROWS)).alias("data_pages"), F.sum("nodes").alias("rows_read"))
        out = stored.join(data, "qid", "left").join(baselines.visibility_inner(got, cells), "qid", "left")
        zero = F.lit(0)
        return out.select(F.lit("visibility_tree").alias("method"), "qid", (F.col("vis_pages") + F.coalesce("inner", zero) + F.coalesce("data_pages", zero)).cast("long").alias("pages"), F.coalesce("rows_read", zero).cast("long").alias("rows_read"), F.lit(2).cast("long").alias("rounds"))

    def auto(self, queries: list[TiltedQuery]) -> list[int]:
        stats = costmodel.Stats.of(self.dir)
        return [costmodel.plan_boxes(q, stats, self.space) for q in queries]


def compare(bench: Bench, points: DataFrame, sets: list[tuple[float, list]], flat: bool) -> DataFrame:
    """param, method, pages, rows_read, rounds: means over the places of each parameter value. All
    values and places run as one set of queries for each method."""
    queries = [q for _, qs in sets for q in qs]
    params = [p for p, qs in sets for _ in qs]
    spark = bench.mesh.sparkSession
    parts = [bench.boxed("link_mesh" if flat else "one_box", queries, [1] * len(queries))]
    if not flat:
        parts += [bench.boxed("staircase_2", queries, [2] * len(queries)), bench.boxed("staircase_auto", queries, bench.auto(queries)), bench.resolved(queries)]
    parts += [bench.walked(queries), bench.quadtree(queries), bench.visible(queries, points)]
    names = spark.createDataFrame([(i, float(p)) for i, p in enumerate(params)], "qid int, param double")
    every = reduce(DataFrame.unionByName, parts).join(F.broadcast(names), "qid")
    n = {p: params.count(p) for p in set(params)}
    count = spark.createDataFrame([(float(p), k) for p, k in n.items()], "param double, n int")
    sums = every.groupBy("param", "method").agg(*(F.sum(c).alias(c) for c in ("pages", "rows_read", "rounds"))).join(F.broadcast(count), "param")
    return sums.select("param", "method", *((F.col(c) / F.col("n")).alias(c) for c in ("pages", "rows_read", "rounds")))


def tilt(bench: Bench, rect: Rect, e_min: float, angle: float) -> TiltedQuery:
    """A plane at a share of the largest angle, which the mesh's own largest error gives."""
    return tilted_by_angle(rect, e_min, angle, bench.top, bench.side, unit=LEVEL_UNIT)


def roi_flat(bench: Bench, points: DataFrame, shares=ROI_SHARES, n: int = 20) -> DataFrame:
    return compare(bench, points, [(s, [FlatQuery(r, bench.mean) for r in places(bench.side, s, n)]) for s in shares], True)


def lod_flat(bench: Bench, points: DataFrame, share: float = 0.10, levels=LEVEL_SHARES, n: int = 20) -> DataFrame:
    return compare(bench, points, [(v, [FlatQuery(r, bench.top * v) for r in places(bench.side, share, n)]) for v in levels], True)


def quantile_flat(bench: Bench, points: DataFrame, share: float = 0.10, quantiles=LEVEL_QUANTILES, n: int = 20) -> DataFrame:
    """As ``lod_flat``, at quantiles of the inner nodes' levels: most levels are far below the largest. The
    quantile is the level of the inner node of that rank."""
    inner = bench.mesh.where("left_id IS NOT NULL").select("err")
    ranks = inner.agg(*(F.expr(f"percentile_disc({x}) WITHIN GROUP (ORDER BY err)") for x in quantiles)).first()
    return compare(bench, points, [(v, [FlatQuery(r, e) for r in places(bench.side, share, n)]) for v, e in zip(quantiles, ranks, strict=True)], True)


def roi_tilted(bench: Bench, points: DataFrame, shares=ROI_SHARES, n: int = 20) -> DataFrame:
    return compare(bench, points, [(s, [tilt(bench, r, bench.mean, 0.5) for r in places(bench.side, s, n)]) for s in shares], False)


def emin_tilted(bench: Bench, points: DataFrame, share: float = 0.10, levels=LEVEL_SHARES, n: int = 20) -> DataFrame:
    return compare(bench, points, [(v, [tilt(bench, r, bench.top * v, 0.5) for r in places(bench.side, share, n)]) for v in levels], False)


def angle_tilted(bench: Bench, points: DataFrame, share: float = 0.10, angles=ANGLE_SHARES, n: int = 20) -> DataFrame:
    return compare(bench, points, [(a, [tilt(bench, r, bench.top * 0.01, a) for r in places(bench.side, share, n)]) for a in angles], False)


def k_sweep(bench: Bench, queries: list[TiltedQuery], ks=(1, 2, 4, 8, 16)) -> DataFrame:
    """method, k, pages, est_pages, rows_read, rows_kept, missing, extra: the staircase by its number of strips,
    and the resolved plan (k = 0), whose pages aren't estimated, summed over the queries and compared with
    the walk down the tree."""
    spark = bench.mesh.sparkSession
    q = query_table(spark, queries)
    exact = materialize(baselines.walk(bench.mesh, q).where("final").select("qid", "node_id"), "exact")
    both = lambda kept: metrics.agreement(kept, exact, ["qid", "node_id"]).select("missing", "extra")
    total = lambda df, *cols: df.agg(*(F.sum(c).alias(c) for c in cols))
    out = []
    for k in ks:
        rows = materialize(tilted.staircase_fetch(bench.mesh, queries, k)[0], "fetched")
        kept = materialize(refine.set_form(rows, q).select("qid", "node_id"), "kept")
        boxes = tilted.box_table(spark, [tilted.strips(x, k) for x in queries])
        cost = metrics.page_accesses(layout.search(bench.dir, boxes)).withColumn("pages", F.col("index_pages") + F.col("data_pages")).join(costmodel.estimate(bench.dir, boxes, bench.space), "qid")
        row = total(cost, "pages", "est_pages").crossJoin(rows.agg(F.count("*").alias("rows_read"))).crossJoin(kept.agg(F.count("*").alias("rows_kept"))).crossJoin(both(kept))
        out.append(row.select(F.lit("staircase").alias("method"), F.lit(k).alias("k"), "pages", F.round("est_pages", 4).alias("est_pages"), "rows_read", "rows_kept", "missing", "extra"))
    kept = materialize(tilted.resolved(bench.mesh, q).select("qid", "node_id"), "kept")
    row = total(bench.resolved(queries), "pages", "rows_read").crossJoin(kept.agg(F.count("*").alias("rows_kept"))).crossJoin(both(kept))
    out.append(row.select(F.lit("resolved").alias("method"), F.lit(0).alias("k"), "pages", F.lit(None).cast("double").alias("est_pages"), "rows_read", "rows_kept", "missing", "extra"))
    return reduce(DataFrame.union, out)


def packing_sweep(mesh: DataFrame, side: int, top: float, queries: list, orders=("zorder", "hilbert", "str"), sizes=(16, 32, 64)) -> DataFrame:
    """order, rows_per_page, pages, data_pages: the layout choice on one set of flat queries."""
    spark = mesh.sparkSession
    boxes = tilted.box_table(spark, [[(q.rect.x0, q.rect.x1, q.rect.y0, q.rect.y1, q.e, q.e)] for q in queries])
    n = mesh.count()
    out = []
    for order in orders:
        for size in sizes:
            bits = layout.bits_for(n, size)
            dir_ = layout.directory(materialize(layout.pack(mesh, side, bits, size, order), "packed"), side, top, bits)
            cost = metrics.page_accesses(layout.search(dir_, boxes))
            out.append(cost.agg(F.sum("index_pages").alias("index_pages"), F.sum("data_pages").alias("data_pages")).select(F.lit(order).alias("packing"), F.lit(size).alias("rows_per_page"), "*"))
    return reduce(DataFrame.union, out)
