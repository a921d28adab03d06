"""Invariants and worked examples of the mesh engine."""

import math
import random

import pytest
from pyspark.sql import functions as F

from meshlod.functions import lod, quadric
from meshlod.functions.lod import FlatQuery, Rect, TiltedQuery, query_table
from meshlod.operators import baselines, collapse, faces, flat, labels, links, normalize, refine, tilted, triangulate
from meshlod.plans import costmodel, layout, metrics, workloads
from meshlod.sources import surfaces

SF = "/root/testdata/sf0.001"
INF = float("inf")

# The worked tree of FIXTURES.md: leaves 1-8, inner 9-15.
CHILDREN = {9: (1, 2), 10: (9, 3), 11: (5, 6), 12: (4, 11), 13: (8, 12), 14: (10, 7), 15: (14, 13)}
RAW = {9: 1.0, 10: 3.0, 11: 4.0, 12: 5.0, 13: 6.0, 14: 8.0, 15: 7.0}
PLACE = {1: (2, 2), 2: (4, 2), 3: (0, 2), 4: (3, 0), 5: (5, 0), 6: (6, 2), 7: (3, 4), 8: (6, 4)}
EDGES = [(1, 2), (1, 3), (1, 4), (1, 7), (2, 4), (2, 5), (2, 6), (2, 7), (3, 4), (3, 7), (4, 5), (5, 6), (6, 7), (6, 8), (7, 8)]
LISTS = {
    1: [2, 3, 4, 7], 2: [1, 4, 5, 6, 7], 3: [1, 4, 7, 9], 4: [1, 2, 3, 5, 9, 10, 11], 5: [2, 4, 6, 9, 10], 6: [2, 5, 7, 8, 9, 10], 7: [1, 2, 3, 6, 8, 9, 10, 11, 12, 13], 8: [6, 7, 11, 12],
    9: [3, 4, 5, 6, 7], 10: [4, 5, 6, 7, 11, 12, 13], 11: [4, 7, 8, 10], 12: [7, 8, 10], 13: [7, 10],
}
CUTS = {0.0: [1, 2, 3, 4, 5, 6, 7, 8], 1.0: [3, 4, 5, 6, 7, 8, 9], 3.0: [4, 5, 6, 7, 8, 10], 4.0: [4, 7, 8, 10, 11], 5.0: [7, 8, 10, 12], 6.0: [7, 10, 13], 8.0: [15]}


@pytest.fixture(scope="module")
def toy(spark):
    count = {i: 1 for i in range(1, 9)}
    place = dict(PLACE)
    for i, (a, b) in CHILDREN.items():
        count[i] = count[a] + count[b]
        place[i] = tuple((place[a][k] * count[a] + place[b][k] * count[b]) / count[i] for k in (0, 1))
    rows = [(i, float(place[i][0]), float(place[i][1]), 0.0, RAW.get(i, 0.0), *CHILDREN.get(i, (None, None)), count[i]) for i in range(1, 16)]
    nodes = spark.createDataFrame(rows, "node_id long, x double, y double, z double, raw_err double, left_id long, right_id long, leaf_count long")
    nodes = normalize.intervals(normalize.monotone(labels.with_parents(nodes)))
    return labels.footprints(labels.nesting(nodes)).cache()


@pytest.fixture(scope="module")
def toy_edges(spark):
    return spark.createDataFrame(EDGES, "a long, b long")


def ids(df):
    return sorted(r.node_id for r in df.collect())


def test_worked_example(toy, toy_edges):
    rows = {r.node_id: r for r in toy.collect()}
    assert rows[15].err == 8.0 and rows[15].e_high == INF and rows[14].e_low == rows[14].e_high == 8.0
    assert all(rows[i].err == 0 for i in range(1, 9))
    listed = links.lists(toy, links.similar(toy, toy_edges).cache()).cache()
    assert {r.node_id: r.links for r in listed.collect() if r.links} == LISTS
    for e, want in CUTS.items():
        assert ids(flat.whole(listed, e)) == want
    assert links.all_levels(toy, toy_edges).count() == 50
    for i, (a, b) in CHILDREN.items():  # labels nest
        for k in (a, b):
            assert rows[i].enter < rows[k].enter <= rows[k].leave <= rows[i].leave
    root = rows[15]
    assert (root.fx0, root.fx1, root.fy0, root.fy1) == (0.0, 6.0, 0.0, 4.0)


def test_closure_rules(toy, toy_edges):
    """A pair's ancestors below the common ancestor are joined too, and some child of each inner end."""
    pairs = {(r.a, r.b) for r in links.all_levels(toy, toy_edges).collect()}
    both = pairs | {(b, a) for a, b in pairs}
    parent = {k: i for i, kids in CHILDREN.items() for k in kids}

    def up(i):
        out = []
        while i in parent:
            i = parent[i]
            out.append(i)
        return out

    for a, b in both:
        common = set(up(a)) & set(up(b))
        assert all((a, x) in both for x in up(b) if x not in common and x not in up(a))
        if b in CHILDREN:
            assert any((a, k) in both for k in CHILDREN[b])


def test_wing_splits_match_set_form(spark, toy, toy_edges):
    rows = [r.asDict() for r in toy.collect()]
    near = {i: [b if a == i else a for a, b in EDGES if i in (a, b)] for i in range(1, 9)}
    wings = {9: (4, 7), 10: (4, 7), 11: (10, None), 12: (10, None), 13: (7, None), 14: (13, None), 15: (None, None)}
    for r in rows:
        r["leaf_edges"] = near.get(r["node_id"], [])
        r["wing_left"], r["wing_right"] = wings.get(r["node_id"], (None, None))
    for e in (0.0, 1.0, 3.0, 4.0, 5.0, 6.0):
        nodes, edges = refine.by_wings(rows, lambda x, y, e=e: e, 15)
        assert sorted(nodes) == CUTS[e]
        active = flat.whole(toy, e).withColumn("qid", F.lit(0))
        lab = toy.select("node_id", "enter")
        pairs = toy_edges.join(lab.toDF("a", "a_enter"), "a").join(lab.toDF("b", "b_enter"), "b").select(F.lit(0).alias("qid"), "a_enter", "b_enter")
        assert {(r.a, r.b) for r in refine.edges(pairs, active).collect()} == edges


@pytest.fixture(scope="module")
def grid(spark):
    p = surfaces.grid(spark, SF, "grid_line", 16).cache()
    m = collapse.schedule(p, 16).cache()
    e = triangulate.grid_edges(p)
    return p, m, e, links.similar(m, e, keep_ties=True).cache()


def test_intervals_tile_every_path(grid):
    _, m, _, _ = grid
    rows = {r.node_id: r for r in m.collect()}
    for r in rows.values():
        if r.left_id is None:
            level = 0.0
            while True:
                assert r.e_low == level
                level = r.e_high
                if r.parent_id is None:
                    break
                r = rows[r.parent_id]
            assert level == INF


def test_cut_covers_and_is_planar(grid):
    p, m, e, ties = grid
    alive = ties.where("lo < hi").cache()
    n = p.count()
    total = p.agg(F.sum("sz")).first()[0]
    top = m.agg(F.max("err")).first()[0]
    for level in (0.0, top * 0.1, top * 0.5, top):
        cut = flat.whole(m, level).cache()
        assert tuple(cut.agg(F.sum("leaf_count"), F.sum("sz")).first()) == (n, total)
        edges = flat.edges_of_links(alive, cut, level)
        active = cut.withColumn("qid", F.lit(0))
        lab = m.select("node_id", "enter")
        again = e.join(lab.toDF("a", "a_enter"), "a").join(lab.toDF("b", "b_enter"), "b").select(F.lit(0).alias("qid"), "a_enter", "b_enter")
        assert {tuple(r) for r in edges.collect()} == {(r.a, r.b) for r in refine.edges(again, active).collect()}
    cut = flat.whole(m, 0.0)
    tri = triangulate.grid_faces(p)
    assert p.count() - e.count() + tri.count() == 1
    assert faces.by_angle(cut, e).count() == tri.count()


def test_tilted_plans_agree_with_the_walk(spark, grid):
    _, m, e, ties = grid
    top = m.agg(F.max("err")).first()[0]
    whole = TiltedQuery(Rect(0.0, 15.0, 0.0, 15.0), top * 0.05, top * 0.6)
    inner = TiltedQuery(Rect(3.0, 12.0, 2.0, 13.0), top * 0.02, top * 0.7, 1.0, 0.0)
    q = query_table(spark, [whole, inner])
    exact = baselines.walk(m, q).where("final").cache()
    for k in (1, 2, 8):
        got = metrics.agreement(tilted.staircase(m, [whole, inner], k), exact, ["qid", "node_id"]).first()
        assert got.missing == 0 and got.extra <= 0.05 * got.both
    res = tilted.resolved(m, q).cache()
    assert metrics.agreement(res.where("qid = 0"), exact.where("qid = 0"), ["node_id"]).first()[:2] == (0, 0)
    lab = m.select("node_id", "enter")
    finest = e.join(lab.toDF("a", "a_enter"), "a").join(lab.toDF("b", "b_enter"), "b").select(F.lit(0).alias("qid"), "a_enter", "b_enter")
    want = {(r.a, r.b) for r in refine.edges(finest, res.where("qid = 0")).collect()}
    assert {(r.a, r.b) for r in tilted.resolved_edges(m, ties, res).where("qid = 0").collect()} == want
    assert {(r.a, r.b) for r in tilted.cut_edges(m, ties, [whole], 1).collect()} == want
    rows = [tilted.staircase_fetch(m, [whole], k)[0].count() for k in (1, 2, 4, 8)]
    assert rows == sorted(rows, reverse=True) and res.where("qid = 0").count() <= rows[-1]
    tree = baselines.lod_quadtree(m, query_table(spark, [whole])).count()
    assert rows[0] <= tree


def test_cost_algebra():
    rng = random.Random(4)
    sides = [(rng.random() / 4, rng.random() / 4, rng.random() / 4) for _ in range(50)]
    stats = costmodel.Stats.from_nodes(sides)
    x, y, z = 0.4, 0.7, 0.5
    direct = sum((x + w) * (y + h) * (z + d) for w, h, d in sides)
    assert math.isclose(stats.pages(x, y, z), direct)
    for t in (0.3, 0.5, 0.8):
        parts = [(x, y * t, z * t), (x, y * (1 - t), z * (1 - t))]
        saved = costmodel.gain_area(y, z, [(b, c) for _, b, c in parts])
        assert math.isclose(stats.benefit((x, y, z), parts), stats.benefit_reduced(x, saved), abs_tol=1e-9)
    assert costmodel.best_split(y, z) == 0.5
    small = costmodel.Stats.from_nodes([(0.01, 0.01, 0.01)] * 500)
    q = TiltedQuery(Rect(0.0, 60.0, 0.0, 60.0), 0.0, 80.0)
    space = costmodel.Space(100.0, 100.0, 100.0)
    k, real = costmodel.plan_boxes(q, small, space), costmodel.best_k(q, small, space)
    assert k / 2 <= real <= 2 * k
    assert costmodel.plan_boxes(TiltedQuery(q.rect, 5.0, 5.0), small, space) == 1


def test_pages_are_found_and_pruned(spark, grid):
    _, m, _, _ = grid
    top = m.agg(F.max("err")).first()[0]
    b = workloads.Bench(m, 16, top, top * 0.3)
    box = tilted.box_table(spark, [[(2.0, 9.0, 3.0, 11.0, top * 0.1, top * 0.2)]])
    pages = layout.search(b.dir, box)
    want = ids(m.where(f"x BETWEEN 2 AND 9 AND y BETWEEN 3 AND 11 AND e_low <= {top * 0.2} AND e_high > {top * 0.1}"))
    kept = layout.read(b.segments, pages.where("level = 0")).where(f"x BETWEEN 2 AND 9 AND y BETWEEN 3 AND 11 AND e_low <= {top * 0.2} AND e_high > {top * 0.1}")
    assert ids(kept) == want
    counted = metrics.page_accesses(pages).first()
    assert 0 < counted.data_pages <= b.dir.where("level = 0").count()
    assert b.dir.where("level = 3").count() == 1
    path = layout.write(b.segments)
    plan = spark.read.parquet(path).where("lod_band = 0 AND x > 3 AND e_low <= 5")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(lod_band" in plan and "GreaterThan(x" in plan
    query = flat.cut(spark.read.parquet(path), FlatQuery(Rect(1.0, 5.0, 1.0, 5.0), 10.0)).select("node_id", "x")
    text = query._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in text and "Exchange" not in text and "links" not in text


def test_method_order(spark, grid):
    """What the experiments show: fewer pages for the link mesh; strips read fewer rows than one box."""
    p, m, _, _ = grid
    top, mean = m.agg(F.max("err"), F.avg("err")).first()
    b = workloads.Bench(m, 16, top, mean)
    flat_rows = {r.method: r for r in workloads.roi_flat(b, p, (0.2,), 4).collect()}
    assert flat_rows["link_mesh"].pages <= min(flat_rows[k].pages for k in ("tree_walk", "tree_quadtree"))
    assert flat_rows["link_mesh"].rows_read <= min(flat_rows[k].rows_read for k in ("tree_walk", "tree_quadtree"))
    rows = {r.method: r for r in workloads.roi_tilted(b, p, (0.5,), 4).collect()}
    assert rows["resolved"].rows_read <= rows["staircase_2"].rows_read <= rows["one_box"].rows_read <= rows["tree_quadtree"].rows_read


@pytest.mark.parametrize("how", ["greedy", "groups"])
def test_builders_keep_everything(spark, how):
    p = surfaces.grid(spark, SF, "grid_event", 8).cache()
    e = triangulate.grid_edges(p)
    m = collapse.finish(getattr(collapse, how)(p, e)).cache()
    assert m.count() == 127 and m.where("parent_id IS NULL").count() == 1
    total = p.agg(F.sum("sz"), F.sum("n")).first()
    for level in (0.0, 3000.0, 9000.0):
        cut = flat.whole(m, level)
        assert tuple(cut.agg(F.sum("sz"), F.sum("n")).first()) == tuple(total)
    bad = m.alias("c").join(m.alias("p"), F.expr("c.parent_id = p.node_id")).where("c.err > p.err OR c.enter <= p.enter OR c.leave > p.leave")
    assert bad.count() == 0


def test_degenerate_surfaces(spark):
    def mesh(z, w, h):
        rows = [(j * (1 << 20) + i, i, j, float(i), float(j), float(z(i, j)), i, j, z(i, j), 1, False) for i in range(w) for j in range(h)]
        p = spark.createDataFrame(rows, "node_id long, gx int, gy int, x double, y double, z double, sx long, sy long, sz long, n long, imputed boolean")
        return p, triangulate.grid_edges(p)

    p, _ = mesh(lambda i, j: 0, 8, 8)
    level = collapse.schedule(p, 8)
    assert flat.whole(level, 0.0).count() == 1  # no error anywhere: the root alone
    p, e = mesh(lambda i, j: 3 * i + 2 * j, 8, 8)
    q = quadric.initial(p, triangulate.grid_faces(p)).join(p, "node_id")
    assert q.select(F.max(F.abs(quadric.value(F.col("q"), F.col("x"), F.col("y"), F.col("z"))))).first()[0] < 1e-9
    p, _ = mesh(lambda i, j: 1000 if (i, j) == (5, 2) else 0, 8, 8)
    spike = collapse.schedule(p, 8)
    assert flat.whole(spike, 400.0).where("z >= 1000").count() == 1
    p, e = mesh(lambda i, j: i * i, 16, 1)
    strip = collapse.greedy(p, e)
    assert strip.count() == 31 and strip.where("wing_left IS NOT NULL OR wing_right IS NOT NULL").count() == 0
    assert ids(flat.cut(level, FlatQuery(Rect(5.0, 4.0, 0.0, 1.0), 0.0))) == [] and flat.whole(level, -1.0).count() == 0


def test_islands_stay_a_forest(spark):
    rows = [(k * (1 << 30) + j * (1 << 20) + i, i + 100 * k, j, float(i + 100 * k), float(j), float(i * j), i + 100 * k, j, i * j, 1, False) for k in (0, 1) for i in range(2) for j in range(2)]
    p = spark.createDataFrame(rows, "node_id long, gx int, gy int, x double, y double, z double, sx long, sy long, sz long, n long, imputed boolean")
    m = collapse.finish(collapse.greedy(p, triangulate.grid_edges(p)))
    assert m.where("parent_id IS NULL").count() == 2 and m.where("parent_id IS NULL AND e_high < double('infinity')").count() == 0


def test_largest_angle():
    q = lod.tilted_by_angle(Rect(0.0, 10.0, 0.0, 10.0), 0.0, 1.0, 500.0, 100.0)
    assert math.isclose(q.e_max, 500.0)
    half = lod.tilted_by_angle(q.rect, 0.0, 0.5, 500.0, 100.0)
    assert 0 < half.e_max < 250.0
    assert math.isclose(lod.theta_max(10.0, 100.0), math.atan2(10.0, 10.0))
