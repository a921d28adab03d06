"""Builders against plain Python, node by node, and the pieces that they and the layouts are made of."""

import math
import random

import pytest
from pyspark.sql import functions as F

from meshlod.functions import quadric
from meshlod.operators import baselines, collapse, labels, triangulate
from meshlod.plans import layout, workloads
from meshlod.sources import surfaces
from meshlod.streaming import stream

SF = "/root/testdata/sf0.001"
SHOWN = ("node_id", "left_id", "right_id", "wing_left", "wing_right", "leaf_count", "sx", "sy", "sz", "n", "step")


def plain(points, edges, error, placement, forms, both_ends, active=None, made=None):
    """Rounds in memory: every point's least edge, then each tree of picked edges merged greedily among its
    points, while all around it stay."""
    state = active or {r["node_id"]: r for r in points}
    forms = dict(forms or {})
    edges = {(min(a, b), max(a, b)) for a, b in edges}
    made = made if made is not None else []
    number = 0
    while edges:
        whole = collapse.Merger(list(state.values()), edges, error, dict(forms), placement=placement)
        best = {}
        for a, b in edges:
            key = whole.cost(a, b)
            for v in (a, b):
                best[v] = min(best.get(v, key), key)
        picks = [k[1:] for k in best.values()]
        picked = {p for p in picks if not both_ends or picks.count(p) == 2}
        root = {v: v for p in picked for v in p}

        def top(v):
            while root[v] != v:
                v = root[v]
            return v

        for a, b in picked:
            root[max(top(a), top(b))] = min(top(a), top(b))
        groups = {}
        for v in root:
            groups.setdefault(top(v), set()).add(v)
        moved, fresh = {}, {}
        for members in groups.values():
            ring = {w for v in members for w in whole.near[v]} - members
            m = collapse.Merger([state[v] for v in members | ring], [e for e in edges if e[0] in members or e[1] in members], error, {v: forms[v] for v in members | ring if v in forms}, placement=placement)
            m.run(frozenset(ring))
            last = m.made[-1]["node_id"]
            made += [r | {"step": number} for r in m.made]
            fresh[last] = m.p[last]
            forms.update(m.quadrics)
            moved |= dict.fromkeys(members, last)
        state = {v: r for v, r in state.items() if v not in moved} | fresh
        edges = {(min(x, y), max(x, y)) for x, y in ((moved.get(a, a), moved.get(b, b)) for a, b in edges) if x != y}
        number += 1
    return made


def leaf_rows(points):
    return [r.asDict() | {"leaf_count": 1, "min_leaf": r.node_id, "ox": None, "oy": None, "oz": None} for r in points.collect()]


@pytest.fixture(scope="module")
def line(spark):
    p = surfaces.grid(spark, SF, "grid_line", 16).cache()
    e = triangulate.grid_edges(p).cache()
    return p, e, quadric.initial(p, triangulate.grid_faces(p)).cache()


@pytest.mark.parametrize(("how", "error", "placement"), [("groups", "weighted_gap", "mean"), ("groups", "vertical", "midpoint"), ("groups", "quadric", "optimum"), ("rounds", "height_gap", "keep")])
def test_parallel_builders_node_by_node(line, how, error, placement):
    p, e, q = line
    if how == "rounds":
        p, e = p.where("gx < 8 AND gy < 6"), e.join(p.where("gx < 8 AND gy < 6").select(F.col("node_id").alias("a")), "a", "left_semi").join(p.where("gx < 8 AND gy < 6").select(F.col("node_id").alias("b")), "b", "left_semi")
    with_forms = error == "quadric" or placement == "optimum"
    tree = getattr(collapse, how)(p, e, error, placement=placement, quadrics=q if with_forms else None)
    forms = {r.node_id: tuple(r.q) for r in q.collect()} if with_forms else None
    want = plain(leaf_rows(p), [(r.a, r.b) for r in e.collect()], error, placement, forms, how == "rounds")
    got = {r.node_id: r for r in tree.where("left_id IS NOT NULL").collect()}
    assert len(got) == len(want) == p.count() - 1
    for w in want:
        r = got[w["node_id"]]
        assert tuple(r[c] for c in SHOWN) == tuple(w[c] for c in SHOWN)
        assert math.isclose(r.raw_err, w["raw_err"], rel_tol=1e-9, abs_tol=1e-9)
        assert (r.ox is None) == (w["ox"] is None) and (r.ox is None or math.isclose(r.oz, w["oz"], rel_tol=1e-9, abs_tol=1e-9))


def test_tiled_builder_node_by_node(line):
    p, e, _ = line
    rows, edges = leaf_rows(p), [(r.a, r.b) for r in e.collect()]
    at = {r["node_id"]: r for r in rows}
    tile = {v: (r["gx"] // 4, r["gy"] // 4) for v, r in at.items()}
    border = {v for a, b in edges if tile[a] != tile[b] for v in (a, b)}
    made, state, moved = [], {}, {}
    for t in set(tile.values()):
        own = [r for r in rows if tile[r["node_id"]] == t]
        m = collapse.Merger(own, [x for x in edges if tile[x[0]] == tile[x[1]] == t], "weighted_gap")
        m.run(frozenset(border))
        made += m.made
        state |= m.p
        up = {k: r["node_id"] for r in m.made for k in (r["left_id"], r["right_id"])}
        for r in own:
            v = r["node_id"]
            while v in up:
                v = up[v]
            moved[r["node_id"]] = v
    want = plain(rows, [(moved[a], moved[b]) for a, b in edges if moved[a] != moved[b]], "weighted_gap", "mean", None, False, state, made)
    got = {r.node_id: r for r in collapse.tiled(p, e, 4).where("left_id IS NOT NULL").collect()}
    assert len(got) == len(want) == 255
    for w in want:
        assert tuple(got[w["node_id"]][c] for c in SHOWN) == tuple(w[c] for c in SHOWN)


def test_errors_in_columns_equal_those_of_a_merger(line):
    p, e, q = line
    rows, pairs = leaf_rows(p), [(r.a, r.b) for r in e.collect()]
    forms = {r.node_id: tuple(r.q) for r in q.collect()}
    base = collapse._carried(collapse.leaves(p), q)
    for error, placement in (("height_gap", "mean"), ("weighted_gap", "mean"), ("vertical", "mean"), ("vertical", "keep"), ("quadric", "mean"), ("quadric", "midpoint"), ("quadric", "optimum")):
        m = collapse.Merger(rows, pairs, error, dict(forms), placement=placement)
        for r in collapse.edge_errors(base, e, error, placement).collect():
            assert math.isclose(r.err, m.cost(r.a, r.b)[0], rel_tol=1e-9, abs_tol=1e-6), (error, placement)
    for bad in (("steepest", "mean", q), ("quadric", "mean", None), ("vertical", "somewhere", None)):
        with pytest.raises(ValueError):
            collapse.groups(p, e, bad[0], placement=bad[1], quadrics=bad[2])


def test_placements(line):
    """Sums add up whatever the placement; the optimum has the least quadric error."""
    p, e, q = line
    small = "gx < 6 AND gy < 6"
    ids = p.where(small).select("node_id")
    rows, pairs = leaf_rows(p.where(small)), [(r.a, r.b) for r in e.join(ids.toDF("a"), "a", "left_semi").join(ids.toDF("b"), "b", "left_semi").collect()]
    forms = {r.node_id: tuple(r.q) for r in q.join(ids, "node_id").collect()}
    solved = 0
    for a, b in pairs[:40]:
        if collapse.optimum([x + y for x, y in zip(forms[a], forms[b], strict=True)]) is None:
            continue
        solved += 1
        costs = {k: collapse.Merger(rows, pairs, "quadric", dict(forms), placement=k).cost(a, b)[0] for k in collapse.PLACEMENTS}
        assert costs["optimum"] <= min(costs.values()) + 1e-6 * (1 + max(costs.values()))
    assert solved > 20
    for k in collapse.PLACEMENTS:
        m = collapse.Merger(rows, pairs, "weighted_gap", dict(forms), placement=k)
        m.run()
        assert m.made[-1]["leaf_count"] == 36 and m.made[-1]["sz"] == sum(r["sz"] for r in rows) and m.made[-1]["n"] == sum(r["n"] for r in rows)


def test_doubling_on_a_random_forest(spark):
    rng = random.Random(3)
    parent, kids, free = {}, {}, list(range(40))
    for new in range(100, 135):
        a, b = sorted(rng.sample(free, 2))
        kids[new], parent[a], parent[b] = (a, b), new, new
        free = [x for x in free if x not in (a, b)] + [new]
    every = list(range(40)) + list(kids)
    value = {i: rng.randrange(1000) for i in every}

    def below(i):
        return [i] + [x for k in kids.get(i, ()) for x in below(k)]

    rows = [(i, parent.get(i), *kids.get(i, (None, None)), sum(x < 40 for x in below(i)), float(value[i])) for i in every]
    nodes = spark.createDataFrame(rows, "node_id long, parent_id long, left_id long, right_id long, leaf_count long, v double")
    got = {r.node_id: r for r in labels.gather(nodes.withColumn("w", F.col("v")), {"v": "max", "w": "min"}, "values").collect()}
    assert all(got[i].v == max(value[x] for x in below(i)) and got[i].w == min(value[x] for x in below(i)) for i in every)
    lab = {r.node_id: r for r in labels.nesting(nodes).collect()}
    order = []

    def walk(i, depth):
        order.append(i)
        assert lab[i].depth == depth and lab[i].leave - lab[i].enter == len(below(i)) - 1
        for k in kids.get(i, ()):
            walk(k, depth + 1)

    for root in sorted(i for i in every if i not in parent):
        walk(root, 0)
    assert [lab[i].enter for i in order] == list(range(len(every)))
    last = {r.old: r.new for r in labels.tops(nodes.select("node_id", "parent_id")).collect()}
    assert all(i in below(last[i]) and last[i] not in parent for i in every)


def test_layout_grows_with_the_data(spark):
    assert [layout.bits_for(2 * s * s - 1) for s in (16, 32, 64, 128)] == [2, 2, 3, 4]
    rng = random.Random(4)
    rows = [(i, rng.random() * 4 if i % 3 else 1.0, rng.random() * 4 if i % 3 else 1.0, float(i % 50), float(i % 50), float(i % 50 + 1)) for i in range(5000)]
    nodes = spark.createDataFrame(rows, "node_id long, x double, y double, err double, e_low double, e_high double")
    packed = layout.pack(nodes, 4, 3, 16).cache()
    d = layout.directory(packed, 4, 50.0, 3).cache()
    most = max(r["count"] for r in packed.groupBy("page_id").count().collect())
    assert most <= 16 and d.where("level = 0").agg(F.sum("rows")).first()[0] == 5000
    assert d.groupBy("level").count().where("count = 1").count() >= 1
    # A tile that holds a third of all rows gets index pages between its pages and itself.
    hot = packed.groupBy("tile").agg(F.countDistinct("page_id").alias("n")).agg(F.max("n")).first()[0]
    assert hot > layout.FANOUT and d.select(F.max("level")).first()[0] > 4
    points, cells = layout.octree(nodes, 4, 50.0, 6, 16)
    leaves = cells.where("level = 0")
    assert points.count() == 5000 and leaves.agg(F.sum("rows")).first()[0] == 5000
    assert points.groupBy("page_id").count().count() == leaves.count()
    both = points.groupBy("page_id").count().join(leaves, "page_id").where("count <> rows").count()
    assert both == 0 and cells.where("level > 0").count() > 0


def test_bands_and_ids(spark, line):
    p, _, _ = line
    m = collapse.schedule(p, 16).cache()
    top = m.agg(F.max("err")).first()[0]
    packed = layout.pack(m, 16, 2)
    path = layout.write(packed)
    table = spark.read.parquet(path)
    for e in (0.0, top * 0.2, top):
        cut = table.where(layout.bands(e)).where((F.col("e_low") <= e) & (F.col("e_high") > e))
        assert cut.count() == m.where((F.col("e_low") <= e) & (F.col("e_high") > e)).count()
    files = lambda df: {r.f for r in df.select(F.input_file_name().alias("f")).distinct().collect()}
    assert files(table.where(layout.bands(0.0))) < files(table)
    ids = spark.table(layout.write_ids(m.select("node_id", "err"), "mesh_ids_of_a_test"))
    plan = ids.join(m.select("node_id", F.lit(1).alias("one")).repartition(8, "node_id").hint("merge"), "node_id")
    assert plan.count() == m.count() and "Bucketed: true" in plan._jdf.queryExecution().explainString(plan._sc._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_octree_plan_is_complete(spark, line):
    p, _, _ = line
    m = collapse.schedule(p, 16).cache()
    top, mean = m.agg(F.max("err"), F.avg("err")).first()
    from meshlod.functions.lod import FlatQuery, query_table

    qs = [FlatQuery(r, mean * f) for r in workloads.places(16, 0.2, 3) for f in (0.3, 2.0)]
    q = query_table(spark, qs)
    from meshlod.operators import flat

    got = {tuple(r) for r in baselines.quadtree_result(m, q, baselines.lod_quadtree(m, q)).collect()}
    assert got == {(r.qid, r.node_id) for r in flat.cut_many(m, q).collect()}


def test_scratch_needs_a_shared_folder_on_a_cluster():
    from types import SimpleNamespace

    from meshlod import config

    conf = SimpleNamespace(get=lambda *a: None)
    session = SimpleNamespace(conf=conf, sparkContext=SimpleNamespace(getConf=lambda: conf, master="spark://host:7077", applicationId="x"))
    with pytest.raises(RuntimeError):
        config.shared_dir(session)


def test_a_restarted_stream_goes_on(spark, tmp_path):
    """Half of the files, a stop, the rest: the maintained mesh and the sink equal those of all files at once."""
    whole, part = f"file://{tmp_path}/whole", tmp_path / "part"
    path = stream.staged(spark, SF)
    stream.maintain(stream.source(spark, path), whole)
    part.mkdir()
    import shutil

    for k in range(4):
        shutil.copytree(f"{path.removeprefix('file://')}/{k:03d}", part / f"{k:03d}")
        if k in (1, 3):
            stream.maintain(stream.source(spark, str(part)), f"{tmp_path}/kept")
            sunk = stream.run(stream.source(spark, str(part)).select("event_id"), out=f"{tmp_path}/sink")
    want = sorted(map(tuple, stream.maintained(spark, whole).collect()))
    assert sorted(map(tuple, stream.maintained(spark, f"{tmp_path}/kept").collect())) == want
    ids = [r.event_id for r in sunk.collect()]
    assert len(ids) == len(set(ids)) == spark.read.parquet(f"{SF}/events.parquet").count()
