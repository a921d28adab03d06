"""Headline methods at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

The mesh grows with the tables: 128 x 128 cells at a tenth of the scale factor and above, 64 x 64 at a hundredth,
32 x 32 below.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

os.environ.setdefault("PYTHONPATH", str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from meshlod import catalog  # noqa: E402
from meshlod.config import materialize  # noqa: E402
from meshlod.functions.lod import FlatQuery, TiltedQuery, query_table  # noqa: E402
from meshlod.operators import baselines, collapse, flat, links, tilted, triangulate  # noqa: E402
from meshlod.plans import layout, metrics, workloads  # noqa: E402

SIDES = {"sf0.1": 128, "sf0.01": 64}


def main() -> None:
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    side = SIDES.get(Path(folder).name, 32)
    took: dict[str, float] = {}

    def timed(name: str, run):
        start = time.time()
        out = run()
        out.write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - start, 3)
        return out

    # Building: surface, tree with intervals and labels, links, lists, clustered files.
    mesh = timed("build_mesh", lambda: catalog.mesh(spark, folder, side))
    linked = timed("build_links", lambda: catalog.mesh_links(spark, folder, side))
    listed = timed("build_lists", lambda: materialize(links.lists(mesh, linked), "listed"))
    ties = timed("build_tie_links", lambda: catalog.mesh_links(spark, folder, side, ties=True))
    points = catalog.points(spark, folder, side)
    finest = triangulate.grid_edges(points)
    timed("build_groups", lambda: collapse.groups(points.where(f"gx < {side // 2} AND gy < {side // 2}"), triangulate.grid_edges(points.where(f"gx < {side // 2} AND gy < {side // 2}"))))
    bench = catalog.bench(spark, folder, side)
    files = timed("write_clustered", lambda: catalog.clustered(spark, folder, side))
    places = workloads.places(side, 0.05)
    flats = [FlatQuery(r, bench.mean) for r in places]
    whole = TiltedQuery(workloads.places(side, 1.0, 1)[0], bench.top * 0.05, bench.top * 0.5)
    tilts = [workloads.tilt(bench, r, bench.top * 0.01, 0.5) for r in places]
    one = flats[0]
    timed("flat_cut", lambda: flat.cut(files.where(layout.bands(one.e)), one))
    timed("flat_cut_many", lambda: flat.cut_many(files.where(layout.bands(bench.mean)), query_table(spark, flats)))
    timed("flat_cut_edges", lambda: flat.edges(flat.cut(listed, FlatQuery(whole.rect, bench.mean))))
    timed("tilted_one_box", lambda: tilted.one_box(mesh, [whole]))
    timed("tilted_staircase_2", lambda: tilted.staircase(mesh, [whole], 2))
    timed("tilted_resolved", lambda: tilted.resolved(files.where(layout.bands(whole.e_min, whole.e_max)), query_table(spark, [whole])))
    timed("tilted_resolved_many", lambda: tilted.resolved(mesh, query_table(spark, tilts)))
    timed("tilted_resolved_edges", lambda: tilted.resolved_edges(mesh, ties, tilted.resolved(mesh, query_table(spark, [whole]))))
    timed("pages_of_staircases", lambda: metrics.page_accesses(layout.search(bench.dir, tilted.box_table(spark, [tilted.strips(q, k) for q, k in zip(tilts, bench.auto(tilts), strict=True)]))))
    timed("tree_walk", lambda: baselines.walk(mesh, query_table(spark, flats)))
    timed("tree_quadtree", lambda: baselines.lod_quadtree(mesh, query_table(spark, flats)))
    timed("visibility_tree", lambda: bench.visible(flats, points))
    timed("edges_finest", lambda: finest)
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": Path(folder).name, "side": side}))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
