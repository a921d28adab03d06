"""Pages, their directory, and searches in it.

A node is a vertical segment at (x, y) from e_low to e_high. Nodes are clustered on disk by a Z-order
tile of (x, y) first and by level inside a tile, and every ``rows_per_page`` of them form a page, so
one window inside each tile numbers the pages: no global order is needed. There are as many tiles as
keep the pages of one few (``bits_for``). The directory has a row for each page with its bounds, and
rows for groups of pages up to one root, with a bounded fan-out at every level; it is a small table.

The collapse tree's points (x, y, err) lie in the cells of an octree (``octree``), split until a cell
holds a page; ids are found by an index of hashed pages (``id_page``), a bucketed table on disk.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import scratch

PAGE = 1 << 32
FANOUT = 32
ID_ROWS = 128  # entries of a page of the id index


def bits_for(nodes: int, rows_per_page: int = 32, pages: int = 4) -> int:
    """Bits of each axis of the tiles' grid: about ``pages`` pages a tile, 16 tiles at least."""
    bits = 2
    while nodes > (rows_per_page * pages) << 2 * bits:
        bits += 1
    return bits


def id_pages(nodes: int) -> int:
    """Pages of the id index; odd, so that regular ids are dealt evenly."""
    return -(-nodes // ID_ROWS) | 1


def id_page(nodes: int) -> Column:
    return F.pmod(F.col("node_id"), F.lit(id_pages(nodes))).alias("id_page")


def zorder(i: Column, j: Column, bits: int) -> Column:
    """Interleaved bits of two small whole numbers, as long."""
    out = F.lit(0).cast("long")
    for k in range(bits):
        bit = lambda v, k=k: F.shiftright(v.cast("long"), k).bitwiseAND(F.lit(1).cast("long"))
        out = out + F.shiftleft(bit(i), 2 * k) + F.shiftleft(bit(j), 2 * k + 1)
    return out


def hilbert(i: Column, j: Column, bits: int) -> Column:
    """Place on the Hilbert curve of a square of 2**bits: one turn of the square a level."""
    x, y, out = i.cast("long"), j.cast("long"), F.lit(0).cast("long")
    s = 1 << bits - 1
    while s:
        rx, ry = (x.bitwiseAND(F.lit(s).cast("long")) > 0).cast("long"), (y.bitwiseAND(F.lit(s).cast("long")) > 0).cast("long")
        out = out + s * s * ((3 * rx).bitwiseXOR(ry))
        flip = (ry == 0) & (rx == 1)
        a, b = F.when(flip, s - 1 - x).otherwise(x), F.when(flip, s - 1 - y).otherwise(y)
        x, y = F.when(ry == 0, b).otherwise(a), F.when(ry == 0, a).otherwise(b)
        s >>= 1
    return out


def pack(nodes: DataFrame, side: float, bits: int = 2, rows_per_page: int = 32, order: str = "zorder", point: bool = False) -> DataFrame:
    """``nodes`` with tile, page_id and lod_band. ``side``: extent of x and y from 0. ``point`` packs by
    the error alone, as the collapse tree's index of points does."""
    cell = lambda c: F.least(F.lit((1 << bits) - 1), F.greatest(F.lit(0), F.floor(F.col(c) * (1 << bits) / side))).cast("int")
    if order == "str":
        tile = cell("x").cast("long") * (1 << bits) + cell("y")
    else:
        tile = (hilbert if order == "hilbert" else zorder)(cell("x"), cell("y"), bits)
    low = "err" if point else "e_low"
    rows = nodes.withColumn("tile", tile)
    w = Window.partitionBy("tile").orderBy(low, "node_id")
    number = F.expr(f"CAST((rn - 1) DIV {rows_per_page} AS BIGINT)")
    rows = rows.withColumn("rn", F.row_number().over(w)).withColumn("page_id", F.col("tile") * PAGE + number).drop("rn")
    return rows.withColumn("lod_band", F.floor(F.log2(F.col(low) + 1)).cast("int"))


def directory(packed: DataFrame, side: float, cap: float, bits: int = 2, point: bool = False) -> DataFrame:
    """level, page_id, rows, x0, x1, y0, y1, e0, e1, w, h, d: pages (level 0), tiles (level 1), then
    groups of four tiles up to the root. ``cap``: the dataset's largest level, which clips the infinite
    interval of roots and is the unit of d."""
    top = "err" if point else "e_high"
    low = "err" if point else "e_low"
    base = packed.groupBy("tile", "page_id").agg(
        F.count("*").alias("rows"), F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"), F.min(low).alias("e0"), F.max(F.least(F.col(top), F.lit(cap))).alias("e1")
    )
    levels = [base.select(F.lit(0).alias("level"), "page_id", "tile", "rows", "x0", "x1", "y0", "y1", "e0", "e1")]
    # Where one tile holds many pages, runs of FANOUT of them come between.
    most, inside = base.groupBy("tile").count().agg(F.max("count")).first()[0] or 1, 0
    while most > FANOUT:
        inside, most = inside + 1, -(-most // FANOUT)
        runs = levels[-1].withColumn("page_id", F.col("tile") * PAGE + F.floor(F.pmod("page_id", F.lit(PAGE)) / FANOUT)).groupBy("tile", "page_id")
        grouped = runs.agg(F.sum("rows").alias("rows"), *(f(c).alias(c) for c, f in (("x0", F.min), ("x1", F.max), ("y0", F.min), ("y1", F.max), ("e0", F.min), ("e1", F.max))))
        levels.append(grouped.select(F.lit(inside).alias("level"), "page_id", "tile", "rows", "x0", "x1", "y0", "y1", "e0", "e1"))
    for up in range(1, bits + 2):
        grouped = levels[-1].withColumn("tile", F.col("tile") if up == 1 else F.shiftright("tile", 2)).groupBy("tile").agg(F.sum("rows").alias("rows"), *(f(c).alias(c) for c, f in (("x0", F.min), ("x1", F.max), ("y0", F.min), ("y1", F.max), ("e0", F.min), ("e1", F.max))))
        levels.append(grouped.select(F.lit(up + inside).alias("level"), F.col("tile").alias("page_id"), "tile", "rows", "x0", "x1", "y0", "y1", "e0", "e1"))
    out = levels[0]
    for one in levels[1:]:
        out = out.union(one)
    return out.select("level", "page_id", F.col("rows").cast("long").alias("rows"), "x0", "x1", "y0", "y1", "e0", "e1", ((F.col("x1") - F.col("x0")) / side).alias("w"), ((F.col("y1") - F.col("y0")) / side).alias("h"), ((F.col("e1") - F.col("e0")) / cap).alias("d"))


OCTANT = 1 << 40


def octree_depth(nodes: int, rows_per_page: int = 32) -> int:
    """Deep enough for cells of a page with two halvings to spare; 20 at most, three axes to a long."""
    return min(20, max(3, math.ceil(math.log(max(1, nodes / rows_per_page), 8)) + 3))


def octree(nodes: DataFrame, side: float, cap: float, depth: int, rows_per_page: int = 32) -> tuple[DataFrame, DataFrame]:
    """(``nodes`` with page_id, directory): points (x, y, err) in cells that are halved along all axes until
    one holds at most a page's rows, or ``depth`` is reached. Index pages are the cells that were split."""
    cell = lambda c, whole: F.least(F.lit((1 << depth) - 1), F.greatest(F.lit(0), F.floor(F.col(c) * (1 << depth) / whole))).cast("long")
    axes, key = (cell("x", side), cell("y", side), cell("err", cap)), F.lit(0).cast("long")
    for k in range(depth):
        for i, axis in enumerate(axes):
            key = key + F.shiftleft(F.shiftright(axis, k).bitwiseAND(F.lit(1).cast("long")), 3 * k + i)
    keyed = nodes.withColumn("octant", key)
    each = keyed.groupBy("octant").agg(F.count("*").alias("rows"), *(f(c).alias(f"{c}{i}") for c in ("x", "y", "err") for i, f in ((0, F.min), (1, F.max))))
    ups = each.withColumn("up", F.explode(F.sequence(F.lit(0), F.lit(depth)))).withColumn("prefix", F.expr(f"shiftright(octant, 3 * ({depth} - up))"))
    bounds = [F.min("x0").alias("x0"), F.max("x1").alias("x1"), F.min("y0").alias("y0"), F.max("y1").alias("y1"), F.min("err0").alias("e0"), F.max("err1").alias("e1")]
    cells = ups.groupBy("up", "prefix").agg(F.sum("rows").alias("rows"), *bounds).withColumn("split", (F.col("rows") > rows_per_page) & (F.col("up") < depth))
    split = cells.where("split").select((F.col("up") + 1).alias("up"), F.col("prefix").alias("over"))
    used = cells.withColumn("over", F.shiftright("prefix", 3))
    inner = used.join(split, ["up", "over"], "left_semi").union(used.where("up = 0").select("up", "over", *[c for c in used.columns if c not in ("up", "over")]))
    dir_ = inner.select(F.when(F.col("split"), F.lit(depth) - F.col("up")).otherwise(0).alias("level"), (F.col("up").cast("long") * OCTANT + F.col("prefix")).alias("page_id"), F.col("rows").cast("long").alias("rows"), "x0", "x1", "y0", "y1", "e0", "e1")
    leaf = inner.where("NOT split").select("up", "prefix")
    # Which leaf holds a cell of the finest grid: the few distinct cells ask, not the nodes.
    home = ups.select("octant", "up", "prefix").join(leaf, ["up", "prefix"]).select("octant", (F.col("up").cast("long") * OCTANT + F.col("prefix")).alias("page_id"))
    out = dir_.select("*", ((F.col("x1") - F.col("x0")) / side).alias("w"), ((F.col("y1") - F.col("y0")) / side).alias("h"), ((F.col("e1") - F.col("e0")) / cap).alias("d"))
    return keyed.join(home, "octant").drop("octant"), out


def search(directory_: DataFrame, boxes: DataFrame, cap: float | None = None) -> DataFrame:
    """qid, strip, level, page_id: the pages each box touches. The boxes, a few for each query, are the
    broadcast side of the range join, so the directory may be of any size. Searches for rows need the
    directory's ``cap``: above it only roots are in use, whose pages end at the cap; without it such
    boxes touch nothing."""
    low = "be0" if cap is None else f"LEAST(be0, {cap!r}D)"
    hit = f"x0 <= bx1 AND x1 >= bx0 AND y0 <= by1 AND y1 >= by0 AND e0 <= be1 AND e1 >= {low}"
    return directory_.join(F.broadcast(boxes), F.expr(hit)).select("qid", "strip", "level", "page_id")


def read(mesh: DataFrame, pages: DataFrame) -> DataFrame:
    """Only the rows of some pages: a semi join on the clustering key."""
    return mesh.join(pages.select("page_id").distinct(), "page_id", "left_semi")


def write(packed: DataFrame, path: str | None = None, files: int = 8) -> str:
    """Sorted Parquet, partitioned by level band: row groups with tight bounds on x, y and the interval."""
    path = path or scratch(packed.sparkSession, "mesh")
    packed.repartitionByRange(files, "lod_band", "tile").sortWithinPartitions("lod_band", "tile", "e_low").write.partitionBy("lod_band").parquet(path)
    return path


def bands(e0: float, e1: float | None = None) -> Column:
    """A filter on the partitions that may hold nodes in use somewhere between two levels: a node's band is that of
    the begin of its interval."""
    top = e0 if e1 is None else e1
    return F.col("lod_band") <= math.floor(math.log2(top + 1)) if top >= 0 else F.lit(False)


def write_ids(nodes: DataFrame, name: str, buckets: int = 8) -> str:
    """The id index: a table bucketed and sorted by node_id in the shared folder, whose joins on ids need no
    shuffle of it. ``name``: in the session's catalog, replaced if it exists."""
    nodes.write.bucketBy(buckets, "node_id").sortBy("node_id").mode("overwrite").format("parquet").option("path", scratch(nodes.sparkSession, "ids")).saveAsTable(name)
    return name
