"""Finest meshes, by equi-joins on shifted cells only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schemas import ROW


def _pairs(points: DataFrame, dx: int, dy: int) -> DataFrame:
    there = points.select((F.col("gx") - dx).alias("gx"), (F.col("gy") - dy).alias("gy"), F.col("node_id").alias("other"))
    return points.select("gx", "gy", "node_id").join(there, ["gx", "gy"]).select(F.least("node_id", "other").alias("a"), F.greatest("node_id", "other").alias("b"))


def grid_edges(points: DataFrame) -> DataFrame:
    """Right, down and diagonal neighbours, a < b."""
    return _pairs(points, 1, 0).union(_pairs(points, 0, 1)).union(_pairs(points, 1, 1))


def _corner(points: DataFrame, dx: int, dy: int, name: str) -> DataFrame:
    return points.select((F.col("gx") - dx).alias("gx"), (F.col("gy") - dy).alias("gy"), F.struct("node_id", "sx", "sy").alias(name))


def quads(points: DataFrame) -> DataFrame:
    """The four points around each inner corner: p (least), q (right), r (down), s (diagonal)."""
    out = _corner(points, 0, 0, "p")
    for name, dx, dy in (("q", 1, 0), ("r", 0, 1), ("s", 1, 1)):
        out = out.join(_corner(points, dx, dy, name), ["gx", "gy"])
    return out


def _sorted_face(*ids: Column) -> Column:
    return F.array_sort(F.array(*ids))


def grid_faces(points: DataFrame) -> DataFrame:
    """Two triangles a cell corner, cut along the same diagonal as the edges; a < b < c."""
    q = quads(points)
    both = q.select(F.explode(F.array(_sorted_face(F.col("p.node_id"), F.col("q.node_id"), F.col("s.node_id")), _sorted_face(F.col("p.node_id"), F.col("r.node_id"), F.col("s.node_id")))).alias("f"))
    return both.select(F.col("f")[0].alias("a"), F.col("f")[1].alias("b"), F.col("f")[2].alias("c"))


def _cross(o: str, a: str, b: str) -> Column:
    """Twice the signed area, in whole numbers (38 digits: coordinates may be microseconds)."""
    d = lambda u, v, k: (F.col(f"{u}.{k}") - F.col(f"{v}.{k}")).cast("decimal(19,0)")
    return d(a, o, "sx") * d(b, o, "sy") - d(a, o, "sy") * d(b, o, "sx")


def scatter_faces(points: DataFrame) -> DataFrame:
    """Irregular points, one a cell, with the grid's topology: each quadrilateral is cut along the
    diagonal that lies inside it; where both do, p to s."""
    q = quads(points)
    # The diagonal p-s lies inside iff q and r are on different sides of it.
    inside = F.signum(_cross("p", "s", "q").cast("double")) * F.signum(_cross("p", "s", "r").cast("double")) < 0
    ids = {k: F.col(f"{k}.node_id") for k in "pqrs"}
    one = F.array(_sorted_face(ids["p"], ids["q"], ids["s"]), _sorted_face(ids["p"], ids["r"], ids["s"]))
    two = F.array(_sorted_face(ids["p"], ids["q"], ids["r"]), _sorted_face(ids["q"], ids["r"], ids["s"]))
    return q.select(F.explode(F.when(inside, one).otherwise(two)).alias("f")).select(F.col("f")[0].alias("a"), F.col("f")[1].alias("b"), F.col("f")[2].alias("c"))


def edges_of_faces(faces: DataFrame) -> DataFrame:
    pairs = F.array(F.struct(F.col("a"), F.col("b")), F.struct(F.col("a"), F.col("c").alias("b")), F.struct(F.col("b").alias("a"), F.col("c").alias("b")))
    return faces.select(F.explode(pairs).alias("e")).select("e.a", "e.b").distinct()


def cell_id(gx: Column, gy: Column) -> Column:
    return gy.cast("long") * ROW + gx
