"""Levels of detail that vary with the place, as Column expressions of x and y."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

Level = Callable[[Column, Column], Column]


@dataclass(frozen=True)
class Rect:
    x0: float
    x1: float
    y0: float
    y1: float

    def holds(self, x: Column, y: Column) -> Column:
        return (x >= self.x0) & (x <= self.x1) & (y >= self.y0) & (y <= self.y1)

    def meets(self) -> str:
        """SQL: a footprint touches the rectangle."""
        return f"fx1 >= {self.x0!r}D AND fx0 <= {self.x1!r}D AND fy1 >= {self.y0!r}D AND fy0 <= {self.y1!r}D"


@dataclass(frozen=True)
class FlatQuery:
    rect: Rect
    e: float


@dataclass(frozen=True)
class TiltedQuery:
    """LOD grows from e_min to e_max across the rectangle in direction (dx, dy), each 0 or 1."""

    rect: Rect
    e_min: float
    e_max: float
    dx: float = 0.0
    dy: float = 1.0
    name: str = field(default="tilted", compare=False)

    @property
    def extent(self) -> float:
        return self.dx * (self.rect.x1 - self.rect.x0) + self.dy * (self.rect.y1 - self.rect.y0)

    def share(self, x: Column, y: Column) -> Column:
        along = self.dx * (x - self.rect.x0) + self.dy * (y - self.rect.y0)
        return F.greatest(F.lit(0.0), F.least(F.lit(1.0), along / self.extent)) if self.extent else F.lit(0.0)

    def level(self, x: Column, y: Column) -> Column:
        """The plane, constant outside the rectangle."""
        return F.lit(self.e_min) + (self.e_max - self.e_min) * self.share(x, y)

    def at(self, x: float, y: float) -> float:
        t = min(1.0, max(0.0, (self.dx * (x - self.rect.x0) + self.dy * (y - self.rect.y0)) / self.extent)) if self.extent else 0.0
        return self.e_min + (self.e_max - self.e_min) * t


def by_distance(vx: float, vy: float, budget: float) -> Level:
    """The largest error that a viewer at (vx, vy) allows: error / distance at most ``budget``."""
    return lambda x, y: F.sqrt((x - vx) * (x - vx) + (y - vy) * (y - vy)) * budget


def zones(parts: list[tuple[Rect, float]], otherwise: float) -> Level:
    """One level in each rectangle, the first that holds the place counts."""

    def level(x: Column, y: Column) -> Column:
        out = F.lit(otherwise)
        for rect, e in reversed(parts):
            out = F.when(rect.holds(x, y), F.lit(e)).otherwise(out)
        return out

    return level


RELIEF = 0.1
#: Cells of the grid for each unit of level: levels (cents) and places (cells) have different units, and an angle
#: needs one. A parameter of the experiments; the largest error of a mesh, times this, is its height.
LEVEL_UNIT = 2e-6


def theta_max(side: float, dataset_side: float, relief: float = RELIEF) -> float:
    """The steepest tilt: from nothing to the dataset's largest error across a rectangle of this side, where
    that error counts as ``relief`` of the dataset's side."""
    return math.atan2(relief * dataset_side, side)


def largest_angle(side: float, e_dataset: float, unit: float = LEVEL_UNIT) -> float:
    """The steepest tilt by the mesh's own largest error, in ``unit`` cells a level."""
    return math.atan2(e_dataset * unit, side)


def tilted_by_angle(rect: Rect, e_min: float, share: float, e_dataset: float, dataset_side: float, dx: float = 0.0, dy: float = 1.0, relief: float = RELIEF, unit: float | None = None) -> TiltedQuery:
    """A plane at ``share`` of the largest angle, capped at the dataset's largest error. The height of that
    error is ``relief`` of the dataset's side or, with ``unit``, that many cells a level."""
    side = dx * (rect.x1 - rect.x0) + dy * (rect.y1 - rect.y0)
    height = relief * dataset_side if unit is None else e_dataset * unit
    rise = side * math.tan(share * math.atan2(height, side)) / height
    return TiltedQuery(rect, e_min, min(e_dataset, e_min + e_dataset * rise), dx, dy)


# Query sets are tables: qid, x0, x1, y0, y1, e0, e1, dx, dy. A flat query has e0 = e1.
QUERY = "qid int, x0 double, x1 double, y0 double, y1 double, e0 double, e1 double, dx double, dy double"
_ZERO, _ONE = "CAST(0 AS DOUBLE)", "CAST(1 AS DOUBLE)"


def level_sql(x: str, y: str) -> str:
    """The wanted LOD of a query's row at a place, in SQL that Spark and DuckDB both read."""
    extent = "(dx * (x1 - x0) + dy * (y1 - y0))"
    along = f"(dx * ({x} - x0) + dy * ({y} - y0))"
    return f"(e0 + (e1 - e0) * (CASE WHEN {extent} > 0 THEN GREATEST({_ZERO}, LEAST({_ONE}, {along} / {extent})) ELSE {_ZERO} END))"


def inside_sql(x: str = "x", y: str = "y") -> str:
    return f"{x} BETWEEN x0 AND x1 AND {y} BETWEEN y0 AND y1"


def as_row(q: FlatQuery | TiltedQuery, qid: int = 0) -> tuple:
    r = q.rect
    if isinstance(q, FlatQuery):
        return qid, float(r.x0), float(r.x1), float(r.y0), float(r.y1), float(q.e), float(q.e), 0.0, 1.0
    return qid, float(r.x0), float(r.x1), float(r.y0), float(r.y1), float(q.e_min), float(q.e_max), float(q.dx), float(q.dy)


def query_table(spark, queries: list):
    return spark.createDataFrame([as_row(q, i) for i, q in enumerate(queries)], QUERY)
