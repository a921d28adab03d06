"""How many pages a box will touch, and into how many boxes a tilted query should be cut.

All sides are shares of the data space. An index node of sides (w, h, d) is met by a box of sides
(X, Y, Z) placed at random with probability (X + w)(Y + h)(Z + d); the estimate is the sum over nodes.
Expanded, it needs only a few sums over the directory, taken once for a mesh.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.lod import Rect, TiltedQuery
from ..operators.tilted import strips


@dataclass(frozen=True)
class Space:
    """The extents that make sides shares."""

    x: float
    y: float
    e: float


@dataclass(frozen=True)
class Stats:
    """Sums over index nodes of the products of their sides."""

    n: float
    w: float
    h: float
    d: float
    wh: float
    wd: float
    hd: float
    whd: float

    @classmethod
    def of(cls, directory: DataFrame) -> "Stats":
        s = lambda *c: F.sum(F.expr(" * ".join(c)))
        row = directory.agg(F.count("*"), s("w"), s("h"), s("d"), s("w", "h"), s("w", "d"), s("h", "d"), s("w", "h", "d")).first()
        return cls(*(float(v or 0) for v in row))

    @classmethod
    def from_nodes(cls, sides: list[tuple[float, float, float]]) -> "Stats":
        t = lambda f: float(sum(f(*s) for s in sides))
        return cls(float(len(sides)), t(lambda w, h, d: w), t(lambda w, h, d: h), t(lambda w, h, d: d), t(lambda w, h, d: w * h), t(lambda w, h, d: w * d), t(lambda w, h, d: h * d), t(lambda w, h, d: w * h * d))

    def pages(self, x: float, y: float, z: float) -> float:
        return self.n * x * y * z + x * y * self.d + x * z * self.h + y * z * self.w + x * self.hd + y * self.wd + z * self.wh + self.whd

    def pages_many(self, boxes: list[tuple[float, float, float]]) -> float:
        return sum(self.pages(*b) for b in boxes)

    def benefit(self, whole: tuple[float, float, float], parts: list[tuple[float, float, float]]) -> float:
        """What the parts save against the whole; worth it above 0."""
        return self.pages(*whole) - self.pages_many(parts)

    def benefit_reduced(self, x: float, saved: float) -> float:
        """The same for two strips whose Y and Z add up to the whole's: only the saved area and each
        node's own h * d remain."""
        return (self.n * x + self.w) * saved - (x * self.hd + self.whd)


def gain_area(y: float, z: float, parts: list[tuple[float, float]]) -> float:
    """The area in (Y, Z) that strips don't read."""
    return y * z - sum(a * b for a, b in parts)


def best_split(y: float, z: float, steps: int = 64) -> float:
    """The share at which two strips below a linear plane read least: t * t + (1 - t) * (1 - t) is least
    in the middle."""
    return min((k / steps for k in range(1, steps)), key=lambda t: (t * y * t * z + (1 - t) * y * (1 - t) * z, abs(t - 0.5)))


def sides(q: TiltedQuery, box: tuple, space: Space) -> tuple[float, float, float]:
    """Sides of a strip across the tilt, along it, and in level."""
    x0, x1, y0, y1, e0, e1 = box
    dx, dy = (x1 - x0) / space.x, (y1 - y0) / space.y
    return (dy, dx, (e1 - e0) / space.e) if q.dx and not q.dy else (dx, dy, (e1 - e0) / space.e)


def plan_boxes(q: TiltedQuery, stats: Stats, space: Space, most: int = 64) -> int:
    """The number of strips: halve all of them as long as that saves pages. A plane tilted along one
    axis needs the reduced test; otherwise the strips' own ranges go into the full one."""
    k = 1
    while 2 * k <= most:
        boxes = [sides(q, b, space) for b in strips(q, k)]
        halves = [sides(q, b, space) for b in strips(q, 2 * k)]
        if bool(q.dx) != bool(q.dy):
            x, y, z = boxes[0]
            gain = stats.benefit_reduced(x, gain_area(y, z, [(y / 2, z / 2)] * 2)) * k
        else:
            gain = stats.pages_many(boxes) - stats.pages_many(halves)
        if gain <= 0:
            return k
        k *= 2
    return k


def best_k(q: TiltedQuery, stats: Stats, space: Space) -> float:
    """The real k at which equal strips cost least: sqrt(Y Z / B), B the mean of h * d with weights
    X + w."""
    x, y, z = sides(q, strips(q, 1)[0], space)
    b = (x * stats.hd + stats.whd) / (x * stats.n + stats.w)
    return math.sqrt(y * z / b) if b > 0 else math.inf


def estimate(directory: DataFrame, boxes: DataFrame, space: Space) -> DataFrame:
    """qid, est_pages for many queries at once: eight sums over the directory, then a few products for each
    box, whatever the number of pages."""
    s = lambda *c: F.sum(F.expr(" * ".join(c)))
    sums = directory.agg(F.count("*").cast("double").alias("n"), *(s(*c).alias("".join(c)) for c in (("w",), ("h",), ("d",), ("w", "h"), ("w", "d"), ("h", "d"), ("w", "h", "d"))))
    b = boxes.select("qid", ((F.col("bx1") - F.col("bx0")) / space.x).alias("x"), ((F.col("by1") - F.col("by0")) / space.y).alias("y"), ((F.col("be1") - F.col("be0")) / space.e).alias("z"))
    each = F.expr("n * x * y * z + x * y * d + x * z * h + y * z * w + x * hd + y * wd + z * wh + whd")
    return b.join(F.broadcast(sums)).groupBy("qid").agg(F.sum(each).alias("est_pages"))


def whole(rect: Rect, e0: float, e1: float, space: Space) -> tuple[float, float, float]:
    return (rect.x1 - rect.x0) / space.x, (rect.y1 - rect.y0) / space.y, (e1 - e0) / space.e
