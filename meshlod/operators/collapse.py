"""Builders of the collapse tree: every inner node replaces two mesh neighbours.

``schedule``  fixed merges on a square grid: one aggregate, no iteration, any size.
``greedy``    the least error first, one merge at a time, in one task: small meshes and reference.
``rounds``    per round every edge that is the least at both its ends collapses.
``groups``    per round every point picks its least edge; the points of each tree of picked edges are
              merged, greedily among themselves. Points at least halve each round: the builder at scale.
``tiled``     greedy inside tiles whose border points are locked, then ``groups`` on what is left.

Errors (``ERRORS``): the height gap, the gap weighted by the smaller leaf count, the vertical distance to
the surface after the merge, the quadric form of the planes around. Placements of a parent
(``PLACEMENTS``): the mean of the rows below it, its larger child's place, the children's midpoint, or the
quadric form's optimum. All builders take every combination; a quadric needs the leaves' forms.

Inner ids are the retired leaf id plus a constant: each merge retires the larger of the two least
leaf ids, and each leaf id retires once, so ids are unique and the same however the work is dealt.
"""

from __future__ import annotations

import heapq
import math
from collections import defaultdict
from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import materialize
from ..functions import quadric
from ..schemas import INNER, LEVEL, ROW, TREE_NODE

INF = float("inf")
SINGULAR = 1e-9  # determinants up to this share of the diagonal's product count as 0


# --- fixed schedule ---------------------------------------------------------------------------------


def _cell(t: str, gx: str = "gx", gy: str = "gy") -> tuple[Column, Column]:
    """Column and row of a finest cell's ancestor at level t: odd levels merge along x, even along y."""
    return F.expr(f"shiftright({gx}, ({t} + 1) DIV 2)"), F.expr(f"shiftright({gy}, {t} DIV 2)")


def schedule_id(t, col, row) -> Column:
    return (F.lit(t) if isinstance(t, int) else t).cast("long") * LEVEL + row.cast("long") * ROW + col.cast("long")


def schedule(points: DataFrame, side: int, by: tuple[str, ...] = ()) -> DataFrame:
    """The whole tree of a ``side`` x ``side`` grid (a power of two) with normalised errors, intervals,
    wings, footprints, nesting labels and the parent's place. Every leaf goes to its 2k + 1 ancestors,
    which are summed map-side; errors go to their ancestors the same way; the parent's values come by
    one join on ids that are computed, not looked up. ``by``: columns that tell surfaces apart, such as
    versions; each value has its own tree with the same ids."""
    top = 2 * int(math.log2(side))
    assert 1 << top // 2 == side, "the side must be a power of two"
    col, row = _cell("t")
    leaves = points.select(*by, "gx", "gy", "sx", "sy", "sz", "n", F.explode(F.sequence(F.lit(0), F.lit(top))).alias("t"))
    nodes = leaves.select(*by, "t", col.alias("col"), row.alias("row"), "gx", "gy", "sx", "sy", "sz", "n").groupBy(*by, "t", "col", "row").agg(
        *(F.sum(c).alias(c) for c in ("sx", "sy", "sz", "n")), F.count("*").alias("leaf_count"), F.min("gx").alias("gx0"), F.max("gx").alias("gx1"), F.min("gy").alias("gy0"), F.max("gy").alias("gy1")
    )
    nodes = nodes.select("*", schedule_id(F.col("t"), F.col("col"), F.col("row")).alias("node_id"), *((F.col(f"s{c}") / F.col("n")).alias(c) for c in "xyz"))
    up = schedule_id(F.col("t") + 1, F.expr("CASE WHEN t % 2 = 0 THEN shiftright(col, 1) ELSE col END"), F.expr("CASE WHEN t % 2 = 1 THEN shiftright(row, 1) ELSE row END"))
    nodes = nodes.withColumn("parent_id", F.when(F.col("t") < top, up))
    raw = nodes.where("parent_id IS NOT NULL").groupBy(*by, F.col("parent_id").alias("node_id")).agg((F.max("z") - F.min("z")).alias("raw_err"))
    nodes = nodes.join(raw, [*by, "node_id"], "left").withColumn("raw_err", F.coalesce("raw_err", F.lit(0.0)))
    above = nodes.select(*by, "raw_err", "t", "gx0", "gy0", F.explode(F.sequence(F.col("t"), F.lit(top))).alias("u"))
    c2, r2 = _cell("u", "gx0", "gy0")
    err = above.groupBy(*by, schedule_id(F.col("u"), c2, r2).alias("node_id")).agg(F.max("raw_err").alias("err"))
    # Path bits: at each level above, which child of its parent the node's path takes.
    bits = F.aggregate(
        F.sequence(F.col("t") + 1, F.lit(top)), F.lit(0).cast("long"),
        lambda acc, u: acc + F.when(u % 2 == 1, F.expr("gx0").cast("long").bitwiseAND(F.pow(2, F.floor((u - 1) / 2)).cast("long")) > 0).otherwise(F.expr("gy0").cast("long").bitwiseAND(F.pow(2, F.floor((u - 1) / 2)).cast("long")) > 0).cast("long") * (F.pow(2, u) - 1).cast("long"),
    )
    enter = F.lit(top) - F.col("t") + F.when(F.col("t") < top, bits).otherwise(0)
    kids = [
        F.when(F.col("t") > 0, F.when(F.col("t") % 2 == 1, schedule_id(F.col("t") - 1, F.col("col") * 2 + k, F.col("row"))).otherwise(schedule_id(F.col("t") - 1, F.col("col"), F.col("row") * 2 + k)))
        for k in (0, 1)
    ]

    def wing(dc: int, dr: int) -> Column:
        """A cell of the children's level beside the first child, null outside the grid."""
        odd = (F.col("t") % 2 == 1).cast("int")
        c, r = F.col("col") * (1 + odd) + dc, F.col("row") * (2 - odd) + dr
        wide = F.expr(f"{side} >> (t DIV 2)"), F.expr(f"{side} >> ((t - 1) DIV 2)")
        inside = (c >= 0) & (r >= 0) & (c < wide[0]) & (r < wide[1])
        return F.when((F.col("t") > 0) & inside, schedule_id(F.col("t") - 1, c, r))

    far, odd = wing(1, 1), F.col("t") % 2 == 1
    nodes = nodes.join(err, [*by, "node_id"]).select(
        "*", enter.cast("long").alias("enter"), kids[0].alias("left_id"), kids[1].alias("right_id"), F.when(odd, far).otherwise(wing(-1, 0)).alias("wing_left"), F.when(odd, wing(0, -1)).otherwise(far).alias("wing_right"),
        (F.lit(top) - F.col("t")).alias("depth"), *(F.col(f"g{c}{k}").cast("double").alias(f"f{c}{k}") for c in "xy" for k in (0, 1)),
    )
    nodes = nodes.withColumn("leave", F.col("enter") + 2 * F.col("leaf_count") - 2)
    parents = nodes.select(*by, F.col("node_id").alias("parent_id"), F.col("err").alias("e_high"), F.col("x").alias("px"), F.col("y").alias("py"))
    out = nodes.join(parents, [*by, "parent_id"], "left").withColumn("e_high", F.coalesce("e_high", F.lit(INF))).withColumn("e_low", F.col("err"))
    return out.select(
        *by, "node_id", "x", "y", "z", "raw_err", "err", "e_low", "e_high", "parent_id", "left_id", "right_id", "wing_left", "wing_right", "leaf_count", "n", "sx", "sy", "sz",
        *("fx0", "fx1", "fy0", "fy1", "px", "py", "enter", "leave", "depth", F.col("t").alias("step")),
    )


# --- the merger: one group of points in one task ---------------------------------------------------


PLACEMENTS = ("mean", "keep", "midpoint", "optimum")


class Merger:
    """Points with neighbours, merged one pair at a time. ``error`` is one of ERRORS, ``placement`` one of
    PLACEMENTS. Sums add up whatever the placement."""

    def __init__(self, rows, edges, error: str = "weighted_gap", quadrics=None, require_manifold: bool = False, placement: str = "mean"):
        _check(error, placement, quadrics is not None)
        self.p = {r["node_id"]: dict(r) for r in rows}
        self.near: dict[int, set[int]] = defaultdict(set)
        for a, b in edges:
            if a in self.p and b in self.p and a != b:
                self.near[a].add(b)
                self.near[b].add(a)
        self.error, self.quadrics, self.manifold, self.placement = ERRORS[error], quadrics or {}, require_manifold, placement
        self.made: list[dict] = []

    def place(self, i: int) -> tuple[float, float, float]:
        return place_of(self.p[i])

    def joined(self, a: int, b: int) -> dict:
        """The parent's sums and, where it isn't their mean, its place."""
        u, v = self.p[a], self.p[b]
        new = {k: u[k] + v[k] for k in ("sx", "sy", "sz", "n")} | {"ox": None, "oy": None, "oz": None}
        if self.placement == "keep":
            place = place_of(min((u, v), key=lambda r: (-r["leaf_count"], r["node_id"])))
        elif self.placement == "midpoint":
            place = tuple((x + y) / 2 for x, y in zip(place_of(u), place_of(v), strict=True))
        elif self.placement == "optimum":
            place = optimum([x + y for x, y in zip(self.quadrics[a], self.quadrics[b], strict=True)])
        else:
            place = None
        return new if place is None else new | dict(zip(("ox", "oy", "oz"), place, strict=True))

    def cost(self, a: int, b: int) -> tuple[float, int, int]:
        a, b = min(a, b), max(a, b)
        return self.error(self, a, b), a, b

    def wings(self, a: int, b: int) -> tuple[int | None, int | None, int]:
        """Of the points joined to both, the nearest on the left and on the right of a -> b; how many."""
        shared = self.near[a] & self.near[b]
        ax, ay, _ = self.place(a)
        bx, by, _ = self.place(b)
        side: dict[bool, tuple[float, int]] = {}
        for w in sorted(shared):
            wx, wy, _ = self.place(w)
            left = (bx - ax) * (wy - ay) - (by - ay) * (wx - ax) > 0
            d = (wx - ax) ** 2 + (wy - ay) ** 2
            if left not in side or d < side[left][0]:
                side[left] = d, w
        return side.get(True, (0, None))[1], side.get(False, (0, None))[1], len(shared)

    def merge(self, a: int, b: int, err: float) -> int:
        u, v = self.p[a], self.p[b]
        wl, wr, _ = self.wings(a, b)
        new = INNER + max(u["min_leaf"], v["min_leaf"])
        row = self.joined(a, b) | {"node_id": new, "leaf_count": u["leaf_count"] + v["leaf_count"], "min_leaf": min(u["min_leaf"], v["min_leaf"])}
        if a in self.quadrics and b in self.quadrics:
            self.quadrics[new] = tuple(x + y for x, y in zip(self.quadrics[a], self.quadrics[b], strict=True))
        self.p[new] = row
        self.near[new] = (self.near.pop(a) | self.near.pop(b)) - {a, b}
        for w in self.near[new]:
            self.near[w] -= {a, b}
            self.near[w].add(new)
        self.made.append(row | {"raw_err": err, "left_id": a, "right_id": b, "wing_left": wl, "wing_right": wr, "step": len(self.made)})
        del self.p[a], self.p[b]
        return new

    def run(self, locked: frozenset = frozenset()) -> None:
        """Greedy: always the pair with the least (error, lower id, higher id); locked points stay."""
        heap = [self.cost(a, b) for a in self.near for b in self.near[a] if a < b and a not in locked and b not in locked]
        heapq.heapify(heap)
        put_off = []
        while heap:
            err, a, b = heapq.heappop(heap)
            if a not in self.p or b not in self.near.get(a, ()):
                continue
            if self.manifold and self.wings(a, b)[2] > 2:
                put_off.append((err, a, b))
                if heap:
                    continue
                heap, put_off = put_off, []  # nothing else is left: the rule gives way
                heapq.heapify(heap)
                err, a, b = heapq.heappop(heap)
                if a not in self.p or b not in self.near.get(a, ()):
                    continue
            new = self.merge(a, b, err)
            for w in self.near[new]:
                if w not in locked:
                    heapq.heappush(heap, self.cost(new, w))


def place_of(r: dict) -> tuple[float, float, float]:
    """A row's place: its own if it has one, else the mean of the rows below it."""
    if (ox := r.get("ox")) is not None and ox == ox:
        return ox, r["oy"], r["oz"]
    return r["sx"] / r["n"], r["sy"] / r["n"], r["sz"] / r["n"]


def optimum(q: list[float]) -> tuple[float, float, float] | None:
    """The place of least value of a quadric form by Cramer's rule; None where the form is singular."""
    m = [[q[0], q[1], q[2]], [q[1], q[4], q[5]], [q[2], q[5], q[7]]]
    rhs = [-q[3], -q[6], -q[8]]

    def det(a):
        return a[0][0] * (a[1][1] * a[2][2] - a[1][2] * a[2][1]) - a[0][1] * (a[1][0] * a[2][2] - a[1][2] * a[2][0]) + a[0][2] * (a[1][0] * a[2][1] - a[1][1] * a[2][0])

    whole = det(m)
    if abs(whole) <= SINGULAR * abs(q[0] * q[4] * q[7]):
        return None
    return tuple(det([[rhs[i] if j == k else m[i][j] for j in range(3)] for i in range(3)]) / whole for k in range(3))


def _check(error: str, placement: str, with_forms: bool) -> None:
    if error not in ERRORS or placement not in PLACEMENTS:
        raise ValueError(f"unknown error or placement: {error}, {placement}")
    if (error == "quadric" or placement == "optimum") and not with_forms:
        raise ValueError("the quadric error and the optimum placement need the leaves' quadric forms")


def _height_gap(m: Merger, a: int, b: int) -> float:
    return abs(m.place(a)[2] - m.place(b)[2])


def _weighted_gap(m: Merger, a: int, b: int) -> float:
    return _height_gap(m, a, b) * math.sqrt(min(m.p[a]["leaf_count"], m.p[b]["leaf_count"]))


def _vertical(m: Merger, a: int, b: int) -> float:
    """The larger vertical distance from the two points to the surface after the merge: the plane of
    the new point and the wings, or the new point's level at the border."""
    new = m.joined(a, b)
    nx, ny, nz = place_of(new)
    wl, wr, _ = m.wings(a, b)
    plane = (0.0, 0.0)
    if wl is not None and wr is not None:
        (x1, y1, z1), (x2, y2, z2) = m.place(wl), m.place(wr)
        det = (x1 - nx) * (y2 - ny) - (x2 - nx) * (y1 - ny)
        if det:
            plane = ((z1 - nz) * (y2 - ny) - (z2 - nz) * (y1 - ny)) / det, ((x1 - nx) * (z2 - nz) - (x2 - nx) * (z1 - nz)) / det
    return max(abs(z - nz - plane[0] * (x - nx) - plane[1] * (y - ny)) for x, y, z in (m.place(a), m.place(b)))


def _quadric(m: Merger, a: int, b: int) -> float:
    """Sum of the squared distances of the new point to the planes of both points' faces."""
    new = m.joined(a, b)
    v = [*place_of(new), 1.0]
    q = [x + y for x, y in zip(m.quadrics[a], m.quadrics[b], strict=True)]
    out, k = 0.0, 0
    for i in range(4):
        for j in range(i, 4):
            out += q[k] * v[i] * v[j] * (1 if i == j else 2)
            k += 1
    return max(0.0, out)


ERRORS: dict[str, Callable[[Merger, int, int], float]] = {"height_gap": _height_gap, "weighted_gap": _weighted_gap, "vertical": _vertical, "quadric": _quadric}
#: What a task that merges a group emits besides: the node's form, its group, and whether it is the last node.
MADE = TREE_NODE + ", q array<double>, label long, is_top boolean"
CARRIED = ("node_id", "sx", "sy", "sz", "n", "leaf_count", "min_leaf", "ox", "oy", "oz", "q")


def _frame(rows: list[dict], schema: str = TREE_NODE) -> pd.DataFrame:
    fields = [c.split() for c in schema.split(", ")]
    out = pd.DataFrame(rows, columns=[c for c, _ in fields])
    for c, kind in fields:
        if kind in ("long", "double"):
            out[c] = out[c].astype("float64" if kind == "double" else "Int64")
    return out


def leaves(points: DataFrame) -> DataFrame:
    """The finest points as tree nodes."""
    none, nowhere = F.lit(None).cast("long"), F.lit(None).cast("double")
    return points.select(
        "node_id", "sx", "sy", "sz", "n", F.lit(1).cast("long").alias("leaf_count"), F.lit(0.0).alias("raw_err"), none.alias("left_id"), none.alias("right_id"), none.alias("wing_left"), none.alias("wing_right"), F.col("node_id").alias("min_leaf"), F.lit(0).cast("long").alias("step"),
        nowhere.alias("ox"), nowhere.alias("oy"), nowhere.alias("oz"),
    )


def _carried(nodes: DataFrame, quadrics: DataFrame | None) -> DataFrame:
    """What mergers need of nodes; ``quadrics``: node_id, q of the leaves."""
    if quadrics is None:
        return nodes.select(*CARRIED[:-1], F.lit(None).cast("array<double>").alias("q"))
    return nodes.join(quadrics.select("node_id", "q"), "node_id", "left").select(*CARRIED)


def _with_neighbours(points: DataFrame, edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select("b", "a")).groupBy(F.col("a").alias("node_id")).agg(F.sort_array(F.collect_list("b")).alias("near"))
    return points.join(both, "node_id", "left")


def _merger(pdf: pd.DataFrame, error: str, placement: str, with_forms: bool, require_manifold: bool = False) -> tuple[Merger, list[dict]]:
    recs = pdf.sort_values("node_id").to_dict("records")
    pairs = [(r["node_id"], int(b)) for r in recs for b in (r["near"] if r["near"] is not None else ())]
    forms = {r["node_id"]: tuple(r["q"]) for r in recs if r["q"] is not None} if with_forms else None
    return Merger([{k: r[k] for k in CARRIED[:-1]} for r in recs], pairs, error, forms, require_manifold, placement), recs


def greedy(points: DataFrame, edges: DataFrame, error: str = "weighted_gap", quadrics: DataFrame | None = None, require_manifold: bool = False, placement: str = "mean", guard: int = 200_000) -> DataFrame:
    """The exact least-error tree, in one task; refuses meshes beyond ``guard`` points."""
    with_forms = quadrics is not None
    _check(error, placement, with_forms)
    if points.limit(guard + 1).count() > guard:
        raise ValueError(f"greedy holds a mesh in one task; this one has over {guard} points: use tiled or groups")
    base = leaves(points)
    rows = _with_neighbours(_carried(base, quadrics), edges)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        m, _ = _merger(pdf, error, placement, with_forms, require_manifold)
        m.run()
        return _frame(m.made)

    return base.unionByName(rows.withColumn("mesh", F.lit(0)).groupBy("mesh").applyInPandas(run, TREE_NODE))


# --- parallel rounds ---------------------------------------------------------------------------------


def _placed(points: DataFrame) -> DataFrame:
    """Nodes with their places x, y, z."""
    own = {k: F.col(f"s{k}") / F.col("n") for k in "xyz"}
    if "ox" not in points.columns:
        return points.select("*", *(own[k].alias(k) for k in "xyz" if k not in points.columns))
    return points.drop("x", "y", "z").select("*", *(F.coalesce(f"o{k}", own[k]).alias(k) for k in "xyz"))


def _new_place(placement: str) -> dict[str, Column]:
    """The parent's place out of both ends' columns (prefix a or b)."""
    mean = {k: (F.col(f"as{k}") + F.col(f"bs{k}")) / (F.col("an") + F.col("bn")) for k in "xyz"}
    if placement == "keep":
        first = (F.col("aleaf_count") > F.col("bleaf_count")) | ((F.col("aleaf_count") == F.col("bleaf_count")) & (F.col("a") < F.col("b")))
        return {k: F.when(first, F.col(f"a{k}")).otherwise(F.col(f"b{k}")) for k in "xyz"}
    if placement == "midpoint":
        return {k: (F.col(f"a{k}") + F.col(f"b{k}")) / 2 for k in "xyz"}
    if placement == "optimum":
        best = quadric.optimum(F.col("form"), SINGULAR)
        return {k: F.coalesce(best[k], mean[k]) for k in "xyz"}
    return mean


def edge_errors(points: DataFrame, edges: DataFrame, error: str, placement: str = "mean") -> DataFrame:
    """a, b, err: what a merge of each edge costs, as columns; the same numbers as those of a Merger."""
    with_forms = "q" in points.columns
    _check(error, placement, with_forms)
    cols = ["sx", "sy", "sz", "n", "leaf_count", "x", "y", "z"] + (["q"] if with_forms else [])
    side = lambda p: _placed(points).select(F.col("node_id").alias(p), *(F.col(c).alias(f"{p}{c}") for c in cols))
    rows = edges.select("a", "b").join(side("a"), "a").join(side("b"), "b")
    gap = F.abs(F.col("az") - F.col("bz"))
    if error == "height_gap":
        return rows.select("a", "b", gap.alias("err"))
    if error == "weighted_gap":
        return rows.select("a", "b", (gap * F.sqrt(F.least("aleaf_count", "bleaf_count").cast("double"))).alias("err"))
    if with_forms:
        rows = rows.withColumn("form", F.zip_with("aq", "bq", lambda x, y: x + y))
    rows = rows.select("*", *(c.alias(f"n{k}") for k, c in _new_place(placement).items()))
    if error == "quadric":
        value = quadric.value(F.col("form"), F.col("nx"), F.col("ny"), F.col("nz"))
        return rows.select("a", "b", F.greatest(F.lit(0.0), value).alias("err"))
    wings = edge_wings(points, edges).select("a", "b", "left", "right")
    rows = rows.join(wings, ["a", "b"], "left")
    d = lambda w, k: F.col(f"{w}.{k}") - F.col(f"n{k}")
    det = d("left", "x") * d("right", "y") - d("right", "x") * d("left", "y")
    tilt = [(d("left", "z") * d("right", "y") - d("right", "z") * d("left", "y")) / det, (d("left", "x") * d("right", "z") - d("right", "x") * d("left", "z")) / det]
    flat_ = F.col("left").isNull() | F.col("right").isNull() | (det == 0)
    rows = rows.select("*", *(F.when(flat_, F.lit(0.0)).otherwise(t).alias(f"t{k}") for k, t in zip("xy", tilt, strict=True)))
    away = [F.abs(F.col(f"{p}z") - F.col("nz") - F.col("tx") * (F.col(f"{p}x") - F.col("nx")) - F.col("ty") * (F.col(f"{p}y") - F.col("ny"))) for p in "ab"]
    return rows.select("a", "b", F.greatest(*away).alias("err"))


def edge_wings(points: DataFrame, edges: DataFrame) -> DataFrame:
    """a, b, left, right (structs of d, w, x, y, z): of the points joined to both ends, the nearest to a on
    either side of a -> b."""
    place = _placed(points).select("node_id", "x", "y", "z")
    near = edges.select("a", "b").union(edges.select("b", "a")).groupBy(F.col("a").alias("v")).agg(F.collect_list("b").alias("near"))
    both = edges.select("a", "b").join(near.toDF("a", "na"), "a").join(near.toDF("b", "nb"), "b")
    shared = both.select("a", "b", F.explode(F.array_intersect("na", "nb")).alias("w"))
    for p in "abw":
        shared = shared.join(place.select(F.col("node_id").alias(p), *(F.col(k).alias(f"{p}{k}") for k in "xyz")), p)
    cross = (F.col("bx") - F.col("ax")) * (F.col("wy") - F.col("ay")) - (F.col("by") - F.col("ay")) * (F.col("wx") - F.col("ax"))
    far = (F.col("wx") - F.col("ax")) * (F.col("wx") - F.col("ax")) + (F.col("wy") - F.col("ay")) * (F.col("wy") - F.col("ay"))
    each = shared.select("a", "b", (cross > 0).alias("on_left"), F.struct(far.alias("d"), "w", F.col("wx").alias("x"), F.col("wy").alias("y"), F.col("wz").alias("z")).alias("at"))
    return each.groupBy("a", "b").agg(F.min(F.when(F.col("on_left"), F.col("at"))).alias("left"), F.min(F.when(~F.col("on_left"), F.col("at"))).alias("right"))


def _relabel(edges: DataFrame, moved: DataFrame) -> DataFrame:
    """Edges after merges: ends replaced by their parents, loops and repeats gone."""
    for end in ("a", "b"):
        edges = edges.join(moved.select(F.col("old").alias(end), F.col("new").alias(f"{end}_new")), end, "left").withColumn(end, F.coalesce(f"{end}_new", end)).drop(f"{end}_new")
    return edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _picked(errors: DataFrame) -> DataFrame:
    """Every point's least edge: a, b, err, ends (how many of its two ends picked it)."""
    key = F.struct("err", "a", "b")
    each = errors.select(F.explode(F.array("a", "b")).alias("v"), key.alias("e")).groupBy("v").agg(F.min("e").alias("e"))
    return each.groupBy("e").agg(F.count("*").alias("ends")).select("e.a", "e.b", "e.err", "ends")


def _forest_labels(edges: DataFrame) -> DataFrame:
    """v, label: the least id of each tree of a forest. The trees are small, so the least label spreads
    from point to point in a few rounds."""
    both = materialize(edges.select("a", "b").union(edges.select("b", "a")), "forest")
    label = both.select(F.col("a").alias("v")).distinct().withColumn("label", F.col("v"))
    while True:
        for _ in range(4):
            near = both.join(label.select(F.col("v").alias("b"), "label"), "b").groupBy(F.col("a").alias("v")).agg(F.min("label").alias("m"))
            label = label.join(near, "v").select("v", F.least("label", "m").alias("label"))
        label = materialize(label, "forest-labels")
        ends = both.join(label.toDF("a", "la"), "a").join(label.toDF("b", "lb"), "b")
        if not ends.where("la <> lb").take(1):
            return label


def _group_merger(error: str, placement: str, with_forms: bool, number: int) -> Callable[[pd.DataFrame], pd.DataFrame]:
    """Merges the points of a group, least error first; the points around it stay and serve as wings."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        m, recs = _merger(pdf, error, placement, with_forms)
        m.run(frozenset(r["node_id"] for r in recs if r["ring"]))
        last = m.made[-1]["node_id"]
        return _frame([r | {"step": number, "q": list(m.quadrics[r["node_id"]]) if with_forms else None, "label": recs[0]["label"], "is_top": r["node_id"] == last} for r in m.made], MADE)

    return run


def _parallel(points: DataFrame, edges: DataFrame, error: str, placement: str, quadrics: DataFrame | None, pick: Callable[[DataFrame], DataFrame], max_rounds: int, active: DataFrame | None = None, pairs: bool = False) -> DataFrame:
    """Rounds of picked merges until no edge is left; a disconnected mesh ends as a forest. ``active``: the
    nodes to begin with, if they aren't the points."""
    with_forms = quadrics is not None
    _check(error, placement, with_forms)
    first = leaves(points)
    active = materialize(_carried(first, quadrics) if active is None else active, "active")
    edges = materialize(edges.select("a", "b"), "edges")
    made = []
    for number in range(max_rounds):
        if not edges.take(1):
            break
        chosen = materialize(pick(edge_errors(active if with_forms else active.drop("q"), edges, error, placement)), "picked")
        # Independent pairs are groups as they are; trees need their least label spread.
        label = materialize(chosen.select(F.explode(F.array("a", "b")).alias("v"), F.col("a").alias("label")), "labels") if pairs else _forest_labels(chosen)
        both = edges.union(edges.select("b", "a")).toDF("v", "w").join(label, "v")
        near = both.groupBy(F.col("v").alias("node_id")).agg(F.sort_array(F.collect_list("w")).alias("near"))
        members = active.join(label.withColumnRenamed("v", "node_id"), "node_id").join(near, "node_id", "left").withColumn("ring", F.lit(False))
        around = both.select("label", F.col("w").alias("node_id")).distinct().join(label.toDF("node_id", "own"), "node_id", "left").where("own IS NULL OR own <> label").select("label", "node_id")
        ring = active.join(around, "node_id").withColumn("near", F.lit(None).cast("array<long>")).withColumn("ring", F.lit(True))
        rows = members.unionByName(ring.select(*members.columns))
        new = materialize(rows.groupBy("label").applyInPandas(_group_merger(error, placement, with_forms, number), MADE), "merged")
        made.append(new)
        tops = new.where("is_top")
        moved = materialize(label.join(tops.select("label", F.col("node_id").alias("new")), "label").select(F.col("v").alias("old"), "new"), "moved")
        active = materialize(active.join(moved.select(F.col("old").alias("node_id")), "node_id", "left_anti").unionByName(tops.select(*CARRIED)), "active")
        edges = materialize(_relabel(edges, moved), "edges")
    out = first
    for new in made:
        out = out.unionByName(new.select(*first.columns))
    return out


def groups(points: DataFrame, edges: DataFrame, error: str = "weighted_gap", max_rounds: int = 64, placement: str = "mean", quadrics: DataFrame | None = None) -> DataFrame:
    return _parallel(points, edges, error, placement, quadrics, _picked, max_rounds)


def rounds(points: DataFrame, edges: DataFrame, error: str = "weighted_gap", max_rounds: int = 10_000, placement: str = "mean", quadrics: DataFrame | None = None) -> DataFrame:
    """Only edges that both ends picked collapse: independent pairs. Hubs make many rounds."""
    return _parallel(points, edges, error, placement, quadrics, lambda e: _picked(e).where("ends = 2"), max_rounds, pairs=True)


def tiled(points: DataFrame, edges: DataFrame, tile_side: int = 8, error: str = "weighted_gap", placement: str = "mean", quadrics: DataFrame | None = None) -> DataFrame:
    """Greedy within tiles of ``tile_side`` cells, whose border points stay; then ``groups``."""
    with_forms = quadrics is not None
    _check(error, placement, with_forms)
    tile = points.select("node_id", (F.floor(F.col("gy") / tile_side) * ROW + F.floor(F.col("gx") / tile_side)).alias("tile"))
    ends = edges.join(tile.toDF("a", "ta"), "a").join(tile.toDF("b", "tb"), "b")
    border = ends.where("ta <> tb").select(F.explode(F.array("a", "b")).alias("node_id")).distinct().withColumn("ring", F.lit(True))
    base = leaves(points)
    carried = _carried(base, quadrics)
    rows = _with_neighbours(carried.join(tile, "node_id").join(border, "node_id", "left"), edges)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        m, recs = _merger(pdf, error, placement, with_forms)
        m.run(frozenset(r["node_id"] for r in recs if r["ring"] is True))
        return _frame([r | {"q": list(m.quadrics[r["node_id"]]) if with_forms else None, "label": recs[0]["tile"], "is_top": r["node_id"] in m.p} for r in m.made], MADE)

    inner = materialize(rows.groupBy("tile").applyInPandas(run, MADE), "tiles")
    # Every point's last node in its tile, to go on with.
    from .labels import tops as last

    parent = inner.select(F.explode(F.array("left_id", "right_id")).alias("node_id"), F.col("node_id").alias("parent_id"))
    at = last(base.select("node_id").union(inner.select("node_id")).join(parent, "node_id", "left"), "climb").join(base.select(F.col("node_id").alias("old")), "old")
    kids = inner.select(F.explode(F.array("left_id", "right_id")).alias("node_id"))
    tops = carried.join(kids, "node_id", "left_anti").unionByName(inner.where("is_top").select(*CARRIED))
    rest = _parallel(points, _relabel(edges.select("a", "b"), at.where("old <> new").select("old", "new")), error, placement, quadrics, _picked, 64, active=tops)
    return inner.select(*base.columns).unionByName(rest)


# --- finishing ---------------------------------------------------------------------------------------


def finish(tree: DataFrame) -> DataFrame:
    """A built tree as mesh nodes: places, parents, monotone errors, intervals, labels, footprints."""
    from . import labels, normalize

    nodes = _placed(tree).drop("ox", "oy", "oz")
    nodes = materialize(labels.with_parents(nodes), "tree")
    nodes = materialize(normalize.intervals(materialize(normalize.monotone(nodes), "monotone")), "intervals")
    nodes = labels.footprints(labels.nesting(nodes))
    place = nodes.select(F.col("node_id").alias("parent_id"), F.col("x").alias("px"), F.col("y").alias("py"))
    return materialize(nodes.join(place, "parent_id", "left"), "mesh")
