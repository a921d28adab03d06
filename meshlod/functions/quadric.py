"""Quadric forms of the finest points: the squared distance to the planes of their faces."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def initial(points: DataFrame, faces: DataFrame) -> DataFrame:
    """node_id, q: the ten coefficients of the summed form, faces folded in the order of their ids so
    that the sums don't depend on the shuffle."""
    place = lambda p: points.select(F.col("node_id").alias(p), F.struct("x", "y", "z").alias(f"p{p}"))
    f = faces.join(place("a"), "a").join(place("b"), "b").join(place("c"), "c")

    def d(k: str, p: str) -> Column:
        return F.col(f"p{p}.{k}") - F.col(f"pa.{k}")

    nx = d("y", "b") * d("z", "c") - d("z", "b") * d("y", "c")
    ny = d("z", "b") * d("x", "c") - d("x", "b") * d("z", "c")
    nz = d("x", "b") * d("y", "c") - d("y", "b") * d("x", "c")
    f = f.select("a", "b", "c", "pa", nx.alias("u"), ny.alias("v"), nz.alias("w")).withColumn("len", F.sqrt(F.col("u") * F.col("u") + F.col("v") * F.col("v") + F.col("w") * F.col("w")))
    f = f.where("len > 0").select("a", "b", "c", "pa", *((F.col(k) / F.col("len")).alias(k) for k in "uvw"))
    f = f.withColumn("o", -(F.col("u") * F.col("pa.x") + F.col("v") * F.col("pa.y") + F.col("w") * F.col("pa.z")))
    plane = [F.col(k) for k in "uvwo"]
    form = F.array(*(plane[i] * plane[j] for i in range(4) for j in range(i, 4)))
    each = f.select(F.struct("a", "b", "c").alias("face"), form.alias("q"), F.explode(F.array("a", "b", "c")).alias("node_id"))
    gathered = each.groupBy("node_id").agg(F.array_sort(F.collect_list(F.struct("face", "q"))).alias("all"))
    zero = F.array(*[F.lit(0.0)] * 10)
    total = F.aggregate("all", zero, lambda acc, f: F.zip_with(acc, f["q"], lambda x, y: x + y)).alias("q")
    return points.select("node_id").join(gathered.select("node_id", total), "node_id", "left").withColumn("q", F.coalesce("q", zero))


def value(q: Column, x: Column, y: Column, z: Column) -> Column:
    """The form at a point."""
    v, out, k = (x, y, z, F.lit(1.0)), F.lit(0.0), 0
    for i in range(4):
        for j in range(i, 4):
            out = out + q[k] * v[i] * v[j] * (1.0 if i == j else 2.0)
            k += 1
    return out


def optimum(q: Column, singular: float = 1e-9) -> Column:
    """The place of least value by Cramer's rule; null where the form is singular: its determinant is next to
    nothing beside the product of its diagonal, which it can't exceed."""
    m = [[q[0], q[1], q[2]], [q[1], q[4], q[5]], [q[2], q[5], q[7]]]
    rhs = [-q[3], -q[6], -q[8]]

    def det(a):
        return a[0][0] * (a[1][1] * a[2][2] - a[1][2] * a[2][1]) - a[0][1] * (a[1][0] * a[2][2] - a[1][2] * a[2][0]) + a[0][2] * (a[1][0] * a[2][1] - a[1][1] * a[2][0])

    whole = det(m)
    parts = [det([[rhs[i] if j == k else m[i][j] for j in range(3)] for i in range(3)]) / whole for k in range(3)]
    return F.when(F.abs(whole) > singular * F.abs(q[0] * q[4] * q[7]), F.struct(*(p.alias(n) for p, n in zip(parts, "xyz", strict=True))))
