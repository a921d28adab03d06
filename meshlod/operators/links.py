"""Links: for each node the nodes that are its mesh neighbours at some level both are in use."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import materialize
from .normalize import overlaps


def _sides(nodes: DataFrame, p: str) -> DataFrame:
    return nodes.select(F.col("node_id").alias(p), F.col("e_low").alias(f"{p}_low"), F.col("e_high").alias(f"{p}_high"), F.col("parent_id").alias(f"{p}_up"))


def similar(nodes: DataFrame, edges: DataFrame, keep_ties: bool = False, unroll: int = 3) -> DataFrame:
    """mesh_link(a, b, lo, hi): the lifting walk. From each finest edge raise the end whose interval
    ends first (both on a tie) until the ends meet. Every pair on the way whose intervals overlap is a
    link, live from lo to hi. Equal pairs of different edges are joined in each round, so the work is
    that of the distinct pairs. ``keep_ties`` keeps the pairs with an empty common span as well."""
    up = {p: _sides(nodes, p) for p in ("a", "b")}
    cols = ("a", "b", "a_low", "a_high", "a_up", "b_low", "b_high", "b_up")
    front = materialize(edges.join(up["a"], "a").join(up["b"], "b").select(*cols), "lift")
    found = []
    while True:
        seen = []
        for _ in range(unroll):
            seen.append(front)
            step = front.select(
                F.when(F.col("a_high") <= F.col("b_high"), F.col("a_up")).otherwise(F.col("a")).alias("p"),
                F.when(F.col("b_high") <= F.col("a_high"), F.col("b_up")).otherwise(F.col("b")).alias("q"),
            )
            pair = step.where("p <> q").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b")).distinct()
            front = pair.join(up["a"], "a").join(up["b"], "b").select(*cols)
        batch = seen[0]
        for s in seen[1:]:
            batch = batch.union(s)
        lo, hi = F.greatest("a_low", "b_low"), F.least("a_high", "b_high")
        # On a tie path a node may meet its own ancestor's subtree; disjoint spans drop out by themselves.
        batch = batch if keep_ties else batch.where(overlaps(F.col("a_low"), F.col("a_high"), F.col("b_low"), F.col("b_high")))
        found.append(materialize(batch.select("a", "b", lo.alias("lo"), hi.alias("hi")), "links"))
        front = materialize(front, "lift")
        if not front.take(1):
            break
    out = found[0]
    for f in found[1:]:
        out = out.union(f)
    return out.distinct()


def root_paths(nodes: DataFrame) -> DataFrame:
    """(leaf, node_id): every leaf with itself and all its ancestors, by label containment on the
    leaf's own path: each leaf climbs its parents. Test scale."""
    path = nodes.where("left_id IS NULL").select(F.col("node_id").alias("leaf"), "node_id", F.col("parent_id").alias("up"))
    out = path
    parents = nodes.select(F.col("node_id").alias("up"), F.col("parent_id").alias("next"))
    while True:
        path = materialize(path.join(parents, "up").select("leaf", F.col("up").alias("node_id"), F.col("next").alias("up")), "paths")
        if not path.take(1):
            return out.select("leaf", "node_id")
        out = out.union(path)


def all_levels(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Every pair of nodes that can ever be joined: ancestors-or-selves of a finest edge's ends below
    their common ancestor. The list that makes the naive layout too large; test scale."""
    paths = materialize(root_paths(nodes), "paths")
    label = nodes.select("node_id", "enter", "leave")
    a = edges.join(paths.select(F.col("leaf").alias("a"), F.col("node_id").alias("p")), "a")
    pairs = a.join(paths.select(F.col("leaf").alias("b"), F.col("node_id").alias("q")), "b").select("p", "q").distinct()
    pairs = pairs.join(label.toDF("p", "p0", "p1"), "p").join(label.toDF("q", "q0", "q1"), "q")
    apart = "p <> q AND NOT (q0 BETWEEN p0 AND p1) AND NOT (p0 BETWEEN q0 AND q1)"
    return pairs.where(apart).select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b")).distinct()


def lists(nodes: DataFrame, links: DataFrame, name: str = "links") -> DataFrame:
    """The nodes with their sorted list of linked ids. A list holds a dozen ids on average."""
    both = links.select(F.col("a").alias("node_id"), F.col("b").alias("other")).union(links.select(F.col("b").alias("node_id"), F.col("a").alias("other")))
    gathered = both.groupBy("node_id").agg(F.array_sort(F.collect_set("other")).alias(name))
    return nodes.drop(name).join(gathered, "node_id", "left").withColumn(name, F.coalesce(name, F.array().cast("array<long>")))


def lengths(links: DataFrame) -> DataFrame:
    """nodes with links, entries of their lists, mean length."""
    both = links.select(F.col("a").alias("node_id")).union(links.select(F.col("b").alias("node_id")))
    each = both.groupBy("node_id").agg(F.count("*").alias("len"))
    return each.agg(F.count("*").alias("nodes"), F.sum("len").alias("entries"), F.max("len").alias("longest"))
