"""Flat cuts: a rectangle and one level of detail. One filter, no iteration."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.lod import FlatQuery, inside_sql

SHOWN = ("node_id", "x", "y", "z", "e_low", "e_high")


def cut(mesh: DataFrame, q: FlatQuery) -> DataFrame:
    """The nodes in use at the level: plain comparisons on plain columns, which reach the Parquet scan."""
    r = q.rect
    return mesh.where((F.col("e_low") <= q.e) & (F.col("e_high") > q.e) & F.col("x").between(r.x0, r.x1) & F.col("y").between(r.y0, r.y1))


def whole(mesh: DataFrame, e: float) -> DataFrame:
    return mesh.where((F.col("e_low") <= e) & (F.col("e_high") > e))


def edges(cut_nodes: DataFrame) -> DataFrame:
    """The cut's mesh edges from its nodes' lists: both ends have to be in the cut."""
    pairs = cut_nodes.select(F.col("node_id").alias("a"), F.explode("links").alias("b")).where("a < b")
    return pairs.join(cut_nodes.select(F.col("node_id").alias("b")), "b", "left_semi").select("a", "b")


def edges_of_links(links: DataFrame, cut_nodes: DataFrame, e: float) -> DataFrame:
    """The same from the link table: links live at the level, both ends in the cut."""
    live = links.where((F.col("lo") <= e) & (F.col("hi") > e))
    ids = cut_nodes.select("node_id")
    return live.join(ids.toDF("a"), "a", "left_semi").join(ids.toDF("b"), "b", "left_semi").select("a", "b")


def cut_many(mesh: DataFrame, queries: DataFrame) -> DataFrame:
    """Many flat cuts in one scan: a broadcast range join with the set of queries, which is small."""
    q = F.broadcast(queries)
    return mesh.join(q, F.expr(f"e_low <= e0 AND e_high > e0 AND {inside_sql()}")).select("qid", *SHOWN)
