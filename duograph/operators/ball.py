"""Balls: the part of the graph within the query's diameter of an update."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.model import GraphSnapshot
from duograph.plans.loop import cut


def undirected(edges: DataFrame) -> DataFrame:
    """a, b: every edge from either end."""
    return edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).unionByName(edges.select(F.col("dst").alias("a"), F.col("src").alias("b")))


def waves(edges: DataFrame, starts: DataFrame, depth: int) -> DataFrame:
    """(root, side, vid, depth) within ``depth`` steps of the starts (root, side, vid), least depth each.

    All searches advance in one job; a search's key keeps overlapping balls apart."""
    near = undirected(edges)
    front = cut(starts.select("root", "side", "vid").distinct().withColumn("depth", F.lit(0)))
    seen = front
    for d in range(1, depth + 1):
        step = front.join(near, F.col("vid") == F.col("a")).select("root", "side", F.col("b").alias("vid")).distinct()
        front = cut(step.join(seen, ["root", "side", "vid"], "left_anti").withColumn("depth", F.lit(d)))
        seen = seen.unionByName(front)
    return seen


def ball(g: GraphSnapshot, roots: DataFrame, depth: int, scope: str = "union") -> tuple[DataFrame, DataFrame]:
    """ball_vertices(root, vid, depth) and ball_edges(root, src, dst, src_label, dst_label) for roots(root, src, dst).

    ``union``: within depth of either end; ``intersection``: of both ends, which changed matches allow.  Edges are those
    between vertices of the ball, recorded through distance ``depth`` inclusive.
    """
    ends = roots.select("root", F.lit(0).alias("side"), F.col("src").alias("vid")).unionByName(
        roots.select("root", F.lit(1).alias("side"), F.col("dst").alias("vid"))
    )
    found = waves(g.edges, ends, depth).groupBy("root", "vid").agg(F.min("depth").alias("depth"), F.count("*").alias("ends"))
    if scope == "intersection":
        found = found.where("ends = 2")
    elif scope != "union":
        raise ValueError(scope)
    vertices = cut(found.select("root", "vid", "depth"))
    v = vertices.select("root", F.col("vid").alias("src"))
    edges = v.join(g.edges, "src").join(vertices.select("root", F.col("vid").alias("dst")), ["root", "dst"])
    return vertices, edges.select("root", "src", "dst", "src_label", "dst_label")
