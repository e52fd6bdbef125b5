"""The pruned graph: what the maximum match leaves of the data graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.functions import masks as M
from duograph.model import GraphSnapshot, PrunerState
from duograph.operators.simulate import compatible_edges, complete
from duograph.plans.query import QueryGraph


def masked_edges(g: GraphSnapshot, state: PrunerState, q: QueryGraph, edge_rule: str = "query_edge") -> DataFrame:
    """src, dst, labels, src_mask, dst_mask of edges whose ends are matched; with ``query_edge`` some query edge must run
    between bits of the two masks, with ``induced`` both ends being matched is enough."""
    held = state.vertices.where("match_mask <> 0")
    ends = lambda c: held.select(F.col("vid").alias(c), F.col("match_mask").alias(f"{c}_mask"))
    source = compatible_edges(g.edges, q) if edge_rule == "query_edge" else g.edges
    e = source.join(ends("src"), "src").join(ends("dst"), "dst")
    if edge_rule == "query_edge":
        e = e.where(M.spread(F.col("src_mask"), q.children).bitwiseAND(F.col("dst_mask")) != 0)
    elif edge_rule != "induced":
        raise ValueError(edge_rule)
    return e.select("src", "dst", "src_label", "dst_label", "src_mask", "dst_mask")


def pruned_graph(g: GraphSnapshot, state: PrunerState, q: QueryGraph, edge_rule: str = "query_edge") -> GraphSnapshot:
    if not complete(state, q):
        return GraphSnapshot(g.vertices.where(F.lit(False)), g.edges.where(F.lit(False)), g.version)
    vertices = state.vertices.where("match_mask <> 0").select("vid", "label")
    return GraphSnapshot(vertices, masked_edges(g, state, q, edge_rule).drop("src_mask", "dst_mask"), g.version)


def reduction(g: GraphSnapshot, state: PrunerState) -> DataFrame:
    """vertices, kept, reduction_pct: how much of the graph the pruner takes away."""
    return reduced(g, state.vertices.agg(F.count_if(F.col("match_mask") != 0).alias("kept")))


def reduced(g: GraphSnapshot, kept: DataFrame) -> DataFrame:
    """The same for a known number of kept vertices, a table of one row."""
    all_ = g.vertices.agg(F.count("*").alias("vertices"))
    return all_.crossJoin(kept).withColumn(
        "reduction_pct", F.round(100 * (1 - F.col("kept") / F.greatest(F.col("vertices"), F.lit(1))), 4)
    )
