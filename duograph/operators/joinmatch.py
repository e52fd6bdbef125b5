"""Exact matching by joins: one equi-join for each query edge, grown along connected edges."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.functions import masks as M
from duograph.model import GraphSnapshot, PrunerState
from duograph.operators.prune import masked_edges
from duograph.operators.simulate import bootstrap, compatible_edges, complete
from duograph.plans.loop import cut_counting
from duograph.plans.query import QueryGraph

#: Edge tables with at most this many counted rows (some 50 MB) are broadcast to the joins; larger ones are shuffled.
BROADCAST_EDGES = 1_000_000


def names(n: int) -> list[str]:
    return [f"m_{i}" for i in range(n)]


def fits(q: QueryGraph, a: int, b: int, masked: bool) -> Column:
    """May an edge row play query edge (a, b)?  By labels, and by the ends' masks where the table has them."""
    ok = (F.col("src_label") == q.labels[a]) & (F.col("dst_label") == q.labels[b])
    if masked:
        ok = ok & (M.bit(F.col("src_mask"), a) == 1) & (M.bit(F.col("dst_mask"), b) == 1)
    return ok


def grow(seed: DataFrame, q: QueryGraph, order: list[int], edges: list[DataFrame], small: bool, masked: bool) -> DataFrame:
    """Embeddings that extend ``seed`` (edge rows for the first edge of the order); ``edges[i]`` may play query edge i."""

    def role(i: int, rows: DataFrame) -> DataFrame:
        a, b = q.edges[i]
        keep = fits(q, a, b, masked)
        keep = keep & (F.col("src") == F.col("dst")) if a == b else keep & (F.col("src") != F.col("dst"))
        return rows.where(keep)

    a, b = q.edges[order[0]]
    first = role(order[0], seed)
    out = first.select(F.col("src").alias(f"m_{a}"), *([F.col("dst").alias(f"m_{b}")] if a != b else []))
    known = {a, b}
    for i in order[1:]:
        a, b = q.edges[i]
        e = role(i, edges[i])
        side = lambda x: F.broadcast(x) if small else x
        if a in known and b in known:
            out = out.join(side(e.select(F.col("src").alias(f"m_{a}"), *([F.col("dst").alias(f"m_{b}")] if a != b else []))), [f"m_{a}"] + ([f"m_{b}"] if a != b else []), "left_semi")
            continue
        old, new = (a, b) if a in known else (b, a)
        pair = e.select(F.col("src").alias(f"m_{a}"), F.col("dst").alias(f"m_{b}"))
        out = out.join(side(pair), f"m_{old}")
        differ = [F.col(f"m_{new}") != F.col(f"m_{k}") for k in sorted(known) if q.labels[k] == q.labels[new] and k != old]
        out = out.where(reduce(lambda x, y: x & y, differ)) if differ else out
        known.add(new)
    return out


def induced_only(found: DataFrame, q: QueryGraph, edges: DataFrame) -> DataFrame:
    """Drops embeddings with a data edge where the query has none."""
    for a in range(q.n):
        for b in range(q.n):
            if a != b and (a, b) not in q.edges:
                found = found.join(edges.select(F.col("src").alias(f"m_{a}"), F.col("dst").alias(f"m_{b}")), [f"m_{a}", f"m_{b}"], "left_anti")
    return found


def match_join(g: GraphSnapshot, q: QueryGraph, induced: bool = False, state: PrunerState | None = None) -> DataFrame:
    """All embeddings m_0..m_{n-1}; with a pruner's state only matched vertices and edges enter the joins."""
    if not q.connected:
        raise ValueError("the query is not connected")
    if not q.edges:
        return g.vertices.where(F.col("label") == q.labels[0]).select(F.col("vid").alias("m_0"))
    if state is not None and not complete(state, q):
        empty = ", ".join(f"{c} long" for c in names(q.n))
        return g.vertices.sparkSession.createDataFrame([], empty)
    edges, _, rows = cut_counting(masked_edges(g, state, q) if state is not None else compatible_edges(g.edges, q), F.lit(True))
    small = rows <= BROADCAST_EDGES
    first = rarest(edges, q)
    found = grow(edges, q, q.edge_order(first), [edges] * len(q.edges), small, state is not None)
    found = induced_only(found, q, g.edges) if induced else found
    return found.select(*names(q.n))


def rarest(edges: DataFrame, q: QueryGraph) -> int:
    """Query edge with the fewest data edges of its label pair; the histogram has at most one row for a query edge."""
    rows = {(r[0], r[1]): r[2] for r in edges.groupBy("src_label", "dst_label").count().collect()}
    return min(range(len(q.edges)), key=lambda i: (rows.get((q.labels[q.edges[i][0]], q.labels[q.edges[i][1]]), 0), i))


def pruned_matches(g: GraphSnapshot, q: QueryGraph) -> DataFrame:
    return match_join(g, q, state=bootstrap(g, q))


def edge_image(q: QueryGraph) -> Column:
    """The embedding's data edges, sorted: the subgraph it stands for."""
    return F.array_sort(F.array(*[F.struct(F.col(f"m_{a}").alias("src"), F.col(f"m_{b}").alias("dst")) for a, b in q.edges]))


def least_image(q: QueryGraph) -> Column:
    """True for the smallest of an embedding's automorphic images, so one embedding stands for each subgraph."""
    own = F.array(*[F.col(c) for c in names(q.n)])
    ok = F.lit(True)
    for image in q.automorphisms():
        if image != tuple(range(q.n)):
            ok = ok & (own <= F.array(*[F.col(f"m_{i}") for i in image]))
    return ok


def match_ids(found: DataFrame, q: QueryGraph, *kept: str) -> DataFrame:
    """match_id, binding, edge_image of every embedding, after the columns ``kept``; equal subgraphs have equal ids."""
    image = edge_image(q)
    return found.select(
        *kept,
        F.md5(F.array_join(F.transform(image, lambda e: F.concat_ws(">", e["src"], e["dst"])), ",")).alias("match_id"),
        F.array(*[F.col(c) for c in names(q.n)]).alias("binding"), image.alias("edge_image"),
    )


def to_subgraphs(found: DataFrame, q: QueryGraph) -> DataFrame:
    """Distinct subgraphs match_id, binding (the least), edge_image, without a shuffle for distinctness."""
    return match_ids(found.where(least_image(q)), q)
