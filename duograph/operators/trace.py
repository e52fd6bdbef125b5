"""Read-outs of the pruner: states by superstep, and reachability as recursive SQL for small graphs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.functions import masks as M
from duograph.model import GraphSnapshot, PrunerState
from duograph.operators.maintain import closure
from duograph.operators.simulate import candidate_masks, compatible_edges, half_edges, support_masks
from duograph.plans.loop import cut, cut_counting
from duograph.plans.query import QueryGraph


def bits(mask: Column, n: int) -> Column:
    """The query vertices of a mask."""
    return F.array_compact(F.array(*[F.when(M.bit(mask, i) == 1, F.lit(i)) for i in range(n)]))


def trace_supersteps(g: GraphSnapshot, q: QueryGraph, most: int = 64) -> DataFrame:
    """superstep, vid, ms, parents, children over label candidates: match sets, and those of each neighbour that has one.

    For small graphs: every superstep's state is kept."""
    return _supersteps(g, q, candidate_masks(g, q).select("vid", F.col("cand_mask").alias("match_mask")), most)[0]


def trace_update(state: PrunerState, g_next: GraphSnapshot, net: DataFrame, q: QueryGraph, most: int = 64) -> DataFrame:
    """phase, superstep, vid, ms, parents, children: the supersteps after a netted batch's removals, then after its
    insertions, which start from the relation with every pair taken back that the new edges reach."""
    return traced(state, g_next, net, q, most)[0]


def traced(state: PrunerState, g_next: GraphSnapshot, net: DataFrame, q: QueryGraph, most: int = 64) -> tuple[DataFrame, PrunerState]:
    """The rows of ``trace_update``, and where they end: a state of vid and match_mask, which a next trace may start from."""
    fresh, next_half = cut(net.where("op = '+'").select("src", "dst")), cut(half_edges(g_next.edges, q))
    without = GraphSnapshot(g_next.vertices, g_next.edges.join(fresh, ["src", "dst"], "left_anti"))
    removed, left = _supersteps(without, q, state.vertices.select("vid", "match_mask"), most)
    left = cut(left.join(candidate_masks(g_next, q).select("vid", "cand_mask"), "vid"))
    back, _ = closure(left, next_half, fresh, q)
    revived = left.join(back, "vid", "left").select("vid", F.col("match_mask").bitwiseOR(F.coalesce("mask", F.lit(0).cast("long"))).alias("match_mask"))
    added, last = _supersteps(g_next, q, revived, most)
    rows = removed.select(F.lit("removal").alias("phase"), "*").unionByName(added.select(F.lit("addition").alias("phase"), "*"))
    return rows, PrunerState(last)


def _supersteps(g: GraphSnapshot, q: QueryGraph, start: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
    half = cut(half_edges(g.edges, q))
    state, out = cut(start), None
    for k in range(most):
        seen = half.join(state.where("match_mask <> 0").select(F.col("vid").alias("other"), "match_mask"), "other")
        entry = F.struct("other", bits(F.col("match_mask"), q.n).alias("ms"))
        near = seen.groupBy(F.col("at").alias("vid")).agg(
            F.map_from_entries(F.collect_list(F.when(~F.col("is_child"), entry))).alias("parents"),
            F.map_from_entries(F.collect_list(F.when(F.col("is_child"), entry))).alias("children"),
        )
        row = state.join(near, "vid", "left").select(F.lit(k).alias("superstep"), "vid", bits(F.col("match_mask"), q.n).alias("ms"), "parents", "children")
        out = row if out is None else out.unionByName(row)
        heard = state.join(support_masks(half, state.where("match_mask <> 0")), "vid", "left").na.fill(0, ["child_mask", "parent_mask"])
        keep = M.surviving(F.col("match_mask"), F.col("child_mask"), F.col("parent_mask"), q)
        nxt, moved, _ = cut_counting(heard.select("vid", keep.alias("match_mask"), (keep != F.col("match_mask")).alias("moved")), F.col("moved"))
        if not moved:
            return out, state
        state = nxt.drop("moved")
    raise RuntimeError(f"not quiet after {most} supersteps")


def ball_sql(g: GraphSnapshot, start: int, depth: int) -> DataFrame:
    """vid, depth within ``depth`` undirected steps of a vertex, as one recursive query."""
    g.edges.select("src", "dst").createOrReplaceTempView("duograph_edges")
    return g.edges.sparkSession.sql(
        f"""with recursive near(a, b) as (select src, dst from duograph_edges union all select dst, src from duograph_edges),
        reach(vid, depth) as (select cast({int(start)} as bigint), 0 union all
          select n.b, r.depth + 1 from reach r join near n on n.a = r.vid where r.depth < {int(depth)})
        select vid, min(depth) as depth from reach group by vid"""
    )


def relation_sql(g: GraphSnapshot, q: QueryGraph, most: int = 20_000) -> DataFrame:
    """relation(qid, vid) of the maximum dual simulation as one recursive query, before the collapse of incomplete ones.

    The recursion's row holds the whole relation, so graphs of more than ``most`` compatible edges or candidates are
    refused; ``bootstrap`` is the way for those."""
    edges = cut(compatible_edges(g.edges, q).select("src", "dst"))
    pairs = cut(candidate_masks(g, q).select(F.explode(bits(F.col("cand_mask"), q.n)).alias("qid"), "vid"))
    if max(edges.count(), pairs.count()) > most:
        raise ValueError("the recursive form does not scale to this graph")
    frame = edges.agg(F.collect_list(F.struct("src", "dst")).alias("edges")).crossJoin(pairs.agg(F.collect_list(F.struct("qid", "vid")).alias("pairs")))
    frame.createOrReplaceTempView("duograph_frame")
    held = lambda own, end, other, far: f"(p.qid <> {own} or exists(f.edges, e -> e.{end} = p.vid and exists(s.pairs, r -> r.qid = {other} and r.vid = e.{far})))"
    holds = " and ".join(f"{held(a, 'src', b, 'dst')} and {held(b, 'dst', a, 'src')}" for a, b in q.edges)
    return g.edges.sparkSession.sql(
        f"""with recursive s(k, pairs, was) as (select 0, pairs, -1 from duograph_frame union all
          select s.k + 1, filter(s.pairs, p -> {holds}), size(s.pairs) from s cross join duograph_frame f where s.was <> size(s.pairs))
        select inline(pairs) from (select max_by(pairs, k) as pairs from s)"""
    )
