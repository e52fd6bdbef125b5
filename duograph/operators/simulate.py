"""Graph simulation and dual simulation: the greatest relation between query and data vertices.

A vertex's relation is a bit mask.  ``mask`` recomputes supports over all compatible edges in each superstep;
``counter`` counts supporters once and then only follows losses; ``pairs`` keeps relation rows and takes any query size.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.functions import masks as M
from duograph.model import STATE_COLUMNS, GraphSnapshot, PrunerState
from duograph.plans.loop import cut, cut_counting, until_quiet
from duograph.plans.query import MASK_LIMIT, QueryGraph

#: Vertices, and edges among them, that the driver takes over at most, and supersteps after which it looks.
TAIL, TRIED = 500_000, (0, 2, 6, 12, 24, 48)


def compatible_edges(edges: DataFrame, q: QueryGraph) -> DataFrame:
    """Edges whose label pair some query edge has; others can never support anything.  The pairs are a literal
    predicate, so they reach the scan of a stored graph."""
    pairs = F.lit(False)
    for a, b in q.label_pairs:
        pairs = pairs | ((F.col("src_label") == a) & (F.col("dst_label") == b))
    return edges.where(pairs)


def half_edges(edges: DataFrame, q: QueryGraph) -> DataFrame:
    """Every compatible edge once for either end: what ``at`` hears from ``other``, who is its child or its parent.

    One table serves both directions, so a superstep is one join and one grouped sum."""
    e = compatible_edges(edges, q).select("src", "dst")
    return e.select(F.col("dst").alias("other"), F.col("src").alias("at"), F.lit(True).alias("is_child")).unionByName(
        e.select(F.col("src").alias("other"), F.col("dst").alias("at"), F.lit(False).alias("is_child"))
    )


def candidate_masks(g: GraphSnapshot, q: QueryGraph) -> DataFrame:
    """vid, label, cand_mask of vertices with a label of the query: superstep 0, without a shuffle."""
    return g.vertices.select("vid", "label", M.label_mask(F.col("label"), q).alias("cand_mask")).where("cand_mask <> 0")


def support_masks(half: DataFrame, held: DataFrame) -> DataFrame:
    """vid, child_mask, parent_mask: what the out- and in-neighbours can play; held(vid, match_mask)."""
    heard = half.join(held.select(F.col("vid").alias("other"), "match_mask"), "other")
    return heard.groupBy(F.col("at").alias("vid")).agg(
        F.coalesce(F.bit_or(F.when(F.col("is_child"), F.col("match_mask"))), F.lit(0)).alias("child_mask"),
        F.coalesce(F.bit_or(F.when(~F.col("is_child"), F.col("match_mask"))), F.lit(0)).alias("parent_mask"),
    )


def tallies(half: DataFrame, news: DataFrame, q: QueryGraph, sign: int) -> DataFrame:
    """vid, child_delta, parent_delta: counters' changes when each news(vid, mask) row is told to all neighbours."""
    heard = half.join(news.select(F.col("vid").alias("other"), "mask"), "other")
    return grouped_tally(heard.select(F.col("at").alias("vid"), "is_child", "mask", F.lit(sign).alias("sign")), q)


def grouped_tally(messages: DataFrame, q: QueryGraph) -> DataFrame:
    """Sums (vid, is_child, mask, sign) messages, combined before the shuffle."""
    part = lambda side, i: F.sum(F.when(side, M.bit(F.col("mask"), i) * F.col("sign")).otherwise(0)).cast("int")
    child, parent = F.col("is_child"), ~F.col("is_child")
    return messages.groupBy("vid").agg(
        F.array(*[part(child, i) for i in range(q.n)]).alias("child_delta"),
        F.array(*[part(parent, i) for i in range(q.n)]).alias("parent_delta"),
    )


def bumped(state: DataFrame, delta: DataFrame) -> DataFrame:
    """Adds counter changes to the state; vertices that are no label candidate keep no counters."""
    add = lambda c, d: F.when(F.col(d).isNull(), F.col(c)).otherwise(F.zip_with(c, d, lambda x, y: x + y)).alias(c)
    kept = [c for c in state.columns if c not in ("child_support", "parent_support")]
    return state.join(delta, "vid", "left").select(*kept, add("child_support", "child_delta"), add("parent_support", "parent_delta"), F.col("child_delta").isNotNull().alias("touched"))


def evaluated(state: DataFrame, q: QueryGraph, dual: bool, only: Column | None = None) -> DataFrame:
    """Applies the evaluation rule; lost_mask are the bits that fall."""
    heard = state.withColumns({"c_ok": M.supported(F.col("child_support"), q.n), "p_ok": M.supported(F.col("parent_support"), q.n)})
    keep = M.surviving(F.col("match_mask"), F.col("c_ok"), F.col("p_ok"), q, dual)
    keep = F.when(only, keep).otherwise(F.col("match_mask")) if only is not None else keep
    kept = heard.withColumn("keep", keep)
    names = [F.col("keep").alias("match_mask") if c == "match_mask" else F.col(c) for c in STATE_COLUMNS]
    return kept.select(*names, F.col("match_mask").bitwiseXOR(F.col("keep")).alias("lost_mask"))


def propagate(state: DataFrame, half: DataFrame, q: QueryGraph, dual: bool) -> tuple[DataFrame, int]:
    """Follows losses (column lost_mask) until no notice is left."""

    def step(s: DataFrame) -> DataFrame:
        news = s.where("lost_mask <> 0").select("vid", F.col("lost_mask").alias("mask"))
        return evaluated(bumped(s.drop("lost_mask"), tallies(half, news, q, -1)), q, dual, F.col("touched"))

    steps, busy = 0, F.col("lost_mask") != 0
    state, left, rows = cut_counting(state, busy)
    while left:
        if steps > q.n * rows + 2:
            raise RuntimeError(f"not quiet after {steps} supersteps")
        ended = tail(state, half, q, dual) if steps in TRIED else None
        if ended is not None:
            state, more = ended
            return state, steps + more
        state, left, _ = cut_counting(step(state), busy)
        steps += 1
    return state.drop("lost_mask"), steps


def tail(state: DataFrame, half: DataFrame, q: QueryGraph, dual: bool) -> tuple[DataFrame, int] | None:
    """The end of ``propagate`` and its supersteps, worked out on the driver, if few edges are left between vertices that
    hold a bit or have just lost one; None if not.  Others neither tell nor can lose anything.

    The losses then go to the whole state's counters at once, so the result is that of the supersteps one by one."""
    held = F.col("match_mask").bitwiseOR(F.col("lost_mask")) != 0
    alive, _, n = cut_counting(state.where(held).select("vid", "match_mask", "lost_mask"), F.lit(True))
    if n > TAIL:
        return None
    key = lambda c: alive.select(F.col("vid").alias(c))
    near = half.where("is_child").select(F.col("at").alias("src"), F.col("other").alias("dst"))
    near, _, m = cut_counting(near.join(key("src"), "src", "left_semi").join(key("dst"), "dst", "left_semi").select("src", "dst"), F.lit(True))
    if m > TAIL:
        return None
    v, e = alive.toArrow(), near.toArrow()
    ids, had, news = (v[c].to_numpy() for c in ("vid", "match_mask", "lost_mask"))
    order = np.argsort(ids)
    ids, had, news = ids[order], had[order], news[order]
    src, dst = (np.searchsorted(ids, e[c].to_numpy()) for c in ("src", "dst"))
    mask, steps = eliminated(had, news, src, dst, q, dual)
    lost = had & ~mask | news
    own = lost != 0
    spark = state.sparkSession
    told = cut(spark.createDataFrame(pa.table({"vid": ids[own], "mask": lost[own]})))
    now = bumped(state.drop("lost_mask"), tallies(half, told, q, -1)).drop("touched").join(told, "vid", "left")
    fallen = F.bitwise_not(F.coalesce("mask", F.lit(0).cast("long")))
    return cut(now.withColumn("match_mask", F.col("match_mask").bitwiseAND(fallen)).select(*STATE_COLUMNS)), steps


def eliminated(mask: np.ndarray, news: np.ndarray, src: np.ndarray, dst: np.ndarray, q: QueryGraph, dual: bool) -> tuple[np.ndarray, int]:
    """Final masks of vertices 0.. with edges src -> dst, after ``news`` have fallen from them; and the supersteps."""
    child, parent = (np.zeros((q.n, len(mask)), np.int64) for _ in range(2))

    def tell(bits: np.ndarray, edges: np.ndarray, sign: int) -> None:
        s, d = src[edges], dst[edges]
        for i in range(q.n):
            np.add.at(child[i], s[bits[d] >> i & 1 == 1], sign)
            np.add.at(parent[i], d[bits[s] >> i & 1 == 1], sign)

    tell(mask | news, np.arange(len(src)), 1)
    steps = 0
    while news.any():
        steps += 1
        near = np.flatnonzero((news[src] != 0) | (news[dst] != 0))
        tell(news, near, -1)
        test = np.unique(np.concatenate((src[near][news[dst[near]] != 0], dst[near][news[src[near]] != 0])))
        has, had = (sum((x[i, test] > 0).astype(np.int64) << i for i in range(q.n)) for x in (child, parent))
        keep = sum(
            ((has & q.children[i] == q.children[i]) & ((had & q.parents[i] == q.parents[i]) | (not dual))).astype(np.int64) << i for i in range(q.n)
        )
        news = np.zeros_like(mask)
        news[test] = mask[test] & ~keep
        mask = mask & ~news
    return mask, steps


def solved(label: np.ndarray, src: np.ndarray, dst: np.ndarray, q: QueryGraph) -> tuple[np.ndarray, int]:
    """Masks of the maximum dual simulation of vertices 0.. with these labels and compatible edges; and the supersteps."""
    cand = np.zeros(len(label), np.int64)
    for x, m in q.label_masks.items():
        cand[label == x] = m
    keep = cand.copy()
    for i in range(q.n):
        child, parent = (np.zeros(len(label), bool) for _ in range(2))
        child[src[cand[dst] >> i & 1 == 1]] = True
        parent[dst[cand[src] >> i & 1 == 1]] = True
        for j in range(q.n):
            lacks = (~child if q.children[j] >> i & 1 else False) | (~parent if q.parents[j] >> i & 1 else False)
            keep &= ~(np.asarray(lacks, np.int64) << j)
    return eliminated(keep, cand & ~keep, src, dst, q, True)


def state_of(g: GraphSnapshot, held: DataFrame, q: QueryGraph) -> DataFrame:
    """Vertex state of a snapshot whose relation is known as held(vid, match_mask)."""
    zero = F.array_repeat(F.lit(0), q.n)
    start = candidate_masks(g, q).join(held, "vid", "left").na.fill(0, ["match_mask"]).withColumn("child_support", zero).withColumn("parent_support", zero)
    told = tallies(half_edges(g.edges, q), held.select("vid", F.col("match_mask").alias("mask")), q, 1)
    return bumped(start, told).select(*STATE_COLUMNS)


def bootstrap(g: GraphSnapshot, q: QueryGraph, strategy: str = "counter", mode: str = "dual", half: DataFrame | None = None) -> PrunerState:
    """The maximum (dual) simulation of a snapshot, as vertex state."""
    if q.n > MASK_LIMIT:
        raise ValueError("masks hold 63 query vertices; use pair_relation")
    dual = mode == "dual"
    half = cut(half_edges(g.edges, q)) if half is None else half
    start = candidate_masks(g, q).withColumn("match_mask", F.col("cand_mask"))
    zero = F.array_repeat(F.lit(0), q.n)
    if strategy == "counter":
        counted = bumped(
            start.withColumn("child_support", zero).withColumn("parent_support", zero),
            tallies(half, start.select("vid", F.col("match_mask").alias("mask")), q, 1),
        )
        done, steps = propagate(evaluated(counted.drop("touched"), q, dual), half, q, dual)
        return PrunerState(done, steps)
    if strategy != "mask":
        raise ValueError(strategy)

    def step(s: DataFrame) -> DataFrame:
        heard = s.drop("lost_mask").join(support_masks(half, s.where("match_mask <> 0")), "vid", "left").na.fill(0, ["child_mask", "parent_mask"])
        keep = M.surviving(F.col("match_mask"), F.col("child_mask"), F.col("parent_mask"), q, dual)
        return heard.withColumn("keep", keep).select("vid", "label", "cand_mask", F.col("keep").alias("match_mask"), F.col("match_mask").bitwiseXOR(F.col("keep")).alias("lost_mask"))

    done, steps = until_quiet(start.withColumn("lost_mask", F.col("cand_mask")), step, F.col("lost_mask") != 0, q.n)
    done = done.drop("lost_mask")
    counts = bumped(done.withColumn("child_support", zero).withColumn("parent_support", zero), tallies(half, done.select("vid", F.col("match_mask").alias("mask")), q, 1))
    return PrunerState(cut(counts.select(*STATE_COLUMNS)), max(steps - 2, 0))


def pair_relation(g: GraphSnapshot, q: QueryGraph, mode: str = "dual") -> tuple[DataFrame, int]:
    """relation(qid, vid) by semi-joins over rows; for queries of any size."""
    spark = g.vertices.sparkSession
    sides = [(a, b, True) for a, b in q.edges] + ([(b, a, False) for a, b in q.edges] if mode == "dual" else [])
    need = spark.createDataFrame(sides, "qid int, other int, is_child boolean")
    names = spark.createDataFrame(list(enumerate(q.labels)), "qid int, label int")
    half = cut(half_edges(g.edges, q))
    rel = cut(g.vertices.join(F.broadcast(names), "label").select("qid", "vid"))
    guard, steps = rel.count() + 1, 0
    while True:
        asked = rel.join(F.broadcast(need), "qid")
        have = half.join(rel.select(F.col("qid").alias("other_q"), F.col("vid").alias("other")), "other").select(F.col("at").alias("vid"), F.col("other_q").alias("other"), "is_child").distinct()
        bad = cut(asked.join(have, ["vid", "other", "is_child"], "left_anti").select("qid", "vid").distinct())
        if bad.isEmpty():
            return rel, steps
        steps += 1
        if steps > guard:
            raise RuntimeError("pair relation did not settle")
        rel = cut(rel.join(bad, ["qid", "vid"], "left_anti"))


def complete(state: PrunerState, q: QueryGraph) -> bool:
    """Does every query vertex have a match?"""
    return (state.vertices.agg(F.bit_or("match_mask")).first()[0] or 0) == q.full_mask


def to_relation(state: PrunerState, q: QueryGraph, collapse: bool = True) -> DataFrame:
    """relation(qid, vid); empty if some query vertex has no match."""
    held = state.vertices.where("match_mask <> 0")
    if collapse and not complete(state, q):
        held = held.where(F.lit(False))
    bits = F.array(*[F.when(M.bit(F.col("match_mask"), i) == 1, F.lit(i)) for i in range(q.n)])
    return held.select(F.explode(F.array_compact(bits)).alias("qid"), "vid")


def simulate(g: GraphSnapshot, q: QueryGraph, mode: str = "dual", strategy: str = "counter") -> DataFrame:
    """relation(qid, vid) of the maximum match; pairs take over beyond 63 query vertices."""
    if q.n > MASK_LIMIT or strategy == "pairs":
        rel, _ = pair_relation(g, q, mode)
        return rel if rel.select("qid").distinct().count() == q.n else rel.where(F.lit(False))
    return to_relation(bootstrap(g, q, strategy, mode), q)


def label_state(g: GraphSnapshot, q: QueryGraph) -> PrunerState:
    """The weakest pruner: label candidates alone."""
    zero = F.array_repeat(F.lit(0), q.n)
    start = candidate_masks(g, q).withColumn("match_mask", F.col("cand_mask")).withColumn("child_support", zero).withColumn("parent_support", zero)
    return PrunerState(cut(start.select(*STATE_COLUMNS)))
