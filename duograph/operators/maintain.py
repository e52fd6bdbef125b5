"""Incremental maintenance of the maximum dual match over one batch.

Counters follow every compatible update; only unsafe ones trigger tests.  Deletions propagate losses.  Insertions first
reactivate: starting from the ends of unsafe insertions, label candidates outside the relation are taken back along
edges that a query edge fits, and elimination then runs over what was taken back.  ``one_hop`` reactivates only next to
the inserted edges; it can miss matches and is kept to show that.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.functions import masks as M
from duograph.model import STATE_COLUMNS, GraphSnapshot, PrunerState
from duograph.operators.simulate import bootstrap, bumped, compatible_edges, evaluated, grouped_tally, half_edges, propagate, tallies
from duograph.plans.loop import cut, cut_counting
from duograph.plans.query import QueryGraph

DELETION_RULES = ("unmatched", "no_query_edge", "either", "mask_pair", "none")
INSERTION_RULES = ("both_foreign", "any_foreign", "no_query_edge", "none")


def _ends(rows: DataFrame, state: PrunerState) -> DataFrame:
    held = state.vertices
    for c in ("src", "dst"):
        rows = rows.join(held.select(F.col("vid").alias(c), F.col("match_mask").alias(f"{c}_mask"), F.col("cand_mask").alias(f"{c}_cand")), c, "left")
    return rows.na.fill(0, ["src_mask", "dst_mask", "src_cand", "dst_cand"])


def safe_deletions(net: DataFrame, state: PrunerState, q: QueryGraph, rule: str = "either") -> DataFrame:
    """Deletions with a column ``safe``: they cannot change the relation."""
    d = _ends(net.where("op = '-'"), state)
    unmatched = (F.col("src_mask") == 0) | (F.col("dst_mask") == 0)
    foreign = M.spread(M.label_mask(F.col("src_label"), q), q.children).bitwiseAND(M.label_mask(F.col("dst_label"), q)) == 0
    apart = M.spread(F.col("src_mask"), q.children).bitwiseAND(F.col("dst_mask")) == 0
    safe = {"unmatched": unmatched, "no_query_edge": foreign, "either": unmatched | foreign, "mask_pair": apart, "none": F.lit(False)}[rule]
    return d.withColumn("safe", safe)


def safe_insertions(net: DataFrame, q: QueryGraph, rule: str = "no_query_edge") -> DataFrame:
    """Insertions with a column ``safe``, by labels alone."""
    a, b = M.label_mask(F.col("src_label"), q), M.label_mask(F.col("dst_label"), q)
    safe = {
        "both_foreign": (a == 0) & (b == 0), "any_foreign": (a == 0) | (b == 0),
        "no_query_edge": M.spread(a, q.children).bitwiseAND(b) == 0, "none": F.lit(False),
    }[rule]
    return net.where("op = '+'").withColumn("safe", safe)


def counted(state: DataFrame, net: DataFrame, q: QueryGraph) -> DataFrame:
    """Counters after every compatible update, by the masks before the batch."""
    rows = _ends(compatible_edges(net, q), PrunerState(state))
    sign = F.when(F.col("op") == "+", 1).otherwise(-1).alias("sign")
    told = rows.select(F.col("src").alias("vid"), F.lit(True).alias("is_child"), F.col("dst_mask").alias("mask"), sign).unionByName(
        rows.select(F.col("dst").alias("vid"), F.lit(False).alias("is_child"), F.col("src_mask").alias("mask"), sign)
    )
    return bumped(state, grouped_tally(told, q)).drop("touched")


def closure(state: DataFrame, half: DataFrame, unsafe: DataFrame, q: QueryGraph, hops: int | None = None) -> tuple[DataFrame, int]:
    """(vid, mask) of pairs to take back, and the rounds it took.

    A pair is reached from a neighbour's pair if a query edge runs between them in the data edge's direction.
    """
    spare = lambda s: s.select("vid", F.col("cand_mask").bitwiseAND(F.bitwise_not("match_mask")).alias("spare"), "cand_mask")
    free = spare(state)
    ends = unsafe.select(F.col("src").alias("vid"), F.col("dst").alias("other"), F.lit(True).alias("is_child")).unionByName(
        unsafe.select(F.col("dst").alias("vid"), F.col("src").alias("other"), F.lit(False).alias("is_child"))
    )
    cand = state.select(F.col("vid").alias("other"), F.col("cand_mask").alias("other_cand"))
    fitting = F.when(F.col("is_child"), M.spread(F.col("other_cand"), q.parents)).otherwise(M.spread(F.col("other_cand"), q.children))
    seed = ends.join(cand, "other").select("vid", fitting.alias("m")).groupBy("vid").agg(F.bit_or("m").alias("m"))
    front, left, _ = cut_counting(seed.join(free, "vid").select("vid", F.col("m").bitwiseAND(F.col("spare")).alias("mask")).where("mask <> 0"), F.lit(True))
    seen, rounds = front, 0
    while (hops is None or rounds < hops) and left:
        rounds += 1
        heard = half.join(front.select(F.col("vid").alias("other"), "mask"), "other")
        reach = F.when(F.col("is_child"), M.spread(F.col("mask"), q.parents)).otherwise(M.spread(F.col("mask"), q.children))
        met = heard.select(F.col("at").alias("vid"), reach.alias("m")).groupBy("vid").agg(F.bit_or("m").alias("m"))
        known = seen.select("vid", F.col("mask").alias("had"))
        fresh = met.join(free, "vid").join(known, "vid", "left").select(
            "vid", F.col("m").bitwiseAND(F.col("spare")).bitwiseAND(F.bitwise_not(F.coalesce("had", F.lit(0).cast("long")))).alias("mask")
        )
        front, left, _ = cut_counting(fresh.where("mask <> 0"), F.lit(True))
        seen = cut(seen.unionByName(front).groupBy("vid").agg(F.bit_or("mask").alias("mask")))
    return seen, rounds


def maintain(
    state: PrunerState, g_next: GraphSnapshot, net: DataFrame, q: QueryGraph, deletion_rule: str = "either",
    insertion_rule: str = "no_query_edge", reactivation: str = "closure", phases: str = "two", strategy: str = "incremental",
) -> PrunerState:
    """State of the next snapshot after a netted, labelled batch; equal to a rebuild unless ``one_hop`` is asked for."""
    if strategy == "rebuild":
        return bootstrap(g_next, q)
    half = cut(half_edges(g_next.edges, q))
    unsafe_del = safe_deletions(net, state, q, deletion_rule).where("not safe")
    unsafe_ins = safe_insertions(net, q, insertion_rule).where("not safe")
    touched = unsafe_del.select(F.col("src").alias("vid")).unionByName(unsafe_del.select(F.col("dst").alias("vid"))).distinct()
    now = counted(state.vertices, net, q)
    steps = 0
    if phases == "two":
        tested = now.join(touched.withColumn("test", F.lit(True)), "vid", "left")
        now, k = propagate(evaluated(tested, q, True, F.coalesce("test", F.lit(False))), half, q, True)
        steps += k
    now = now.select(*STATE_COLUMNS) if phases == "two" else cut(now.select(*STATE_COLUMNS))
    back, k = closure(now, half, unsafe_ins, q, None if reactivation == "closure" else 1)
    steps += k
    revived = now.join(back.withColumnRenamed("mask", "back"), "vid", "left").withColumn("back", F.coalesce("back", F.lit(0).cast("long")))
    revived = revived.withColumn("match_mask", F.col("match_mask").bitwiseOR(F.col("back")))
    told = bumped(revived, tallies(half, back, q, 1)).drop("touched")
    test = F.col("back") != 0
    if phases == "one":
        told = told.join(touched.withColumn("test", F.lit(True)), "vid", "left")
        test = test | F.coalesce("test", F.lit(False))
    done, k = propagate(evaluated(told, q, True, test), half, q, True)
    return PrunerState(done.select(*STATE_COLUMNS), steps + k)
