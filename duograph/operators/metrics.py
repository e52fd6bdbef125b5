"""Cost and accuracy measures of one step or run."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from duograph.model import GraphSnapshot, PrunerState
from duograph.operators import simulate
from duograph.operators.ball import ball
from duograph.operators.delta import DeltaMatcher, MatcherState
from duograph.operators.maintain import safe_deletions, safe_insertions
from duograph.operators.prune import reduced
from duograph.operators.simulate import bootstrap
from duograph.plans.loop import cut, cut_counting
from duograph.plans.query import QueryGraph


def timed(run: Callable[[], object]) -> tuple[object, float]:
    began = time.perf_counter()
    out = run()
    return out, (time.perf_counter() - began) * 1000


def step_metrics(m: DeltaMatcher, state: MatcherState, updates: DataFrame, batch_size: int) -> tuple[MatcherState, dict]:
    """Latency runs from the batch's hand-over until all its matches are found; throughput follows from it."""
    result, ms = timed(lambda: m.step(state, updates))
    counts = {r["change"]: r["n"] for r in result.delta.groupBy("change").agg(F.count("*").alias("n")).collect()}
    pruner = result.state.pruner
    return result.state, {
        "mode": m.mode, "prune": m.prune, "d": m.q.diameter, "batch_size": batch_size, "latency_ms": ms,
        "updates_per_s": 1000 * batch_size / ms if ms else 0.0, "supersteps": pruner.supersteps if pruner else 0,
        "new_matches": counts.get("+", 0), "lost_matches": counts.get("-", 0),
    }


def safe_share(net: DataFrame, state, q: QueryGraph) -> float:
    """Percentage of a batch's updates that need no test."""
    both = safe_deletions(net, state, q).select("safe").unionByName(safe_insertions(net, q).select("safe"))
    r = both.agg(F.count_if("safe").alias("safe"), F.count("*").alias("all")).first()
    return 100.0 * r["safe"] / r["all"] if r["all"] else 100.0


def ball_sizes(g: GraphSnapshot, roots: DataFrame, depth: int, scope: str = "union") -> DataFrame:
    """root, ball_vertices, ball_edges: what an unpruned search would ship."""
    v, e = ball(g, roots, depth, scope)
    nv = v.groupBy("root").agg(F.count("*").alias("ball_vertices"))
    ne = e.groupBy("root").agg(F.count("*").alias("ball_edges"))
    return nv.join(ne, "root", "left").na.fill(0, ["ball_edges"])


def kept(g: GraphSnapshot, q: QueryGraph) -> DataFrame:
    """kept: vertices that the maximum match leaves.  Only compatible edges tell, so up to TAIL of them are worked out on
    the driver; more go through the supersteps."""
    e, _, n = cut_counting(simulate.compatible_edges(g.edges, q), F.lit(True))
    if n > simulate.TAIL:
        state = bootstrap(g, q, half=cut(simulate.half_edges(e, q)))
        return state.vertices.agg(F.count_if(F.col("match_mask") != 0).alias("kept"))
    rows = e.toArrow()
    src, dst, a, b = (rows[c].to_numpy() for c in ("src", "dst", "src_label", "dst_label"))
    ids, at = np.unique(np.concatenate((src, dst)), return_inverse=True)
    label = np.zeros(len(ids), np.int64)
    label[at] = np.concatenate((a, b))
    left, _ = simulate.solved(label, at[: len(src)], at[len(src) :], q)
    return g.edges.sparkSession.createDataFrame([(int(np.count_nonzero(left)),)], "kept long")


def reduction_report(cases: list[tuple[str, str, GraphSnapshot, QueryGraph]]) -> DataFrame:
    """graph, query, d, vertices, kept, reduction_pct of each case."""
    out = None
    for name, shape, g, q in cases:
        row = reduced(g, kept(g, q)).select(
            F.lit(name).alias("graph"), F.lit(shape).alias("query"), F.lit(q.diameter).cast("long").alias("d"), "vertices", "kept", "reduction_pct"
        )
        out = row if out is None else out.unionByName(row)
    return out


def containment_report(g: GraphSnapshot, q: QueryGraph, matches: DataFrame) -> DataFrame:
    """criterion, n_vertices: matched vertices under isomorphism, dual simulation, simulation; and, for each containment,
    how many vertices break it (0)."""
    from duograph.operators.simulate import to_relation

    iso = matches.select(F.explode(F.array(*matches.columns)).alias("vid")).distinct()
    dual = to_relation(bootstrap(g, q), q).select("vid").distinct()
    sim = to_relation(bootstrap(g, q, mode="simulation"), q).select("vid").distinct()
    row = lambda name, d: d.agg(F.count("*").alias("n_vertices")).select(F.lit(name).alias("criterion"), "n_vertices")
    return (
        row("isomorphism", iso).unionByName(row("dual", dual)).unionByName(row("simulation", sim))
        .unionByName(row("isomorphism outside dual", iso.join(dual, "vid", "left_anti")))
        .unionByName(row("dual outside simulation", dual.join(sim, "vid", "left_anti")))
    )


def mean_metrics(m: DeltaMatcher, state: MatcherState, batches: Iterable[tuple[DataFrame, int]]) -> dict:
    """Means over successive batches (updates, size): latency of a batch and of an update, and updates a second."""
    ms, size, steps = 0.0, 0, 0
    for updates, n in batches:
        state, row = step_metrics(m, state, updates, n)
        ms, size, steps = ms + row["latency_ms"], size + n, steps + 1
    return {"steps": steps, "updates": size, "mean_batch_ms": ms / max(steps, 1), "mean_update_ms": ms / max(size, 1), "updates_per_s": 1000 * size / ms if ms else 0.0}


def speedups(latency_ms: dict[int, float]) -> list[dict]:
    """Latency by number of workers as speedup over the fewest workers, and as efficiency."""
    least = min(latency_ms)
    rows = [(w, latency_ms[w], latency_ms[least] / latency_ms[w]) for w in sorted(latency_ms)]
    return [{"workers": w, "latency_ms": ms, "speedup": s, "efficiency": s * least / w} for w, ms, s in rows]


def prune_gain(g: GraphSnapshot, q: QueryGraph, updates: DataFrame, size: int, mode: str = "ball") -> dict:
    """How many times faster a step is with the pruner; both steps find the same changes."""
    rows = {}
    for prune in ("dual", False):
        m = DeltaMatcher(q, mode, prune)
        rows[prune] = step_metrics(m, m.initialise(g), updates, size)[1]
    with_it, without = rows["dual"]["latency_ms"], rows[False]["latency_ms"]
    return {"mode": mode, "pruned_ms": with_it, "unpruned_ms": without, "gain": without / with_it, "new": rows["dual"]["new_matches"], "lost": rows["dual"]["lost_matches"]}


def notices(half: DataFrame, news: DataFrame, workers: int) -> DataFrame:
    """notices, crossing: messages when news(vid) is told to all neighbours, and those that leave a worker if vertices
    are dealt by id modulo ``workers``."""
    told = half.join(news.select(F.col("vid").alias("other")), "other")
    return told.agg(F.count("*").alias("notices"), F.count_if(F.pmod("other", F.lit(workers)) != F.pmod("at", F.lit(workers))).alias("crossing"))


def state_bytes(state: PrunerState, q: QueryGraph) -> DataFrame:
    """vertices, bytes: the pruner's fixed-width state, an id, a label, two masks and two counters a query vertex."""
    return state.vertices.agg(F.count("*").alias("vertices")).withColumn("bytes", F.col("vertices") * (8 + 4 + 8 + 8 + 2 * 4 * q.n))


def shuffle_bytes(spark: SparkSession) -> int:
    """Bytes all executors have written to shuffles since the session's start; the difference of two readings is a
    step's communication."""
    found = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(found.apply(i).totalShuffleWrite() for i in range(found.size()))
