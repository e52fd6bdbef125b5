"""Incremental exact matching: what a batch of updates adds to and takes from the match set."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.model import GraphSnapshot, LateState, PrunerState
from duograph.operators import nearby
from duograph.operators.ball import ball
from duograph.operators.joinmatch import BROADCAST_EDGES, grow, match_ids, match_join, names
from duograph.operators.localmatch import match_in_balls
from duograph.operators.maintain import maintain
from duograph.operators.nearby import Laid
from duograph.operators.prune import masked_edges
from duograph.operators.simulate import bootstrap, compatible_edges, complete, label_state
from duograph.operators.updates import advanced
from duograph.plans.loop import cut, cut_counting
from duograph.plans.query import QueryGraph


def anchored(edges: DataFrame, fresh: DataFrame, q: QueryGraph, masked: bool) -> DataFrame:
    """New embeddings, once each.  In pipeline i query edge i is an inserted edge, earlier query edges are old ones, and
    later ones are any; pipelines whose label pair no inserted edge has are not built."""
    keys = fresh.select("src", "dst").distinct().withColumn("is_new", F.lit(True))
    all_, _, rows = cut_counting(edges.join(keys, ["src", "dst"], "left").withColumn("is_new", F.coalesce("is_new", F.lit(False))), F.lit(True))
    old, new = all_.where("not is_new"), all_.where("is_new")
    small = rows <= BROADCAST_EDGES
    have = {(r[0], r[1]) for r in new.select("src_label", "dst_label").distinct().collect()}
    out = None
    for i, (a, b) in enumerate(q.edges):
        if (q.labels[a], q.labels[b]) not in have:
            continue
        tables = [old if j < i else all_ for j in range(len(q.edges))]
        part = grow(new, q, q.edge_order(i), tables, small, masked).select(*names(q.n))
        out = part if out is None else out.unionByName(part)
    spark = edges.sparkSession
    return out if out is not None else spark.createDataFrame([], ", ".join(f"{c} long" for c in names(q.n)))


def by_balls(g: GraphSnapshot, fresh: DataFrame, q: QueryGraph, scope: str = "union") -> DataFrame:
    """New embeddings from the balls round inserted edges; repeats from overlapping balls go."""
    roots = cut(fresh.select(F.xxhash64("src", "dst").alias("root"), "src", "dst").distinct())
    _, edges = ball(g, roots, q.diameter, scope)
    found = match_in_balls(edges, q, roots).select("binding").distinct()
    return found.select(*[F.get("binding", i).alias(c) for i, c in enumerate(names(q.n))])


def lost(matches: DataFrame, net: DataFrame, small: bool = False) -> DataFrame:
    """match_id of stored matches whose image has a removed edge: no search is needed.  ``small``: few updates, counted."""
    gone = net.where("op = '-'").select("src", "dst")
    gone = F.broadcast(gone) if small else gone
    own = matches.select("match_id", F.explode("edge_image").alias("e")).select("match_id", "e.src", "e.dst")
    return own.join(gone, ["src", "dst"], "left_semi").select("match_id").distinct()


def merge_matches(matches: DataFrame, delta: DataFrame) -> DataFrame:
    """The next match set: stored matches without the lost, with the new."""
    kept = matches.join(delta.where("change = '-'").select("match_id").distinct(), "match_id", "left_anti")
    return kept.unionByName(delta.where("change = '+'").drop("change"))


@dataclass
class MatcherState:
    """known: the matches' bindings, where the driver has just found them all."""

    graph: GraphSnapshot
    pruner: PrunerState | LateState | None
    matches: DataFrame
    laid: Laid | None = None
    known: list[tuple[int, ...]] | None = None


@dataclass
class StepResult:
    state: MatcherState
    delta: DataFrame
    net: DataFrame


class DeltaMatcher:
    """Keeps the match set of a changing graph.

    mode: ``anchored`` joins or ``ball`` search.  prune: False, or "dual", "simulation", "label"; every pruner keeps all
    matches.  The pruned search runs on the pruner's graph of the next snapshot.  With the dual pruner and anchored search
    a batch that touches little is worked out on the driver (``nearby``), and one on a graph of few compatible edges too;
    ``near`` turns both off.
    """

    def __init__(self, q: QueryGraph, mode: str = "anchored", prune: str | bool = "dual", scope: str = "union", near: bool = True, **rules: str):
        if rules.get("reactivation") == "one_hop":
            raise ValueError("one-hop reactivation can lose matches and may not feed the matcher")
        self.q, self.mode, self.scope, self.rules = q, mode, scope, rules
        self.prune = "dual" if prune is True else prune or ""
        if not q.connected:
            raise ValueError("the query is not connected")
        self.near = near and mode == "anchored" and self.prune == "dual" and bool(q.edges) and not rules

    def pruner(self, g: GraphSnapshot) -> PrunerState | None:
        if self.prune == "label":
            return label_state(g, self.q)
        return bootstrap(g, self.q, mode=self.prune) if self.prune else None

    def initialise(self, g: GraphSnapshot) -> MatcherState:
        """The first match set: on the driver if few compatible edges leave few matches, else by joins on the pruned snapshot."""
        g = GraphSnapshot(cut(g.vertices), cut(g.edges), g.version)
        if self.near:
            try:
                edges, state = nearby.solved_edges(g, self.q, nearby.fetched(g.edges, self.q))
                found = nearby.found_all(edges, self.q)
                return MatcherState(g, state, self.told(g, found), known=found)
            except nearby.TooLarge:
                pass
        state = self.pruner(g)
        return MatcherState(g, state, cut(match_ids(match_join(g, self.q, state=state), self.q)))

    def told(self, g: GraphSnapshot, found: list[tuple[int, ...]], **kept: list) -> DataFrame:
        """Embeddings found on the driver, as stored matches, after the columns ``kept``."""
        x = np.array(found, np.int64).reshape(-1, self.q.n)
        columns = {k: pa.array(v, pa.string()) for k, v in kept.items()} | {c: pa.array(x[:, i]) for i, c in enumerate(names(self.q.n))}
        return match_ids(g.edges.sparkSession.createDataFrame(pa.table(columns)), self.q, *kept)

    def step_near(self, old: MatcherState, updates: DataFrame, conflict: str) -> StepResult:
        """A batch on the driver; raises TooLarge before anything has changed."""
        laid, q = old.laid or Laid(old.graph.edges, old.pruner, old.graph.vertices), self.q
        spark = updates.sparkSession
        rows, known = nearby.netted(updates, laid, conflict)
        at = nearby.Near(laid, q, rows)
        steps = nearby.maintained(at, rows, q)
        found = sorted(nearby.found_near(at, rows, q))
        nxt = nearby.laid_over(laid, at, rows, known)
        net = spark.createDataFrame(rows, "op string, src long, dst long, src_label int, dst_label int")
        new = self.told(old.graph, found, change=["+"] * len(found))
        gone = [(s, d) for op, s, d, *_ in rows if op == "-"]
        ids = [r["match_id"] for r in nearby.gathered(lost(old.matches, net, True), nearby.ROWS)] if gone else []
        delta, matches = new, old.matches
        if ids:
            keys = F.broadcast(spark.createDataFrame([(x,) for x in ids], "match_id string"))
            delta = delta.unionByName(old.matches.join(keys, "match_id", "left_semi").withColumn("change", F.lit("-")).select(*delta.columns))
        if ids or found:
            delta = cut(delta)
            matches = cut(merge_matches(old.matches, delta))
        return StepResult(MatcherState(nxt.graph(old.graph.version + 1), nxt.maintained(steps), matches, nxt), delta, net)

    def step_solved(self, old: MatcherState, g: GraphSnapshot, net: DataFrame, both: DataFrame) -> StepResult:
        """A batch too large for waves whose next snapshot has few compatible edges: relation and search on the driver.

        The vertex state is worked out when a later step asks for it; raises TooLarge before anything has changed."""
        q = self.q
        t = nearby.fetched(both, q)
        had, op = pc.equal(t["there"], True), pc.fill_null(t["op"], "")
        ends = lambda rows: set(zip(rows["src"].to_pylist(), rows["dst"].to_pylist()))
        stays = pc.not_equal(op, "-")
        fresh, less = t.filter(pc.and_(stays, pc.invert(had))), t.filter(pc.invert(stays))
        edges, state = nearby.solved_edges(g, q, t.filter(stays))
        found = nearby.found_all(edges, q)
        new = nearby.using(found, ends(fresh), q)
        gone = nearby.using(old.known or [], ends(less), q)
        delta = self.told(g, new + gone, change=["+"] * len(new) + ["-"] * len(gone))
        if old.known is None:
            stored = old.matches.join(lost(old.matches, net), "match_id", "left_semi").withColumn("change", F.lit("-"))
            delta = cut(delta.unionByName(stored.select(*delta.columns)))
        return StepResult(MatcherState(g, state, self.told(g, found), known=found), delta, net)

    def step(self, old: MatcherState, updates: DataFrame, conflict: str = "cancel") -> StepResult:
        if self.near:
            try:
                return self.step_near(old, updates, conflict)
            except nearby.TooLarge:
                pass
        before = old.graph if old.laid is None else replace(old.graph, vertices=cut(old.graph.vertices))
        net, g, both = advanced(before, updates, conflict)
        if self.near:
            try:
                return self.step_solved(old, g, net, both)
            except nearby.TooLarge:
                pass
        state = maintain(old.pruner, g, net, self.q, **self.rules) if self.prune == "dual" else self.pruner(g)
        fresh = net.where("op = '+'")
        if state is not None and not complete(state, self.q):
            found = anchored(g.edges.where(F.lit(False)), fresh, self.q, False)
        elif self.mode == "anchored":
            edges = masked_edges(g, state, self.q) if state is not None else compatible_edges(g.edges, self.q)
            found = anchored(edges, fresh, self.q, state is not None)
        elif self.mode == "ball":
            graph = g
            if state is not None:
                kept = cut(masked_edges(g, state, self.q).drop("src_mask", "dst_mask"))
                graph, fresh = GraphSnapshot(g.vertices, kept, g.version), fresh.join(kept.select("src", "dst"), ["src", "dst"], "left_semi")
            found = by_balls(graph, fresh, self.q, self.scope)
        else:
            raise ValueError(self.mode)
        new = match_ids(found, self.q).withColumn("change", F.lit("+"))
        gone = old.matches.join(lost(old.matches, net), "match_id", "left_semi").withColumn("change", F.lit("-"))
        delta = cut(new.unionByName(gone).select("change", "match_id", "binding", "edge_image"))
        return StepResult(MatcherState(g, state, cut(merge_matches(old.matches, delta))), delta, net)

    def replay(self, g: GraphSnapshot, updates: DataFrame, batches: int) -> DataFrame:
        """version, change, binding over numbered batches (column batch)."""
        state, out = self.initialise(g), None
        for b in range(batches):
            r = self.step(state, updates.where(F.col("batch") == b))
            state = r.state
            part = r.delta.select(F.lit(b + 1).cast("long").alias("version"), "change", "binding")
            out = part if out is None else out.unionByName(part)
        return out
