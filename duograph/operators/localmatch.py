"""A small in-memory exact matcher for balls and fixtures: backtracking over candidate lists."""

from __future__ import annotations

from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.plans.query import QueryGraph


class TooLong(Exception):
    """The search takes more steps than it may."""


def match_local(edges: Iterable[tuple[int, int, int, int]], q: QueryGraph, induced: bool = False, anchor: tuple[int, int] | None = None, most: int | None = None) -> list[tuple[int, ...]]:
    """Embeddings in edges (src, dst, src_label, dst_label); with an anchor only those that use that edge.  A search of
    more than ``most`` steps raises TooLong, for callers that then go another way."""
    out: dict[int, set[int]] = {}
    into: dict[int, set[int]] = {}
    label: dict[int, int] = {}
    for s, d, a, b in edges:
        out.setdefault(s, set()).add(d)
        into.setdefault(d, set()).add(s)
        label[s], label[d] = a, b
    empty: set[int] = set()
    children = [{b for a, b in q.edges if a == v} for v in range(q.n)]
    parents = [{a for a, b in q.edges if b == v} for v in range(q.n)]
    of_label: dict[int, list[int]] = {}
    for v, x in label.items():
        of_label.setdefault(x, []).append(v)
    able = [
        {v for v in of_label.get(q.labels[i], ()) if len(out.get(v, empty)) >= len(children[i]) and len(into.get(v, empty)) >= len(parents[i])}
        for i in range(q.n)
    ]
    if not all(able):
        return []
    order = [min(range(q.n), key=lambda i: (len(able[i]), i))]
    while len(order) < q.n:
        rest = [i for i in range(q.n) if i not in order]
        order.append(min(rest, key=lambda i: (-len(q.neighbours[i] & set(order)), len(able[i]), i)))
    found: list[tuple[int, ...]] = []
    image: dict[int, int] = {}
    steps = 0
    query_edges = set(q.edges)

    def fits(i: int, v: int) -> bool:
        for j, w in image.items():
            if w == v:
                return False
            if induced:
                if ((i, j) in query_edges) != (w in out.get(v, empty)) or ((j, i) in query_edges) != (v in out.get(w, empty)):
                    return False
        return (i, i) not in query_edges or v in out.get(v, empty)

    def extend(k: int) -> None:
        nonlocal steps
        steps += 1
        if most is not None and steps > most:
            raise TooLong
        if k == q.n:
            if anchor is None or any((image[a], image[b]) == anchor for a, b in q.edges):
                found.append(tuple(image[i] for i in range(q.n)))
            return
        i = order[k]
        pool = able[i]
        for j in order[:k]:
            if j in children[i]:
                pool = pool & into.get(image[j], empty)
            if j in parents[i]:
                pool = pool & out.get(image[j], empty)
        for v in sorted(pool):
            if fits(i, v):
                image[i] = v
                extend(k + 1)
                del image[i]

    extend(0)
    return found


def match_in_balls(ball_edges: DataFrame, q: QueryGraph, anchors: DataFrame | None = None, induced: bool = False) -> DataFrame:
    """root, binding: matches of every ball; with anchors(root, src, dst) only those using the root's own edge."""
    if anchors is not None:
        ball_edges = ball_edges.join(anchors.select("root", F.col("src").alias("a_src"), F.col("dst").alias("a_dst")), "root")
    else:
        ball_edges = ball_edges.withColumn("a_src", F.lit(None).cast("long")).withColumn("a_dst", F.lit(None).cast("long"))

    def run(x: pd.DataFrame) -> pd.DataFrame:
        anchor = None if pd.isna(x["a_src"].iloc[0]) else (int(x["a_src"].iloc[0]), int(x["a_dst"].iloc[0]))
        rows = zip(x["src"], x["dst"], x["src_label"], x["dst_label"])
        found = match_local(rows, q, induced, anchor)
        own = pd.Series([x["root"].iloc[0]] * len(found), dtype="int64")
        return pd.DataFrame({"root": own, "binding": pd.Series([list(map(int, f)) for f in found], dtype=object)})

    keep = ball_edges.where("src_label is not null and dst_label is not null")
    return keep.groupBy("root").applyInPandas(run, "root long, binding array<long>")
