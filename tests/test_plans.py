"""Plans and read-outs."""

import random

from duograph.operators import simulate as S
from duograph.operators.graphutil import bfs_levels, double_sweep_diameter, effective_diameter, triangles, weak_components
from duograph.operators.joinmatch import match_join
from duograph.operators.trace import ball_sql, trace_supersteps
from duograph.plans.query import QueryGraph, triangle
from duograph.streaming.store import VersionedStore
from tests.test_engine import PAIR, WALK, graph, random_graph


def plan(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_label_pairs_reach_the_scan_and_nothing_is_crossed(spark, tmp_path):
    labels, edges = random_graph(random.Random(1), 30, 90, 4)
    VersionedStore.bucketed(graph(spark, labels, edges).edges, 4).write.parquet(str(tmp_path / "edges"))
    stored = spark.read.parquet(str(tmp_path / "edges"))
    text = plan(S.compatible_edges(stored, triangle()).select("src", "dst"))
    assert "PushedFilters: [Or(" in text and "bucket" not in text.split("ReadSchema")[1].split("\n")[0]
    text = plan(match_join(graph(spark, labels, edges), triangle()))
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    text = plan(S.support_masks(S.half_edges(stored, triangle()), S.candidate_masks(graph(spark, labels, edges), triangle()).withColumnRenamed("cand_mask", "match_mask")))
    assert text.count("partial_bit_or") >= 1


def test_trace_of_the_worked_example(spark):
    labels, edges = WALK
    got = {}
    for r in trace_supersteps(graph(spark, labels, edges), PAIR).collect():
        got[r["superstep"], r["vid"]] = (tuple(r["ms"]), r["parents"] or {}, r["children"] or {})
    assert {v: got[0, v][0] for v in (1, 2, 3, 5)} == {1: (0,), 2: (1,), 3: (0,), 5: (1,)}
    assert {v: got[1, v][0] for v in (1, 2, 3, 5)} == {1: (), 2: (1,), 3: (0,), 5: ()}
    assert got[1, 2][1:] == ({3: [0]}, {3: [0]}) and got[1, 3][1:] == ({2: [1]}, {2: [1]})


def test_utilities(spark):
    labels, edges = random_graph(random.Random(9), 18, 26, 2)
    g = graph(spark, labels, edges)
    near = {v: {b for a, b in edges if a == v} | {a for a, b in edges if b == v} for v in labels}

    def levels(s):
        seen, wave, d = {s: 0}, [s], 0
        while wave:
            d += 1
            wave = [w for v in wave for w in near[v] if w not in seen and not seen.update({w: d})]
        return seen

    start = min(a for a, _ in edges)
    want = levels(start)
    assert {r["vid"]: r["depth"] for r in bfs_levels(g.edges, start, directed=False).collect()} == want
    assert {r["vid"]: r["depth"] for r in ball_sql(g, start, 2).collect()} == {v: d for v, d in want.items() if d <= 2}
    far = max(want, key=lambda v: (want[v], -v))
    assert double_sweep_diameter(g.edges, start) == max(levels(far).values())
    comp = {r["vid"]: r["component"] for r in weak_components(g.edges).collect()}
    assert comp == {v: min(levels(v)) for v in labels if near[v]}
    und = {(min(e), max(e)) for e in edges}
    assert {tuple(r) for r in triangles(g.edges).collect()} == {(a, b, c) for a, b in und for c in labels if b < c and (a, c) in und and (b, c) in und}
    roots = spark.createDataFrame([(start,)], "vid long")
    depths = sorted(d for d in want.values() if d)
    assert effective_diameter(g.edges, roots, 0.9, 20) == depths[int(-(-0.9 * len(depths) // 1)) - 1]


def test_large_query_uses_pairs(spark):
    n = 70
    q = QueryGraph(tuple([0] * n), tuple((i, (i + 1) % n) for i in range(n)))
    g = graph(spark, {1: 0, 2: 0, 3: 0}, {(1, 2), (2, 1), (2, 3)})
    assert {(r["qid"], r["vid"]) for r in S.simulate(g, q).collect()} == {(i, v) for i in range(n) for v in (1, 2)}
