"""Traces of updates, the recursive bootstrap, measures, aggregates over balls, and the stream's netting operators."""

import random

import pytest
from pyspark.sql import functions as F

from duograph.operators import metrics
from duograph.operators import simulate as S
from duograph.operators.baseline import cogrouped, recompute
from duograph.operators.delta import DeltaMatcher
from duograph.operators.joinmatch import names
from duograph.operators.maintain import maintain
from duograph.operators.trace import relation_sql, trace_update, traced
from duograph.operators.udtf import canonical
from duograph.operators.updates import apply_updates, net_updates, with_labels
from duograph.plans.query import QueryGraph, triangle
from duograph.session import MatcherConfig, explain_step, register
from duograph.streaming.run import deduplicated, short_lived
from tests.brute import raw_relation
from tests.test_engine import TAILED, graph, random_graph, rel, state_pairs, updates


def test_update_trace_ends_where_maintenance_does(spark):
    rng = random.Random(8)
    labels, edges = random_graph(rng)
    batch = [("-", *e) for e in sorted(edges)[:3]] + [("+", a, b) for a, b in ((1, 2), (3, 4), (5, 6)) if (a, b) not in edges]
    g = graph(spark, labels, edges)
    q = triangle((0, 1, 2))
    state = S.bootstrap(g, q)
    net = with_labels(net_updates(updates(spark, batch), g), g)
    after = apply_updates(g, net)
    rows = trace_update(state, after, net, q).collect()
    last = max(r["superstep"] for r in rows if r["phase"] == "addition")
    got = {(i, r["vid"]) for r in rows if r["phase"] == "addition" and r["superstep"] == last for i in r["ms"]}
    now = (edges - {(a, b) for o, a, b in batch if o == "-"}) | {(a, b) for o, a, b in batch if o == "+"}
    assert got == state_pairs(maintain(state, after, net, q), q) == raw_relation(labels, now, q)


def test_traces_go_on_from_one_another(spark):
    """A trace may start where another one ended."""
    labels, edges = random_graph(random.Random(8))
    g, q = graph(spark, labels, edges), triangle((0, 1, 2))
    own, now = S.bootstrap(g, q), set(edges)
    for batch in ([("+", a, b) for a, b in ((1, 2), (3, 4), (5, 6)) if (a, b) not in edges], [("-", *e) for e in sorted(edges)[:5]]):
        net = with_labels(net_updates(updates(spark, batch), g), g)
        g = apply_updates(g, net)
        own = traced(own, g, net, q)[1]
        now = (now - {(a, b) for o, a, b in batch if o == "-"}) | {(a, b) for o, a, b in batch if o == "+"}
        assert state_pairs(own, q) == raw_relation(labels, now, q)


def test_recursive_bootstrap(spark):
    for seed in (1, 2):
        labels, edges = random_graph(random.Random(seed))
        assert rel(relation_sql(graph(spark, labels, edges), TAILED if seed == 1 else triangle((0, 1, 2)))) == raw_relation(labels, edges, TAILED if seed == 1 else triangle((0, 1, 2)))
    with pytest.raises(ValueError):
        relation_sql(graph(spark, labels, edges), triangle((0, 1, 2)), most=1)


def test_cogrouped_balls_equal_recomputation(spark):
    labels, edges = random_graph(random.Random(3), n=10, m=34, k=2)
    g, q = graph(spark, labels, edges), triangle((0, 1, 0))
    u = updates(spark, [("-", *e) for e in sorted(edges)[:6]] + [("+", b, a) for a, b in sorted(edges)[6:14] if (b, a) not in edges])
    rows = lambda x: sorted(map(tuple, x.select("change", *names(3)).collect()))
    assert rows(cogrouped(g, u, q)) == rows(recompute(g, u, q))


@pytest.mark.parametrize("tail", [500_000, 3])
def test_kept_vertices_on_the_driver_and_by_supersteps(spark, monkeypatch, tail):
    """Before, only the supersteps could count what a pruner keeps."""
    monkeypatch.setattr(S, "TAIL", tail)
    labels, edges = {1: 0, 2: 1, 3: 2, 4: 0, 5: 1, 6: 5}, {(1, 2), (2, 3), (3, 1), (4, 5), (5, 3), (6, 1)}
    q = triangle((0, 1, 2))
    left = {v for _, v in raw_relation(labels, edges, q)}
    assert left == {1, 2, 3} and metrics.kept(graph(spark, labels, edges), q).first()["kept"] == len(left)


def test_measures(spark):
    labels, edges = random_graph(random.Random(4))
    g, q = graph(spark, labels, edges), triangle((0, 1, 2))
    u = updates(spark, [("-", *e) for e in sorted(edges)[:4]])
    m = DeltaMatcher(q)
    row = metrics.mean_metrics(m, m.initialise(g), [(u, 4), (updates(spark, [("+", *sorted(edges)[0])]), 1)])
    assert row["steps"] == 2 and row["updates"] == 5 and abs(row["mean_update_ms"] * row["updates_per_s"] - 1000) < 1e-6
    gain = metrics.prune_gain(g, q, u, 4)
    assert gain["gain"] == gain["unpruned_ms"] / gain["pruned_ms"] > 0
    assert [r["efficiency"] for r in metrics.speedups({1: 80.0, 2: 40.0, 4: 40.0})] == [1.0, 1.0, 0.5]
    before = metrics.shuffle_bytes(spark)
    spark.range(1000).repartition(4, "id").count()
    assert metrics.shuffle_bytes(spark) > before


def test_canonical_image(spark):
    q = triangle((0, 0, 0))
    d = spark.createDataFrame([([3, 1, 2],), ([1, 2, 3],), ([2, 3, 1],), ([1, 3, 2],)], "b array<long>")
    assert sorted(tuple(r[0]) for r in d.select(canonical(q)("b")).collect()) == [(1, 2, 3)] * 3 + [(1, 3, 2)]
    assert d.limit(0).select(canonical(q)("b")).count() == 0


def test_session_glue(spark):
    register(spark)
    assert spark.sql("select * from query_edges('(a:0)->(b:1)->(a)')").count() == 2
    m = MatcherConfig("(a:0)->(b:1)->(c:2)->(a)").matcher()
    assert m.q == QueryGraph((0, 1, 2), ((0, 1), (1, 2), (2, 0)))
    labels, edges = random_graph(random.Random(4))
    assert "Physical Plan" in explain_step(m, m.initialise(graph(spark, labels, edges)), updates(spark, [("-", *sorted(edges)[0])]))


def test_stream_netting(spark, tmp_path):
    rows = [(0, "+", 1, 2, "00:00"), (0, "+", 1, 2, "00:01"), (1, "-", 1, 2, "00:20"), (2, "+", 3, 4, "00:00"), (3, "-", 3, 4, "02:00")]
    d = spark.createDataFrame(rows, "seq long, op string, src long, dst long, at string").withColumn("ts", F.expr("cast('2024-01-01 ' || at || ':00' as timestamp)")).drop("at")
    d.coalesce(1).write.parquet(str(tmp_path / "u"))
    stream = lambda: spark.readStream.schema(d.schema).parquet(str(tmp_path / "u"))
    for name, made in (("netted", deduplicated(stream())), ("short", short_lived(stream()))):
        made.writeStream.format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start().awaitTermination()
    assert sorted(r["seq"] for r in spark.table("netted").collect()) == [0, 1, 2, 3]
    assert {(r["src"], r["dst"]) for r in spark.table("short").collect()} == {(1, 2)}
