import random

import pytest
from pyspark.sql import functions as F

from duograph.model import GraphSnapshot
from duograph.operators import nearby
from duograph.operators import simulate as S
from duograph.operators.baseline import SequentialNeighbourhoodMatcher, recompute
from duograph.operators.ball import ball
from duograph.operators.delta import DeltaMatcher
from duograph.operators.joinmatch import match_join, names, to_subgraphs
from duograph.operators.localmatch import TooLong, match_in_balls, match_local
from duograph.operators.maintain import maintain, safe_deletions, safe_insertions
from duograph.operators.prune import pruned_graph
from duograph.operators.updates import advanced, apply_updates, net_updates, with_labels
from duograph.plans.query import QueryGraph, clique5, triangle, twin_wheel17, wheel12
from tests.brute import embeddings, raw_relation, relation

PAIR = QueryGraph((1, 2), ((0, 1), (1, 0)))
TAILED = QueryGraph((0, 1, 2, 3), ((0, 1), (1, 2), (2, 0), (2, 3)))


def graph(spark, labels, edges):
    v = spark.createDataFrame(sorted(labels.items()), "vid long, label int")
    e = spark.createDataFrame([(a, b, labels.get(a), labels.get(b)) for a, b in sorted(edges)], "src long, dst long, src_label int, dst_label int")
    return GraphSnapshot(v, e)


def random_graph(rng, n=14, m=34, k=3):
    labels = {v: rng.randrange(k) for v in range(n)}
    return labels, {(a, b) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(m)) if a != b}


def rel(df):
    return {(r["qid"], r["vid"]) for r in df.collect()}


def state_pairs(state, q):
    return {(i, r["vid"]) for r in state.vertices.collect() for i in range(q.n) if r["match_mask"] >> i & 1}


def updates(spark, rows):
    return spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "seq long, op string, src long, dst long")


def test_query_graphs():
    assert clique5(24).diameter == 1 and wheel12(24).diameter == 2 and twin_wheel17(24).diameter == 3
    assert len(clique5(1).automorphisms()) == 5
    q = QueryGraph.parse("(a:0)->(b:1)->(c:2)->(a), (c)->(d:3)")
    assert q == TAILED and "0 -> 1" in q.to_dot() and q.to_sql().startswith("select")
    with pytest.raises(ValueError):
        QueryGraph((0, 1), ()).diameter  # noqa: B018


WALK = ({1: 1, 2: 2, 3: 1, 4: 9, 5: 2}, {(1, 2), (2, 3), (3, 2), (3, 5), (3, 4), (4, 5)})


def test_worked_example(spark):
    labels, edges = WALK
    g = graph(spark, labels, edges)
    s = S.bootstrap(g, PAIR)
    assert state_pairs(s, PAIR) == {(1, 2), (0, 3)}
    net = with_labels(net_updates(updates(spark, [("+", 5, 1)]), g), g)
    g2 = apply_updates(g, net)
    s2 = maintain(s, g2, net, PAIR)
    assert state_pairs(s2, PAIR) == {(0, 1), (1, 2), (0, 3), (1, 5)}
    net = with_labels(net_updates(updates(spark, [("-", 3, 5)]), g2), g2)
    s3 = maintain(s2, apply_updates(g2, net), net, PAIR)
    assert state_pairs(s3, PAIR) == {(1, 2), (0, 3)}
    assert [tuple(r) for r in match_join(g, PAIR).collect()] == [(3, 2)]


def test_three_semantics(spark):
    labels = dict(zip(range(1, 12), [0, 1, 2, 0, 1, 2, 0, 1, 2, 0, 0]))
    edges = {(1, 2), (2, 3), (3, 1), (4, 5), (5, 6), (6, 7), (7, 8), (8, 9), (9, 4), (10, 8)}
    g, q = graph(spark, labels, edges), triangle()
    vs = lambda r: {v for _, v in r}
    assert vs(rel(S.simulate(g, q, "simulation"))) == set(range(1, 11))
    assert vs(rel(S.simulate(g, q))) == set(range(1, 10))
    assert {v for r in match_join(g, q).collect() for v in r} == {1, 2, 3}


def test_strategies_agree_with_definition(spark):
    rng = random.Random(3)
    for q in (triangle(), TAILED, QueryGraph((0, 1, 0, 1), ((0, 1), (1, 2), (2, 3), (3, 0))), PAIR):
        labels, edges = random_graph(rng, 16, 44, 4)
        g = graph(spark, labels, edges)
        want = relation(labels, edges, q)
        assert rel(S.simulate(g, q, strategy="counter")) == want == rel(S.simulate(g, q, strategy="mask")) == rel(S.simulate(g, q, strategy="pairs"))
        assert rel(S.simulate(g, q, "simulation")) == relation(labels, edges, q, dual=False)


def test_traps(spark):
    chain = QueryGraph((0, 1, 2, 3), ((0, 1), (1, 2), (2, 3)))
    labels = {1: 0, 2: 1, 3: 2, 4: 3}
    g = graph(spark, labels, {(1, 2), (2, 3)})
    net = with_labels(net_updates(updates(spark, [("+", 3, 4)]), g), g)
    s = S.bootstrap(g, chain)
    nxt = apply_updates(g, net)
    assert state_pairs(maintain(s, nxt, net, chain), chain) == {(0, 1), (1, 2), (2, 3), (3, 4)}
    assert state_pairs(maintain(s, nxt, net, chain, reactivation="one_hop"), chain) != {(0, 1), (1, 2), (2, 3), (3, 4)}
    with pytest.raises(ValueError):
        DeltaMatcher(chain, reactivation="one_hop")
    k4 = QueryGraph((0, 1, 2, 3), ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)))
    full = graph(spark, {i: i for i in range(4)}, set(k4.edges))
    roots = spark.createDataFrame([(1, 0, 1)], "root long, src long, dst long")
    assert k4.diameter == 1
    assert match_in_balls(ball(full, roots, 0)[1], k4, roots).count() == 0
    assert match_in_balls(ball(full, roots, 1)[1], k4, roots).count() == 1
    assert match_in_balls(ball(full, roots, 1, "intersection")[1], k4, roots).count() == 1
    path = QueryGraph((0, 1, 2), ((0, 1), (1, 2)))
    assert rel(S.simulate(graph(spark, {1: 1, 2: 2}, {(1, 2)}), path, "simulation")) == set()
    e = {(1, 2)}
    g = graph(spark, {1: 0, 2: 1}, e)
    net = lambda rows, c: {tuple(r) for r in net_updates(updates(spark, rows), g, c).collect()}
    for c in ("cancel", "last_wins"):
        assert net([("+", 2, 1), ("-", 2, 1)], c) == set() == net([("-", 1, 2), ("+", 1, 2)], c) == net([("-", 2, 1)], c)
    assert net([("+", 2, 1), ("+", 2, 1)], "last_wins") == {("+", 2, 1)} == net([("+", 2, 1), ("+", 2, 1)], "cancel")


def test_matchers_agree_with_definition(spark):
    rng = random.Random(5)
    for q, k in ((triangle((0, 0, 0)), 1), (TAILED, 4), (QueryGraph((0, 1, 0), ((0, 1), (1, 2))), 2)):
        labels, edges = random_graph(rng, 12, 50, k)
        g = graph(spark, labels, edges)
        rows = [(a, b, labels[a], labels[b]) for a, b in edges]
        for induced in (False, True):
            want = embeddings(labels, edges, q, induced)
            assert {tuple(r) for r in match_join(g, q, induced).collect()} == want == set(match_local(rows, q, induced))
        pruned = S.bootstrap(g, q)
        want = embeddings(labels, edges, q)
        found = match_join(g, q, state=pruned)
        assert {tuple(r) for r in found.collect()} == want and found.columns == names(q.n)
        assert to_subgraphs(found, q).count() * len(q.automorphisms()) == len(want)
        held = {v for _, v in relation(labels, edges, q)}
        assert {v for m in want for v in m} <= held
        for rule in ("query_edge", "induced"):
            assert {r["vid"] for r in pruned_graph(g, pruned, q, rule).vertices.collect()} == held


def test_maintenance_equals_rebuild(spark):
    rng = random.Random(11)
    for i, q in enumerate((triangle(), TAILED, QueryGraph((0, 1, 0, 1), ((0, 1), (1, 2), (2, 3), (3, 0))))):
        labels, edges = random_graph(rng, 14, 36, 4)
        g = graph(spark, labels, edges)
        s = S.bootstrap(g, q)
        for b in range(2):
            absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges]
            rows = [("-", *e) for e in rng.sample(sorted(edges), 4)] + [("+", *e) for e in rng.sample(absent, 5)]
            net = with_labels(net_updates(updates(spark, rows), g), g)
            nxt = apply_updates(g, net)
            edges = edges - {tuple(r[1:]) for r in rows if r[0] == "-"} | {tuple(r[1:]) for r in rows if r[0] == "+"}
            want = raw_relation(labels, edges, q)
            new = maintain(s, nxt, net, q, deletion_rule=("either", "mask_pair", "unmatched")[i], phases=("two", "one")[b])
            assert state_pairs(new, q) == want == state_pairs(S.bootstrap(nxt, q), q)
            again = S.bootstrap(nxt, q)
            cols = lambda x: {(r["vid"], tuple(r["child_support"]), tuple(r["parent_support"])) for r in x.vertices.collect()}
            assert cols(new) == cols(again)
            s, g = new, graph(spark, labels, edges)


def test_safe_updates_change_nothing(spark):
    rng = random.Random(13)
    labels, edges = random_graph(rng, 16, 40, 5)
    g, q = graph(spark, labels, edges), triangle()
    s = S.bootstrap(g, q)
    before = raw_relation(labels, edges, q)
    absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges]
    rows = [("-", *e) for e in sorted(edges)] + [("+", *e) for e in absent]
    net = with_labels(net_updates(updates(spark, rows), g), g)
    for rule in ("unmatched", "no_query_edge", "either", "mask_pair"):
        gone = {(r["src"], r["dst"]) for r in safe_deletions(net, s, q, rule).where("safe").collect()}
        assert raw_relation(labels, edges - gone, q) == before
    for rule in ("both_foreign", "any_foreign", "no_query_edge"):
        fresh = {(r["src"], r["dst"]) for r in safe_insertions(net, q, rule).where("safe").collect()}
        assert raw_relation(labels, edges | fresh, q) == before


@pytest.mark.parametrize("mode,prune,scope", [("anchored", "dual", "union"), ("anchored", False, "union"), ("ball", "dual", "union"), ("ball", False, "intersection"), ("anchored", "simulation", "union"), ("ball", "label", "union")])
def test_delta_is_the_difference_of_recomputations(spark, mode, prune, scope):
    rng = random.Random(17)
    q = TAILED
    labels, edges = random_graph(rng, 14, 60, 4)
    g = graph(spark, labels, edges)
    absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges]
    rows = [("-", *e) for e in rng.sample(sorted(edges), 6)] + [("+", *e) for e in rng.sample(absent, 12)]
    after = edges - {tuple(r[1:]) for r in rows if r[0] == "-"} | {tuple(r[1:]) for r in rows if r[0] == "+"}
    m = DeltaMatcher(q, mode, prune, scope)
    r = m.step(m.initialise(g), updates(spark, rows))
    got = sorted((x["change"], tuple(x["binding"])) for x in r.delta.collect())
    old, new = embeddings(labels, edges, q), embeddings(labels, after, q)
    assert got == sorted([("+", x) for x in new - old] + [("-", x) for x in old - new])
    assert {tuple(x["binding"]) for x in r.state.matches.collect()} == new


def test_baselines(spark):
    rng = random.Random(19)
    labels, edges = random_graph(rng, 12, 45, 3)
    g, q = graph(spark, labels, edges), triangle()
    absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges]
    u = updates(spark, [("-", *e) for e in rng.sample(sorted(edges), 5)] + [("+", *e) for e in rng.sample(absent, 8)])
    want = {tuple(r[c] for c in ("change", "m_0", "m_1", "m_2")) for r in recompute(g, u, q).collect()}
    new, gone = SequentialNeighbourhoodMatcher(q).step(g, u)
    assert {("+", *x) for x in new} | {("-", *x) for x in gone} == want


def test_appear_and_dissolve(spark):
    labels = {1: 0, 2: 1, 3: 2, 4: 1, 5: 3}
    g = graph(spark, labels, {(1, 2), (3, 5)})
    u = updates(spark, [("+", 2, 3), ("+", 4, 3), ("+", 3, 1), ("-", 2, 3)]).withColumn("batch", F.col("seq"))
    got = {(r["version"], r["change"], tuple(r["binding"])) for r in DeltaMatcher(TAILED).replay(g, u, 4).collect()}
    assert got == {(3, "+", (1, 2, 3, 5)), (4, "-", (1, 2, 3, 5))}


def test_near_steps_equal_brute_force(spark):
    """Random batches worked out on the driver: graph, relation, counters and matches after each are those of the whole graph."""
    import random

    from duograph.model import GraphSnapshot
    from duograph.operators.delta import DeltaMatcher
    from duograph.operators.localmatch import match_local
    from duograph.plans.query import QueryGraph

    rng = random.Random(11)
    q = QueryGraph((0, 1, 0, 2), ((0, 1), (1, 2), (2, 0), (2, 3)))
    label = {i: rng.randrange(3) for i in range(30)}
    edges = {(a, b) for a, b in ((rng.randrange(30), rng.randrange(30)) for _ in range(110)) if a != b}
    g = GraphSnapshot.of(spark.createDataFrame(sorted(label.items()), "vid long, label int"), spark.createDataFrame(sorted(edges), "src long, dst long"))
    matcher = DeltaMatcher(q)
    state = matcher.initialise(g)
    embeddings = lambda: set(match_local([(a, b, label[a], label[b]) for a, b in edges if a in label and b in label], q))
    had = embeddings()
    for k in range(3):
        ops = [(n, rng.choice("+-"), rng.randrange(31), rng.randrange(30)) for n in range(25)]
        ops = [x for x in ops if x[2] != x[3]]
        r = matcher.step(state, spark.createDataFrame(ops, "seq long, op string, src long, dst long"), "last_wins")
        state = r.state
        assert state.laid is not None
        for _, op, a, b in ops:
            (edges.add if op == "+" else edges.discard)((a, b))
        rel = {(i, v) for v, x in label.items() for i in range(q.n) if q.labels[i] == x}
        while True:
            keep = {
                (i, v) for i, v in rel
                if all(any((b, w) in rel for x, w in edges if x == v) for a, b in q.edges if a == i)
                and all(any((a, w) in rel for w, x in edges if x == v) for a, b in q.edges if b == i)
            }
            if keep == rel:
                break
            rel = keep
        now = embeddings()
        fits = {(q.labels[a], q.labels[b]) for a, b in q.edges}
        near = {(a, b) for a, b in edges if (label.get(a), label.get(b)) in fits}
        want = {
            v: (
                sum(1 << i for i in range(q.n) if (i, v) in rel),
                [sum((i, w) in rel for a, w in near if a == v) for i in range(q.n)],
                [sum((i, a) in rel for a, w in near if w == v) for i in range(q.n)],
            )
            for v, x in label.items()
        }
        assert {x["vid"]: (x["match_mask"], x["child_support"], x["parent_support"]) for x in state.pruner.vertices.collect()} == want
        assert {(x["src"], x["dst"]) for x in state.graph.edges.collect()} == edges
        assert {x["change"] + str(x["binding"]) for x in r.delta.collect()} == {"+" + str(list(x)) for x in now - had} | {"-" + str(list(x)) for x in had - now}
        assert {tuple(x["binding"]) for x in state.matches.collect()} == now
        had = now


def test_a_batch_too_large_for_the_driver_is_distributed(spark, monkeypatch):
    from duograph.model import GraphSnapshot
    from duograph.operators import nearby
    from duograph.operators.delta import DeltaMatcher
    from duograph.plans.query import triangle

    monkeypatch.setattr(nearby, "UPDATES", 1)
    v = spark.createDataFrame([(0, 0), (1, 1), (2, 2)], "vid long, label int")
    g = GraphSnapshot.of(v, spark.createDataFrame([(0, 1)], "src long, dst long"))
    m = DeltaMatcher(triangle())
    u = spark.createDataFrame([(0, "+", 1, 2), (1, "+", 2, 0)], "seq long, op string, src long, dst long")
    r = m.step(m.initialise(g), u)
    assert r.state.laid is None and [x["change"] for x in r.delta.collect()] == ["+"]


def test_long_chains_end_on_the_driver_with_the_same_state(spark, monkeypatch):
    """A relation that takes many supersteps to fall: masks, counters and supersteps do not depend on who works them out."""
    labels = {v: v % 2 + 1 for v in range(1, 13)} | {50: 1, 51: 2}
    edges = {(v, v + 1) for v in range(1, 12)} | {(50, 51), (51, 50), (3, 51)}
    q, seen = PAIR, []
    for bound, tried in ((S.TAIL, (0,)), (S.TAIL, (2,)), (1, (0, 1))):
        monkeypatch.setattr(S, "TAIL", bound)
        monkeypatch.setattr(S, "TRIED", tried)
        state = S.bootstrap(graph(spark, labels, edges), q)
        seen.append((state.supersteps, sorted(map(tuple, ((r["vid"], r["match_mask"], *r["child_support"], *r["parent_support"]) for r in state.vertices.collect())))))
        assert state_pairs(state, q) == raw_relation(labels, edges, q) == {(0, 50), (1, 51)}
    assert all(x == seen[0] for x in seen) and seen[0][0] > 4


def test_driver_tail_takes_over_long_relations(spark, monkeypatch):
    """Few jobs, however long the chain: before, every superstep was a job of its own."""
    labels = {v: v % 2 + 1 for v in range(1, 61)}
    g = graph(spark, labels, {(v, v + 1) for v in range(1, 60)})
    rounds = []
    real = S.tallies
    monkeypatch.setattr(S, "tallies", lambda *a: rounds.append(1) or real(*a))
    assert not state_pairs(S.bootstrap(g, PAIR), PAIR) and len(rounds) <= 3


def test_a_large_batch_on_few_compatible_edges_is_solved_on_the_driver(spark, monkeypatch):
    from duograph.operators import delta, nearby

    rng = random.Random(23)
    labels, edges = random_graph(rng, 14, 60, 3)
    q, m = triangle(), DeltaMatcher(triangle())
    monkeypatch.setattr(nearby, "UPDATES", 1)
    monkeypatch.setattr(delta, "maintain", None)
    absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges]
    rows = [("-", *e) for e in rng.sample(sorted(edges), 12)] + [("+", *e) for e in rng.sample(absent, 30)]
    r = m.step(m.initialise(graph(spark, labels, edges)), updates(spark, rows))
    after = (edges - {(a, b) for o, a, b in rows if o == "-"}) | {(a, b) for o, a, b in rows if o == "+"}
    old, new = embeddings(labels, edges, q), embeddings(labels, after, q)
    assert {(x["change"], tuple(x["binding"])) for x in r.delta.collect()} == {("+", x) for x in new - old} | {("-", x) for x in old - new} and new - old
    key = lambda s: sorted(map(tuple, ((x["vid"], x["match_mask"], *x["child_support"], *x["parent_support"]) for x in s.vertices.collect())))
    assert key(r.state.pruner) == key(S.bootstrap(graph(spark, labels, after), q))


def test_sequential_baseline_takes_graphs_beyond_its_bounds(spark, monkeypatch):
    """In runs, halves of runs, and by joins for an update whose own neighbourhood is too large; before it refused."""
    from duograph.operators import baseline

    rng = random.Random(29)
    labels, edges = random_graph(rng, 12, 45, 3)
    g, q = graph(spark, labels, edges), triangle()
    absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges and (labels[a], labels[c]) in q.label_pairs]
    one = min(embeddings(labels, edges, q))
    rows = [("-", one[0], one[1])] + [("+", *e) for e in rng.sample(absent, 8)]
    u = updates(spark, rows)
    after = (edges - {one[:2]}) | {(a, b) for o, a, b in rows if o == "+"}
    old, now = embeddings(labels, edges, q), embeddings(labels, after, q)
    assert old - now
    for held, run in ((100, 5), (8, 9)):
        monkeypatch.setattr(baseline, "SEQUENTIAL_EDGES", held)
        monkeypatch.setattr(baseline, "SEQUENTIAL_UPDATES", run)
        assert SequentialNeighbourhoodMatcher(q).step(g, u) == (now - old, old - now)


@pytest.mark.parametrize("conflict", ["cancel", "last_wins"])
def test_one_join_gives_batch_and_next_snapshot(spark, conflict):
    """Insertions with known, unlabelled and unseen ends, removals, and updates that change nothing or cancel; before, there was no such join."""
    rng = random.Random(23)
    labels, edges = random_graph(rng)
    labels[13] = None
    edges |= {(13, 0), (1, 13)}
    have = sorted(edges)
    rows = [("-", *have[0]), ("+", *have[1]), ("-", 77, 78), ("+", 0, 99), ("+", 99, 98), ("+", 13, 2), ("-", *have[2]), ("+", *have[2]), ("+", 5, 97), ("-", 5, 97)]
    rows += [("+", a, b) for a in range(4) for b in range(9, 13)]
    g, u = graph(spark, labels, edges), updates(spark, rows)
    want = with_labels(net_updates(u, g, conflict), g)
    after = apply_updates(g, want)
    net, nxt, _ = advanced(g, u, conflict)
    key = lambda df: sorted(map(tuple, df.collect()), key=repr)
    assert key(net) == key(want) and key(nxt.edges) == key(after.edges) and key(nxt.vertices) == key(after.vertices) and nxt.version == after.version
    # without an unseen end the vertices stay the table they are
    assert advanced(g, updates(spark, rows[:2]), conflict)[1].vertices is g.vertices


def test_large_batches_on_few_compatible_edges_cost_few_jobs(spark, monkeypatch):
    """Large batches one after the other, then a small one: matches, changes and state are brute force's.  Before, a large batch took six
    materialisations, and the first match set went through supersteps and joins."""
    q, rng = TAILED, random.Random(24)
    labels, edges = random_graph(rng, 14, 60, 4)
    cuts = []
    monkeypatch.setattr(type(spark.range(1)), "checkpoint", lambda self, eager=True, _f=type(spark.range(1)).checkpoint: cuts.append(1) or _f(self, eager))
    monkeypatch.setattr(nearby, "UPDATES", 3)
    m = DeltaMatcher(q)
    state = m.initialise(graph(spark, labels, edges))
    assert len(cuts) == 3
    for k in range(4):
        old = set(embeddings(labels, edges, q))
        free = sorted({(rng.randrange(14), rng.randrange(14)) for _ in range(12)} - edges)
        rows = [("-", *e) for e in rng.sample(sorted(edges), 6)] + [("+", a, b) for a, b in free if a != b]
        rows = rows if k < 3 else rows[:3]
        edges = {e for e in edges if ("-", *e) not in rows} | {x[1:] for x in rows if x[0] == "+"}
        before = len(cuts)
        r = m.step(state, updates(spark, rows))
        state = r.state
        assert k == 3 or len(cuts) - before == 2
        new = set(embeddings(labels, edges, q))
        assert {(x["change"], tuple(x["binding"])) for x in r.delta.collect()} == {("+", x) for x in new - old} | {("-", x) for x in old - new}
        assert {tuple(x["binding"]) for x in state.matches.collect()} == new
    want = S.bootstrap(graph(spark, labels, edges), q)
    key = lambda s: sorted(map(tuple, s.vertices.collect()))
    assert key(state.pruner) == key(want)


def test_a_large_batch_that_leaves_many_edges_is_solved_on_the_driver(spark, monkeypatch):
    """The bound on anchored searches does not hold for the one search of a whole snapshot; before, it sent such batches through the supersteps.
    A search of too many steps still goes the distributed way, with the same changes."""
    rng = random.Random(23)
    labels, edges = random_graph(rng, 14, 60, 3)
    q = triangle()
    monkeypatch.setattr(nearby, "UPDATES", 1)
    monkeypatch.setattr(nearby, "SEARCHED", 1)
    absent = [(a, c) for a in labels for c in labels if a != c and (a, c) not in edges]
    rows = [("-", *e) for e in rng.sample(sorted(edges), 12)] + [("+", *e) for e in rng.sample(absent, 30)]
    after = (edges - {x[1:] for x in rows}) | {x[1:] for x in rows if x[0] == "+"}
    old, new = embeddings(labels, edges, q), embeddings(labels, after, q)
    for steps in (nearby.STEPS, 2):
        monkeypatch.setattr(nearby, "STEPS", steps)
        m = DeltaMatcher(q)
        r = m.step(m.initialise(graph(spark, labels, edges)), updates(spark, rows))
        assert (r.state.known is not None) == (steps > 2)
        assert {(x["change"], tuple(x["binding"])) for x in r.delta.collect()} == {("+", x) for x in new - old} | {("-", x) for x in old - new} and new - old
    with pytest.raises(TooLong):
        match_local([(a, b, labels[a], labels[b]) for a, b in edges], q, most=2)
