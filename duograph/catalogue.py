"""Registered queries of the matching engine, each beside the SQL it is held against."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from duograph import oracles as O
from duograph.functions import labels as L
from duograph.functions import masks as M
from duograph.model import GraphSnapshot
from duograph.operators import graphutil as U
from duograph.operators import metrics
from duograph.operators import simulate as S
from duograph.operators.ball import ball
from duograph.operators.baseline import SequentialNeighbourhoodMatcher, cogrouped, recompute
from duograph.operators.delta import DeltaMatcher
from duograph.operators.joinmatch import match_join, names, pruned_matches, to_subgraphs
from duograph.operators.localmatch import match_in_balls
from duograph.operators.maintain import maintain, safe_deletions, safe_insertions
from duograph.operators.prune import pruned_graph
from duograph.operators.trace import relation_sql, traced
from duograph.operators.udtf import canonical, is_match
from duograph.operators.udtf import register as register_udtfs
from duograph.operators.updates import apply_updates, net_updates, partition_updates, split_batches, with_labels
from duograph.plans.loop import cut, shared_folder
from duograph.plans.query import SHAPES, QueryGraph, triangle
from duograph.sources import graphs as G
from duograph.sources.plant import planted_edges, update_batch
from duograph.streaming.run import StreamingMatcher, sessions, sliding_rate, tumbling_rate
from duograph.streaming.store import VersionedStore

N, COPIES = 24, 3
_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def case(name: str, sql: str | None = None):
    def add(f):
        _QUERIES[name] = f
        if sql:
            _SQL[name] = sql
        return f

    return add


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


def planted(spark: SparkSession, d: str, name: str, q: QueryGraph) -> GraphSnapshot:
    """The graph with planted copies of a query."""
    return planted_on(cut(G.BUILDERS[name](spark, d)), name, q)


def planted_on(base: DataFrame, name: str, q: QueryGraph) -> GraphSnapshot:
    vertices = G.labelled(name, base, N).vertices
    e = base.unionByName(planted_edges(vertices, q, COPIES).select("src", "dst")).distinct()
    return G.labelled(name, cut(e), N)


def held_out(spark: SparkSession, d: str, name: str, q: QueryGraph) -> tuple[GraphSnapshot, DataFrame]:
    """The planted graph less one edge of each copy, and those edges."""
    base = cut(G.BUILDERS[name](spark, d))
    pl = cut(planted_edges(G.labelled(name, base, N).vertices, q, COPIES))
    held = cut(pl.where("k = 0").select("src", "dst").distinct().join(pl.where("k <> 0"), ["src", "dst"], "left_anti"))
    e = base.unionByName(pl.select("src", "dst")).distinct().join(held, ["src", "dst"], "left_anti")
    return G.labelled(name, cut(e), N), held


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Dual relation of a labelled three-cycle on the trade graph."""
    return S.simulate(G.build(spark, d, "trade", 8), triangle())


case("flagship_dual_triangle", f"with {O.graph('trade', 8)}, {O.relation(triangle())} select qid, vid from r_rel")(flagship)

# -- graphs, labels, utilities ----------------------------------------------------------------------------------------

for _g in G.BUILDERS:
    case(f"graph_{_g}", G.SQL[_g])(lambda s, d, g=_g: G.BUILDERS[g](s, d))


@case("labels_hash", f"with {O.graph('trade', N)} select vid, label from vx")
def labels_hash(s, d):
    return G.build(s, d, "trade", N).vertices


@case("label_dictionary", "select v label_value, (row_number() over (order by v) - 1)::int as label from (select distinct c_mktsegment v from customer)")
def label_dictionary(s, d):
    return L.label_dictionary(G.table(s, d, "customer"), "c_mktsegment")


@case("edges_labelled", f"with {O.graph('handoff', N)} select * from ed")
def edges_labelled(s, d):
    return G.build(s, d, "handoff", N).edges


@case("compatible_edges", f"with {O.graph('trade', N)} select src, dst from ed where (src_label, dst_label) in ((0, 1), (1, 2), (2, 0))")
def compatible_edges(s, d):
    return S.compatible_edges(G.build(s, d, "trade", N).edges, triangle()).select("src", "dst")


@case("symmetrise", f"with e as ({G.SQL['handoff']}) select src, dst from e union select dst, src from e")
def symmetrise(s, d):
    return U.symmetrise(G.handoff(s, d))


_DEG = f"with e as ({G.SQL['trade']}), dg as (select vid, sum(o)::bigint out_degree, sum(i)::bigint in_degree from (select src vid, 1 o, 0 i from e union all select dst, 0, 1 from e) group by vid)"


@case("degree_profile", _DEG + " select out_degree + in_degree as degree, count(*)::bigint n from dg group by 1")
def degree_profile(s, d):
    return U.degrees(G.trade(s, d)).groupBy((F.col("out_degree") + F.col("in_degree")).alias("degree")).agg(F.count("*").alias("n"))


@case("degree_percentiles", _DEG + " select count(*)::bigint vertices, (sum(out_degree + in_degree) // 2)::bigint edges, quantile_disc(out_degree + in_degree, 0.5)::bigint p50, max(out_degree + in_degree)::bigint max_degree from dg")
def degree_percentiles(s, d):
    return U.profile(G.trade(s, d))


@case("top_hubs", f"with e as ({G.SQL['bigram']}) select src vid, count(*)::bigint out_degree from e group by src order by 2 desc, 1 limit 20")
def top_hubs(s, d):
    return U.degrees(G.bigram(s, d)).orderBy(F.col("out_degree").desc(), "vid").limit(20).select("vid", "out_degree")


@case("two_cycles", f"with e as materialized ({G.SQL['trade']}) select least(src, dst) a, greatest(src, dst) b from e group by 1, 2 having count(*) = 2")
def two_cycles(s, d):
    return U.two_cycles(G.trade(s, d))


@case("three_cycles", f"with e as ({G.SQL['handoff']}) select count(*)::bigint n from e x join e y on x.dst = y.src join e z on y.dst = z.src and z.dst = x.src")
def three_cycles(s, d):
    e = G.handoff(s, d)
    x, y, z = e.toDF("a", "b"), e.toDF("b", "c"), e.toDF("c", "a")
    return x.join(y, "b").join(z, ["c", "a"]).agg(F.count("*").alias("n"))


@case("four_cycles", f"with e as materialized ({G.SQL['handoff']}), p as materialized (select x.src a, x.dst m, y.dst c from e x join e y on x.dst = y.src and x.src <> y.dst) select (count(*) // 4)::bigint n from p join p r on r.a = p.c and r.c = p.a and r.m <> p.m")
def four_cycles(s, d):
    return U.four_cycles(G.handoff(s, d))


@case("triangle_count", f"with e as (select distinct least(src, dst) a, greatest(src, dst) b from ({G.SQL['handoff']})) select count(*)::bigint n from e x join e y on x.a = y.a and x.b < y.b join e z on z.a = x.b and z.b = y.b")
def triangle_count(s, d):
    return U.triangles(G.handoff(s, d)).agg(F.count("*").alias("n"))


_HOPS = (
    f"with recursive e as materialized ({G.SQL['succession']}), u as materialized (select src a, dst b from e union select dst, src from e), "
    "w(root, vid, depth) as (select vid, vid, 0 from (select src vid from e union select dst from e) "
    "union select w.root, u.b, w.depth + 1 from w join u on u.a = w.vid where w.depth < 3) select root, vid, min(depth)::int as depth from w group by 1, 2"
)


def _hops(k: int):
    @case(f"k_hop_{k}", _HOPS.replace("w.depth < 3", f"w.depth < {k}"))
    def hops(s, d):
        e = cut(G.succession(s, d))
        return U.k_hop(e, G.vertices_of(e), k)


for _k in (1, 2, 3):
    _hops(_k)


@case("undirected_neighbours", f"with e as materialized ({G.SQL['trade']}) select vid, count(distinct x)::bigint neighbours from (select src vid, dst x from e union all select dst, src from e) group by vid")
def undirected_neighbours(s, d):
    return U.symmetrise(G.trade(s, d)).groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("neighbours"))


@case("bfs_levels", f"with recursive e as materialized ({G.SQL['handoff']}), f as (select min(src) v from e), w(vid, depth) as (select v, 0 from f union select e.dst, w.depth + 1 from w join e on e.src = w.vid where w.depth < 8) select vid, min(depth)::int as depth from w group by vid")
def bfs_levels(s, d):
    e = cut(G.handoff(s, d))
    return U.bfs_levels(e, e.agg(F.min("src")).first()[0])


@case("weak_components", f"with recursive e as materialized (select distinct src, dst from ({G.SQL['trade']})), u as materialized (select src a, dst b from e union select dst, src from e), w(vid, c) as (select a, a from u union select u.b, w.c from w join u on u.a = w.vid where w.c < u.b) select vid, min(c) component from (select * from w) group by vid")
def weak_components(s, d):
    return U.weak_components(cut(G.trade(s, d)))


# -- relations --------------------------------------------------------------------------------------------------------

_C5 = SHAPES["clique5"](N)


@case("candidate_masks", f"with {O.graph('trade', N)}, m(label, b) as (values {', '.join(f'({x}, {1 << q})' for q, x in enumerate(_C5.labels))}) select vid, label, sum(b)::bigint cand_mask from vx join m using (label) group by 1, 2")
def candidate_masks(s, d):
    return S.candidate_masks(G.build(s, d, "trade", N), _C5)


@case("support_superstep_1", f"with {O.graph('trade', N)}, m(label, b) as (values {', '.join(f'({x}, {1 << q})' for q, x in enumerate(_C5.labels))}), p(a, c) as (values {', '.join(str(p) for p in _C5.label_pairs)}), x as (select src vid, b cm, 0 pm from ed join p on (src_label, dst_label) = (a, c) join m on m.label = dst_label union all select dst, 0, b from ed join p on (src_label, dst_label) = (a, c) join m on m.label = src_label) select vid, bit_or(cm)::bigint child_mask, bit_or(pm)::bigint parent_mask from x group by vid")
def support_superstep_1(s, d):
    g = G.build(s, d, "trade", N)
    held = S.candidate_masks(g, _C5).withColumnRenamed("cand_mask", "match_mask")
    return S.support_masks(S.half_edges(g.edges, _C5), held)


def _relation(name: str, shape: str, graph: str, dual: bool = True, **how):
    q = SHAPES[shape](N)
    sql = f"with {O.graph(graph, N, q, COPIES)}, {O.relation(q, dual=dual)} select qid::int qid, vid from r_rel"
    case(name, sql)(lambda s, d: S.simulate(planted(s, d, graph, q), q, "dual" if dual else "simulation", **how))


for _g, _shape in (("succession", "clique5"), ("succession", "twin_wheel17"), ("handoff", "wheel12"), ("trade", "clique5"), ("succession", "wheel12"), ("bigram", "clique5")):
    _relation(f"dual_relation_{_g}_{_shape}", _shape, _g)
for _g in ("succession", "handoff", "trade", "bigram"):
    _relation(f"sim_relation_{_g}", "clique5", _g, dual=False)
_relation("dual_relation_supply_clique5", "clique5", "supply")
_relation("dual_relation_strategy_mask", "clique5", "handoff", strategy="mask")
_relation("dual_relation_strategy_pairs", "clique5", "handoff", strategy="pairs")


def _agree(other: str):
    @case(f"dual_relation_{other}_vs_counter", f"with {O.graph('handoff', N, _C5, COPIES)}, {O.relation(_C5)} select count(*)::bigint pairs, 0::bigint differ from r_rel")
    def agree(s, d):
        """Pairs of the counter strategy, and pairs that only one of the two strategies has."""
        g = planted(s, d, "handoff", _C5)
        one, two = cut(S.simulate(g, _C5)), cut(S.simulate(g, _C5, strategy=other))
        differ = one.exceptAll(two).unionAll(two.exceptAll(one))
        return one.agg(F.count("*").alias("pairs")).crossJoin(differ.agg(F.count("*").alias("differ")))


for _s in ("mask", "pairs"):
    _agree(_s)


@case("label_prune", f"with {O.graph('trade', N)} select vid from vx where label in {tuple(sorted(set(_C5.labels)))}")
def label_prune(s, d):
    g = G.build(s, d, "trade", N)
    return S.label_state(g, _C5).vertices.select("vid")


_PAIR_VALUES = ", ".join(map(str, _C5.label_pairs))


@case("notices_superstep_1", f"with {O.graph('trade', N)} select 2 * count(*)::bigint notices, 2 * (count(*) filter (src % 8 <> dst % 8))::bigint crossing from ed where (src_label, dst_label) in (values {_PAIR_VALUES})")
def notices_superstep_1(s, d):
    """Messages of the first superstep, and those that leave one of eight workers."""
    g = G.build(s, d, "trade", N)
    return metrics.notices(S.half_edges(g.edges, _C5), S.candidate_masks(g, _C5), 8)


@case("state_bytes", f"with {O.graph('trade', N)} select count(*)::bigint vertices, 68 * count(*)::bigint bytes from vx where label in {tuple(sorted(set(_C5.labels)))}")
def state_bytes(s, d):
    return metrics.state_bytes(S.label_state(G.build(s, d, "trade", N), _C5), _C5)


_GRID = [(g, shape) for g in ("succession", "handoff", "trade", "bigram") for shape in ("clique5", "wheel12", "twin_wheel17")]


def _reduction_sql() -> str:
    out = []
    for g, shape in _GRID:
        q = SHAPES[shape](N)
        inner = f"with {O.graph(g, N, q, COPIES)}, {O.relation(q)} select count(distinct vid)::bigint kept from r_raw"
        total = f"select count(*)::bigint vertices from (select src vid from ({G.SQL[g]}) union select dst from ({G.SQL[g]}))"
        out.append(f"select '{g}' as graph, '{shape}' as query, {q.diameter}::bigint d, vertices, kept, round(100 * (1 - kept / vertices::double), 4) reduction_pct from ({total}), ({inner})")
    return " union all ".join(out)


@case("reduction_pct", _reduction_sql())
def reduction_pct(s, d):
    cases = []
    for g in dict(_GRID):
        base = cut(G.BUILDERS[g](s, d))
        # planted copies lie on the graph's own vertices, so these serve every query
        vertices = cut(G.labelled(g, base, N).vertices)
        for shape in [x for name, x in _GRID if name == g]:
            e = base.unionByName(cut(planted_edges(vertices, SHAPES[shape](N), COPIES).select("src", "dst"))).distinct()
            cases.append((g, shape, GraphSnapshot(vertices, G.labelled(g, e, N).edges), SHAPES[shape](N)))
    return metrics.reduction_report(cases)


_PRUNED = f"with {O.graph('trade', N, _C5, COPIES)}, {O.relation(_C5)}"


@case("pruned_vertices", _PRUNED + " select distinct vid from r_rel")
def pruned_vertices(s, d):
    g = planted(s, d, "trade", _C5)
    return pruned_graph(g, S.bootstrap(g, _C5), _C5).vertices.select("vid")


@case("pruned_edges_query_edge", _PRUNED + " select distinct ed.src, ed.dst from ed join r_rel a on a.vid = src join r_rel b on b.vid = dst join r_qe on qsrc = a.qid and qdst = b.qid")
def pruned_edges_query_edge(s, d):
    g = planted(s, d, "trade", _C5)
    return pruned_graph(g, S.bootstrap(g, _C5), _C5).edges.select("src", "dst")


@case("pruned_edges_induced", _PRUNED + " select src, dst from ed where src in (select vid from r_rel) and dst in (select vid from r_rel)")
def pruned_edges_induced(s, d):
    g = planted(s, d, "trade", _C5)
    return pruned_graph(g, S.bootstrap(g, _C5), _C5, "induced").edges.select("src", "dst")


# -- isomorphism ------------------------------------------------------------------------------------------------------


def _iso(graph: str, shape: str):
    q = SHAPES[shape](N)
    case(f"iso_{shape}_{graph}", f"with {O.graph(graph, N, q, COPIES)} {O.embeddings(q)}")(lambda s, d: pruned_matches(planted(s, d, graph, q), q))


for _g, _shape in (("succession", "clique5"), ("handoff", "clique5"), ("trade", "clique5"), ("bigram", "clique5"), ("succession", "wheel12"), ("handoff", "wheel12"), ("trade", "wheel12"), ("succession", "twin_wheel17"), ("trade", "twin_wheel17")):
    _iso(_g, _shape)


@case("iso_unpruned_triangle", f"with {O.graph('handoff', 8)} {O.embeddings(triangle())}")
def iso_unpruned_triangle(s, d):
    return match_join(G.build(s, d, "handoff", 8), triangle())


@case("iso_induced_triangle", f"with {O.graph('handoff', 8)} {O.embeddings(triangle(), induced=True)}")
def iso_induced_triangle(s, d):
    return match_join(G.build(s, d, "handoff", 8), triangle(), induced=True)


_ANY3 = triangle((0, 0, 0))


@case("iso_automorphism_check", f"with {O.graph('handoff', 1)}, m as ({O.embeddings(_ANY3)}) select count(*)::bigint embeddings, count(distinct least(m_0, m_1, m_2) || ',' || case least(m_0, m_1, m_2) when m_0 then m_1 || ',' || m_2 when m_1 then m_2 || ',' || m_0 else m_0 || ',' || m_1 end)::bigint subgraphs from m")
def iso_automorphism_check(s, d):
    m = cut(match_join(G.build(s, d, "handoff", 1), _ANY3))
    return m.agg(F.count("*").alias("embeddings")).crossJoin(to_subgraphs(m, _ANY3).agg(F.count("*").alias("subgraphs")))


_TYPED = QueryGraph((0, 1, 2, 3), ((0, 1), (1, 2), (2, 3), (3, 0)))


@case(
    "typed_cycle_supply",
    "select distinct 4 * o.o_custkey m_0, 4 * o.o_orderkey + 1 m_1, 4 * x.l_partkey + 2 m_2, 4 * y.l_suppkey + 3 m_3 from orders o "
    "join customer c on c.c_custkey = o.o_custkey and c_mktsegment = 'BUILDING' join lineitem x on x.l_orderkey = o.o_orderkey and starts_with(o_orderpriority, '1') "
    "join part p on p.p_partkey = x.l_partkey and starts_with(p_type, 'PROMO') join lineitem y on y.l_partkey = x.l_partkey "
    "join (select distinct l_suppkey, o_custkey from lineitem join orders on l_orderkey = o_orderkey where l_returnflag = 'R') r on r.l_suppkey = y.l_suppkey and r.o_custkey = o.o_custkey",
)
def typed_cycle_supply(s, d):
    t = lambda n: G.table(s, d, n)
    c = t("customer").where("c_mktsegment = 'BUILDING'").select((4 * F.col("c_custkey")).alias("vid"), F.lit(0).alias("label"))
    o = t("orders").where("o_orderpriority like '1%'").select((4 * F.col("o_orderkey") + 1).alias("vid"), F.lit(1).alias("label"))
    p = t("part").where("p_type like 'PROMO%'").select((4 * F.col("p_partkey") + 2).alias("vid"), F.lit(2).alias("label"))
    x = t("supplier").select((4 * F.col("s_suppkey") + 3).alias("vid"), F.lit(3).alias("label"))
    v = c.unionByName(o).unionByName(p).unionByName(x)
    return pruned_matches(GraphSnapshot.of(v, G.supply(s, d)), _TYPED)


_SQUARE = QueryGraph((0, 1, 0, 1), tuple((a, b) for i in range(4) for a, b in ((i, (i + 1) % 4), ((i + 1) % 4, i))))


@case(
    "mutual_square_trade",
    f"with e as materialized ({G.SQL['trade']}), c as (select 2 * c_custkey v from customer where c_mktsegment = 'BUILDING'), p as (select 2 * s_suppkey + 1 v from supplier where s_nationkey < 5), "
    "m as materialized (select x.src c, x.dst s from e x join e y on x.src = y.dst and x.dst = y.src where x.src in (select v from c) and x.dst in (select v from p)) "
    "select count(*)::bigint embeddings from m a join m b on a.s = b.s and a.c <> b.c join m k on k.c = b.c and k.s <> a.s join m l on l.c = a.c and l.s = k.s",
)
def mutual_square_trade(s, d):
    c = G.table(s, d, "customer").where("c_mktsegment = 'BUILDING'").select((2 * F.col("c_custkey")).alias("vid"), F.lit(0).alias("label"))
    p = G.table(s, d, "supplier").where("s_nationkey < 5").select((2 * F.col("s_suppkey") + 1).alias("vid"), F.lit(1).alias("label"))
    return pruned_matches(GraphSnapshot.of(c.unionByName(p), G.trade(s, d)), _SQUARE).agg(F.count("*").alias("embeddings"))


@case(
    "containment_report",
    f"with {O.graph('handoff', N, _C5, COPIES)}, {O.relation(_C5)}, {O.relation(_C5, dual=False, tag='w')}, m as ({O.embeddings(_C5)}), "
    "i as (select m_0 vid from m union select m_1 from m union select m_2 from m union select m_3 from m union select m_4 from m) "
    "select 'isomorphism' criterion, count(*)::bigint n_vertices from i union all select 'dual', count(distinct vid)::bigint from r_rel union all select 'simulation', count(distinct vid)::bigint from w_rel "
    "union all select 'isomorphism outside dual', count(*)::bigint from i where vid not in (select vid from r_rel) union all select 'dual outside simulation', count(distinct vid)::bigint from r_rel where vid not in (select vid from w_rel)",
)
def containment_report(s, d):
    g = planted(s, d, "handoff", _C5)
    return metrics.containment_report(g, _C5, cut(match_join(g, _C5)))


# -- updates and maintenance ------------------------------------------------------------------------------------------


def _prepared(s, d, name, q, kind="mixed"):
    g, held = held_out(s, d, name, q)
    u = cut(update_batch(g.edges, held, kind))
    net = cut(with_labels(net_updates(u, g), g))
    return g, u, net


_UP = {g: f"with {O.graph(g, N, _C5, COPIES, hold=True)}, {O.updated(g, N)}" for g in ("handoff", "trade", "succession")}
_RAW_UPDATES = "select seq, op, src, dst from (select row_number() over (order by src, dst) seq, '-' op, src, dst from e1 where (src * 31 + dst) % 5 = 0 union all select 1000000 + row_number() over (order by src, dst), case when dst % 2 = 0 then '+' else '-' end, src, dst from e1 where (src * 31 + dst) % 10 = 0)"


def _raw_updates(g: GraphSnapshot) -> DataFrame:
    # only the order among one edge's updates counts
    e = g.edges.select("src", "dst")
    one = e.where("(src * 31 + dst) % 5 = 0").select(F.lit(0).cast("long").alias("seq"), F.lit("-").alias("op"), "src", "dst")
    two = e.where("(src * 31 + dst) % 10 = 0").select(F.lit(1).cast("long").alias("seq"), F.when(F.col("dst") % 2 == 0, "+").otherwise("-").alias("op"), "src", "dst")
    return one.unionByName(two)


@case("net_updates_cancel", f"with {O.graph('handoff', N)}, u as ({_RAW_UPDATES}), n as (select src, dst, sum(case op when '+' then 1 else -1 end) x from u group by 1, 2) select case when x > 0 then '+' else '-' end op, src, dst from n where x <> 0 and (x > 0) <> ((src, dst) in (select src, dst from e1))")
def net_updates_cancel(s, d):
    g = G.build(s, d, "handoff", N)
    return net_updates(_raw_updates(g), g)


@case("net_updates_last_wins", f"with {O.graph('handoff', N)}, u as ({_RAW_UPDATES}), n as (select *, row_number() over (partition by src, dst order by seq desc) rn from u) select op, src, dst from n where rn = 1 and (op = '+') <> ((src, dst) in (select src, dst from e1))")
def net_updates_last_wins(s, d):
    g = G.build(s, d, "handoff", N)
    return net_updates(_raw_updates(g), g, "last_wins")


@case("apply_updates", _UP["trade"] + " select * from e2l")
def apply_updates_query(s, d):
    g, _, net = _prepared(s, d, "trade", _C5)
    return apply_updates(g, net).edges


@case("partition_updates", _UP["trade"] + ", u as (select '+' op, src, dst from fresh union all select '-', src, dst from gone) select x.strategy, count(*)::bigint n, count(distinct k)::bigint keys from (select 'src' strategy, src k from u union all select 'dst', dst from u) x group by 1")
def partition_updates_query(s, d):
    """Rows and keys by strategy; a key that two workers had would count twice."""
    _, _, net = _prepared(s, d, "trade", _C5)
    rows = [partition_updates(net, 8, by).select(F.lit(by).alias("strategy"), "worker", F.col(by).alias("k")) for by in ("src", "dst")]
    return rows[0].unionByName(rows[1]).groupBy("strategy").agg(F.count("*").alias("n"), F.countDistinct("worker", "k").alias("keys"))


@case("partition_updates_both", _UP["trade"] + ", u as (select src, dst from fresh union all select src, dst from gone) select count(distinct (src, dst))::bigint edges, count(distinct src) + count(distinct dst) keys from u")
def partition_updates_both(s, d):
    """A copy for either end: every edge is at hand where either of its ends is."""
    _, _, net = _prepared(s, d, "trade", _C5)
    p = cut(partition_updates(net, 8, "both"))
    at = lambda c: F.pmod(F.xxhash64(c), F.lit(8)) == F.col("worker")
    own = p.agg(F.countDistinct("src", "dst").alias("edges"))
    return own.crossJoin(p.agg((F.countDistinct(F.when(at("src"), F.col("src"))) + F.countDistinct(F.when(at("dst"), F.col("dst")))).alias("keys")))


@case("split_batches", "select b::bigint batch, count(*)::bigint n from (select (row_number() over (order by event_id) - 1) // 100 b from events) group by b")
def split_batches_query(s, d):
    e = G.table(s, d, "events").select(F.col("event_id").alias("seq"))
    return split_batches(e, 100).groupBy("batch").agg(F.count("*").alias("n"))


@case("safe_share", _UP["trade"] + f", {O.relation(_C5)}, x as (select gone.*, {O.label('trade', 'src', N)} a, {O.label('trade', 'dst', N)} b from gone), y as (select fresh.*, {O.label('trade', 'src', N)} a, {O.label('trade', 'dst', N)} b from fresh), z as (select (src not in (select vid from r_rel) or dst not in (select vid from r_rel) or (a, b) not in (values {', '.join(map(str, _C5.label_pairs))})) safe from x union all select (a, b) not in (values {', '.join(map(str, _C5.label_pairs))}) from y) select round(100.0 * count(*) filter (safe) / count(*), 6)::double safe_pct from z")
def safe_share_query(s, d):
    """Share of a batch's updates that need no test."""
    g, _, net = _prepared(s, d, "trade", _C5)
    return s.createDataFrame([(round(metrics.safe_share(net, S.bootstrap(g, _C5), _C5), 6),)], "safe_pct double")


_SAFE_DEL = {
    "unmatched": "src not in (select vid from r_rel) or dst not in (select vid from r_rel)",
    "no_query_edge": "(src_label, dst_label) not in (values {p})",
    "either": "src not in (select vid from r_rel) or dst not in (select vid from r_rel) or (src_label, dst_label) not in (values {p})",
    "mask_pair": "not exists (select 1 from r_rel a join r_qe on qsrc = a.qid join r_rel b on b.qid = qdst where a.vid = x.src and b.vid = x.dst)",
}
_P = ", ".join(map(str, _C5.label_pairs))
for _rule, _cond in _SAFE_DEL.items():
    case(
        f"safe_deletions_{_rule}",
        _UP["trade"] + f", {O.relation(_C5)}, x as (select gone.* , {O.label('trade', 'src', N)} src_label, {O.label('trade', 'dst', N)} dst_label from gone) select src, dst from x where {_cond.format(p=_P)}",
    )(lambda s, d, rule=_rule: (lambda t: safe_deletions(t[2], S.bootstrap(t[0], _C5), _C5, rule).where("safe").select("src", "dst"))(_prepared(s, d, "trade", _C5)))
_SAFE_INS = {"both_foreign": "src_label > 4 and dst_label > 4", "any_foreign": "src_label > 4 or dst_label > 4", "no_query_edge": f"(src_label, dst_label) not in (values {_P})"}
for _rule, _cond in _SAFE_INS.items():
    case(
        f"safe_insertions_{_rule}",
        _UP["trade"] + f", x as (select fresh.*, {O.label('trade', 'src', N)} src_label, {O.label('trade', 'dst', N)} dst_label from fresh) select src, dst from x where {_cond}",
    )(lambda s, d, rule=_rule: safe_insertions(_prepared(s, d, "trade", _C5)[2], _C5, rule).where("safe").select("src", "dst"))


def _maintained(name: str, graph: str, kind: str, **how):
    sql = f"with {O.graph(graph, N, _C5, COPIES, hold=True)}, {O.updated(graph, N, kind=kind)}, {O.relation(_C5, edges='e2l')} select qid::int qid, vid from r_rel"

    def run(s, d):
        g, _, net = _prepared(s, d, graph, _C5, kind)
        return S.to_relation(maintain(S.bootstrap(g, _C5), apply_updates(g, net), net, _C5, **how), _C5)

    case(name, sql)(run)


_maintained("maintain_mixed", "handoff", "mixed")
_maintained("maintain_mixed_succession", "succession", "mixed")
_maintained("maintain_deletions", "trade", "delete_only")
_maintained("maintain_insertions", "trade", "insert_only")
_maintained("maintain_one_phase", "handoff", "mixed", phases="one")
_maintained("maintain_no_safe_filter", "handoff", "mixed", deletion_rule="none", insertion_rule="none")
_maintained("maintain_rebuild", "trade", "mixed", strategy="rebuild")

# -- balls ------------------------------------------------------------------------------------------------------------

_BALL = (
    f"with recursive {O.graph('succession', N, _C5, COPIES, hold=True)}, {O.updated('succession', N)}, u as materialized (select src a, dst b from e2 union select dst, src from e2), "
    "rt as (select ('0x' || substring(md5(src || '>' || dst), 1, 15))::bigint root, src, dst from fresh), "
    "w(root, side, vid, depth) as (select root, 0, src, 0 from rt union select root, 1, dst, 0 from rt union select w.root, w.side, u.b, w.depth + 1 from w join u on u.a = w.vid where w.depth < 2), "
    "bs as (select root, vid, min(depth)::int as depth, count(distinct side) sides from w group by 1, 2)"
)


def _roots(s, d):
    g, _, net = _prepared(s, d, "succession", _C5)
    g2 = apply_updates(g, net)
    roots = net.where("op = '+'").select(L.string_id(F.concat_ws(">", "src", "dst")).alias("root"), "src", "dst")
    return GraphSnapshot(g2.vertices, cut(g2.edges)), cut(roots)


for _scope, _having in (("union", ""), ("intersection", " where sides = 2")):
    case(f"ball_{_scope}", _BALL + f" select root, vid, depth from bs{_having}")(lambda s, d, scope=_scope: ball(*_roots(s, d), 2, scope)[0])


@case("ball_sizes", _BALL + " select bs.root, count(distinct bs.vid)::bigint ball_vertices, count(distinct case when k.vid is not null then (e2.src, e2.dst) end)::bigint ball_edges from bs left join e2 on e2.src = bs.vid left join bs k on k.root = bs.root and k.vid = e2.dst group by 1")
def ball_sizes(s, d):
    return metrics.ball_sizes(*_roots(s, d), 2)


_PATTERN = "(a:0)->(b:1)->(c:2)"
_PATH3 = QueryGraph.parse(_PATTERN)
_LOCAL = _BALL + ", be as (select distinct x.root, e2l.* from bs x join e2l on e2l.src = x.vid join bs y on y.root = x.root and y.vid = e2l.dst) select p.root, p.src || ',' || p.dst || ',' || n.dst binding from be p join be n on n.root = p.root and n.src = p.dst where p.src_label = 0 and p.dst_label = 1 and n.dst_label = 2"


@case("local_matcher_grouped", _LOCAL)
def local_matcher_grouped(s, d):
    return match_in_balls(ball(*_roots(s, d), 2)[1], _PATH3).select("root", F.array_join("binding", ",").alias("binding"))


@case("local_matcher_udtf", _LOCAL)
def local_matcher_udtf(s, d):
    register_udtfs(s)
    ball(*_roots(s, d), 2)[1].createOrReplaceTempView("duograph_ball_edges")
    return s.sql(f"select root, binding from match_subgraphs(table(duograph_ball_edges) partition by (root), '{_PATTERN}')")


# -- delta matching ---------------------------------------------------------------------------------------------------


def _delta_sql(graph: str, q: QueryGraph = _C5) -> str:
    cols = ", ".join(names(q.n))
    return f"with {O.graph(graph, N, q, COPIES, hold=True)}, {O.updated(graph, N)}, a as ({O.embeddings(q)}), b as ({O.embeddings(q, 'e2l')}) select '+' as change, {cols} from (select * from b except select * from a) union all select '-', {cols} from (select * from a except select * from b)"


def _flat(delta: DataFrame, q: QueryGraph = _C5) -> DataFrame:
    return delta.select("change", *[F.get("binding", i).alias(c) for i, c in enumerate(names(q.n))])


def _delta(name: str, graph: str, *how, q: QueryGraph = _C5, **more):
    def run(s, d):
        g, u, _ = _prepared(s, d, graph, q)
        m = DeltaMatcher(q, *how, **more)
        return _flat(m.step(m.initialise(g), u).delta, q)

    case(name, _delta_sql(graph, q))(run)


_delta("delta_anchored_pruned", "succession", "anchored", "dual")
_delta("delta_anchored_pruned_trade", "trade", "anchored", "dual", near=False)
_delta("delta_near_trade", "trade", "anchored", "dual")
_delta("delta_anchored_unpruned", "handoff", "anchored", False)
_delta("delta_ball_pruned", "handoff", "ball", "dual")
_delta("delta_ball_unpruned", "succession", "ball", False, "intersection")
_delta("delta_simulation_pruned", "handoff", "anchored", "simulation")
_delta("delta_label_pruned", "handoff", "anchored", "label")
_delta("delta_wheel12", "succession", "anchored", "dual", q=SHAPES["wheel12"](N))
_delta("delta_twin_wheel17", "succession", "anchored", "dual", q=SHAPES["twin_wheel17"](N))
_delta("delta_ball_wheel12", "succession", "ball", "dual", q=SHAPES["wheel12"](N))


@case("baseline_recompute", _delta_sql("succession"))
def baseline_recompute(s, d):
    g, u, _ = _prepared(s, d, "succession", _C5)
    return recompute(g, u, _C5)


@case("baseline_sequential", _delta_sql("succession"))
def baseline_sequential(s, d):
    g, u, _ = _prepared(s, d, "succession", _C5)
    return SequentialNeighbourhoodMatcher(_C5).delta(g, u)


@case("baseline_cogroup", _delta_sql("succession"))
def baseline_cogroup(s, d):
    g, u, _ = _prepared(s, d, "succession", _C5)
    return cogrouped(g, u, _C5)


@case("match_change_tags", _UP["succession"] + f", a as ({O.embeddings(_C5)}), b as ({O.embeddings(_C5, 'e2l')}) select case when x is null then '+' when y is null then '-' else '=' end tag, count(*)::bigint n from (select *, 1 x from a) full join (select *, 1 y from b) using ({', '.join(names(5))}) group by 1")
def match_change_tags(s, d):
    """Matches before and after in one full outer join: came, went, stayed."""
    g, _, net = _prepared(s, d, "succession", _C5)
    before, after = (match_join(x, _C5) for x in (g, apply_updates(g, net)))
    both = before.withColumn("x", F.lit(1)).join(after.withColumn("y", F.lit(1)), names(_C5.n), "full")
    return both.groupBy(F.when(F.col("x").isNull(), "+").when(F.col("y").isNull(), "-").otherwise("=").alias("tag")).agg(F.count("*").alias("n"))


@case("delta_merge", _UP["succession"] + f" {O.embeddings(_C5, 'e2l')}")
def delta_merge(s, d):
    g, u, _ = _prepared(s, d, "succession", _C5)
    m = DeltaMatcher(_C5)
    return _flat(m.step(m.initialise(g), u).state.matches.withColumn("change", F.lit(""))).drop("change")


@case("replay_versions", f"with {O.graph('handoff', N, _C5, COPIES, hold=True)}, {O.updated('handoff', N)}, a as ({O.embeddings(_C5)}), b as ({O.embeddings(_C5, 'e2l')}) select '+' as change, count(*)::bigint n from (select * from b except select * from a) union all select '-', count(*)::bigint from (select * from a except select * from b)")
def replay_versions(s, d):
    """Three batches; a match that appears and goes, or goes and comes back, within the run is netted."""
    g, u, net = _prepared(s, d, "handoff", _C5)
    batches = net.select(F.xxhash64("op", "src", "dst").alias("seq"), "op", "src", "dst", F.pmod(F.col("src"), F.lit(3)).alias("batch"))
    out = DeltaMatcher(_C5).replay(g, batches, 3)
    net_change = out.groupBy("binding").agg(F.sum(F.when(F.col("change") == "+", 1).otherwise(-1)).alias("x"))
    both = s.createDataFrame([("+", 1), ("-", -1)], "change string, x long")
    return both.join(net_change, "x", "left").groupBy("change").agg(F.count("binding").alias("n"))


_STEPS = 3


def _versions_sql() -> str:
    parts = [_UP["handoff"]]
    for k in range(_STEPS + 1):
        parts.append(
            f"s{k} as materialized (select src, dst from e1 except select src, dst from gone where src % {_STEPS} < {k} union select src, dst from fresh where src % {_STEPS} < {k}), "
            + O.labelled(f"s{k}", f"s{k}l", "handoff", N) + f", m{k} as materialized ({O.embeddings(_C5, f's{k}l')})"
        )
    cols = ", ".join(names(_C5.n))
    return ", ".join(parts) + " " + " union all ".join(
        f"select {k}::bigint as version, '+' as change, {cols} from (select * from m{k + 1} except select * from m{k}) union all select {k}, '-', {cols} from (select * from m{k} except select * from m{k + 1})"
        for k in range(_STEPS)
    )


@case("stream_restart", _versions_sql())
def stream_restart(s, d):
    """Three micro-batches, each by a new matcher that finds its state in the store, as after a lost driver."""
    g, _, net = _prepared(s, d, "handoff", _C5)
    store = VersionedStore(s, f"{shared_folder(s)}/stream-{uuid.uuid4().hex}")
    for k in range(_STEPS):
        u = net.where(F.col("src") % _STEPS == k).select(F.xxhash64("src", "dst").alias("seq"), "op", "src", "dst")
        StreamingMatcher(DeltaMatcher(_C5), g, store, base_every=2).step(u, k)
    out = store.read_all("match_delta", store.version())
    return out.select(F.col("version").cast("long").alias("version"), "change", *[F.get("binding", i).alias(c) for i, c in enumerate(names(_C5.n))])


#: The natural stream: versions, and how many of them an edge lives without being seen again.
_CUTS, _LIVES = 8, 2
_LIVE = (
    "with p as (select *, (row_number() over (order by ts, event_id) - 1) pos, count(*) over () n from events), "
    f"x as (select user_id src, lead(user_id) over (order by pos) dst, (pos * {_CUTS} // n)::bigint k from p), e as materialized (select distinct src, dst, k from x where dst is not null and src <> dst)"
)


def _expiry_sql() -> str:
    parts, q = [_LIVE], triangle()
    for v in range(_LIVES - 1, _CUTS):
        parts.append(f"l{v} as materialized (select distinct src, dst from e where k <= {v} and k > {v - _LIVES}), " + O.labelled(f"l{v}", f"l{v}l", "handoff", 8) + f", m{v} as materialized ({O.embeddings(q, f'l{v}l')})")
    return ", ".join(parts) + " " + " union all ".join(
        f"select {v}::bigint as version, '+' as change, count(*)::bigint n from (select * from m{v} except select * from m{v - 1}) union all select {v}, '-', count(*) from (select * from m{v - 1} except select * from m{v})"
        for v in range(_LIVES, _CUTS)
    )


@case("natural_stream_expiry", _expiry_sql())
def natural_stream_expiry(s, d):
    """Handoffs in the order of time: a handoff puts its edge in, and it expires unless it is seen again in time."""
    # an edge's next sight tells whether it expires, so one window serves all versions
    seen = cut(G.handoff_stream(s, d, _CUTS).withColumn("again", F.lead("k").over(Window.partitionBy("src", "dst").orderBy("k"))))
    first = _LIVES - 1
    label = G.label_of("handoff", 8)
    vertices = G.vertices_of(seen).select("vid", label(F.col("vid")).alias("label"))
    matcher = DeltaMatcher(triangle())
    live = seen.where((F.col("k") <= first) & (F.col("k") > first - _LIVES)).select("src", "dst").distinct()
    state = matcher.initialise(GraphSnapshot(vertices, G.labelled("handoff", live, 8).edges))
    out = []
    for v in range(_LIVES, _CUTS):
        came = seen.where(F.col("k") == v).select("src", "dst", F.lit("+").alias("op"))
        went = seen.where((F.col("k") == v - _LIVES) & (F.col("again").isNull() | (F.col("again") > v))).select("src", "dst", F.lit("-").alias("op"))
        r = matcher.step(state, came.unionByName(went).withColumn("seq", F.lit(0).cast("long")), "last_wins")
        state = r.state
        out.append(r.delta.select(F.lit(v).cast("long").alias("version"), "change"))
    rows = reduce(DataFrame.unionByName, out).groupBy("version", "change").agg(F.count("*").alias("n"))
    every = s.range(_LIVES, _CUTS).select(F.col("id").alias("version"), F.explode(F.array(F.lit("+"), F.lit("-"))).alias("change"))
    return every.join(rows, ["version", "change"], "left").na.fill(0, ["n"])


@case("appear_dissolve", f"select version + 1 as version, change, concat_ws(',', {', '.join(names(_C5.n))}) as binding from ({_versions_sql()})")
def appear_dissolve(s, d):
    """Every match that appears or dissolves, with its version, over three batches of the handoff graph."""
    g, _, net = _prepared(s, d, "handoff", _C5)
    u = net.select(F.xxhash64("src", "dst").alias("seq"), "op", "src", "dst", (F.col("src") % _STEPS).alias("batch"))
    return DeltaMatcher(_C5).replay(g, u, _STEPS).withColumn("binding", F.array_join("binding", ","))


def _states_sql() -> str:
    parts = [O.graph("handoff", N, _C5, COPIES, hold=True), O.updated("handoff", N, kind="insert_only", new="e2", tag="_in")]
    parts.append(O.updated("handoff", N, held=False, kind="delete_only", old="e2", new="e3", tag="_out"))
    parts += [O.relation(_C5, edges=e, tag=t) for e, t in (("ed", "ra"), ("e2l", "rb"), ("e3l", "rc"))]
    mask = "sum(case when qid < 0 then -1 else 1::bigint << qid end)::bigint match_mask"
    return f"with {', '.join(parts)} " + " union all ".join(
        f"select '{m}' as moment, vid, {mask} from {t}_raw group by vid" for m, t in (("initial", "ra"), ("insert", "rb"), ("delete", "rc"))
    )


@case("walkthrough_states", _states_sql())
def walkthrough_states(s, d):
    """Match sets of the handoff graph's vertices at first, after a batch of insertions, and after one of removals."""
    g, held = held_out(s, d, "handoff", _C5)
    state = S.bootstrap(g, _C5)
    out = [("initial", state)]
    for moment, back, kind in (("insert", held, "insert_only"), ("delete", None, "delete_only")):
        net = cut(with_labels(net_updates(update_batch(g.edges, back, kind), g), g))
        nxt = apply_updates(g, net)
        g = GraphSnapshot(nxt.vertices, cut(nxt.edges), nxt.version)
        state = maintain(state, g, net, _C5)
        out.append((moment, state))
    rows = [x.vertices.where("match_mask <> 0").select(F.lit(m).alias("moment"), "vid", "match_mask") for m, x in out]
    return reduce(DataFrame.unionByName, rows)


# -- standard operators round the methods -----------------------------------------------------------------------------


@case("update_rate_tumbling", "select time_bucket(interval '1 hour', ts) as start, count(*)::bigint n_updates from events group by 1")
def update_rate_tumbling(s, d):
    return tumbling_rate(G.table(s, d, "events"))


@case("update_rate_sliding", "select start, count(*)::bigint n_updates from (select unnest([time_bucket(interval '1 hour', ts), time_bucket(interval '1 hour', ts) - interval '1 hour']) as start from events) group by 1")
def update_rate_sliding(s, d):
    return sliding_rate(G.table(s, d, "events"))


@case("user_sessions", "with g as (select user_id, ts, case when lag(ts) over w is null or ts - lag(ts) over w >= interval '30 minutes' then 1 else 0 end n from events window w as (partition by user_id order by ts, event_id)), k as (select *, sum(n) over (partition by user_id order by ts rows unbounded preceding) sess from g) select user_id, min(ts) as start, count(*)::bigint n_events from k group by user_id, sess")
def user_sessions(s, d):
    return sessions(G.table(s, d, "events"))


_PAIRS = f"with {O.graph('trade', 4)}"


def _label_pairs(s, d):
    return G.build(s, d, "trade", 4).edges.select("src_label", "dst_label")


@case("label_pair_rollup", _PAIRS + " select src_label, dst_label, count(*)::bigint n from ed group by rollup (src_label, dst_label)")
def label_pair_rollup(s, d):
    return _label_pairs(s, d).rollup("src_label", "dst_label").agg(F.count("*").alias("n"))


@case("label_pair_cube", _PAIRS + " select src_label, dst_label, count(*)::bigint n from ed group by cube (src_label, dst_label)")
def label_pair_cube(s, d):
    return _label_pairs(s, d).cube("src_label", "dst_label").agg(F.count("*").alias("n"))


@case("label_pair_grouping_sets", _PAIRS + " select src_label, dst_label, count(*)::bigint n from ed group by grouping sets ((src_label), (dst_label))")
def label_pair_grouping_sets(s, d):
    return _label_pairs(s, d).groupingSets([["src_label"], ["dst_label"]], "src_label", "dst_label").agg(F.count("*").alias("n"))


@case("match_participation_topk", f"with {O.graph('handoff', 8)}, m as ({O.embeddings(triangle())}) select vid, count(*)::bigint n from (select unnest([m_0, m_1, m_2]) vid from m) group by vid order by 2 desc, 1 limit 10")
def match_participation_topk(s, d):
    m = match_join(G.build(s, d, "handoff", 8), triangle())
    return m.select(F.explode(F.array("m_0", "m_1", "m_2")).alias("vid")).groupBy("vid").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "vid").limit(10)


@case("snapshot_intersect", _UP["trade"] + " select src, dst from e1 intersect select src, dst from e2")
def snapshot_intersect(s, d):
    g, _, net = _prepared(s, d, "trade", _C5)
    return g.edges.select("src", "dst").intersect(apply_updates(g, net).edges.select("src", "dst"))


@case("snapshot_except", _UP["trade"] + " select src, dst from e1 except select src, dst from e2")
def snapshot_except(s, d):
    g, _, net = _prepared(s, d, "trade", _C5)
    return g.edges.select("src", "dst").exceptAll(apply_updates(g, net).edges.select("src", "dst"))


@case("props_label_json", "select event_id vid, (json_extract(props, '$.k')::int % 24)::int as label from events")
def props_label_json(s, d):
    return G.table(s, d, "events").select(F.col("event_id").alias("vid"), (F.from_json("props", "k int")["k"] % 24).alias("label"))


@case("handoff_interval_valid", "with x as (select ts, lead(ts) over (partition by user_id order by ts, event_id) until from events), p as (select ts t, 1 n from x union all select until, -1 from x where until is not null), c as (select distinct t, sum(n) over (order by t) n from p) select event_id, n::bigint n_live from events join c on t = ts")
def handoff_interval_valid(s, d):
    """For every event, the number of users' states valid at its time.  Starts and ends are summed up by instant, then
    run within hours, with what earlier hours leave; no interval meets the instants inside it."""
    e = G.table(s, d, "events").select("event_id", "ts", "user_id")
    until = F.lead("ts").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    ends = e.select("ts", until.alias("until")).select(F.explode(F.array(F.struct(F.col("ts").alias("t"), F.lit(1).alias("n")), F.struct(F.col("until").alias("t"), F.lit(-1).alias("n")))).alias("p"))
    at = ends.select("p.*").where("t is not null").groupBy("t").agg(F.sum("n").alias("n")).withColumn("hour", F.date_trunc("hour", "t"))
    before = at.groupBy("hour").agg(F.sum("n").alias("n")).select("hour", F.coalesce(F.sum("n").over(Window.orderBy("hour").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("had"))
    live = at.select("t", "hour", F.sum("n").over(Window.partitionBy("hour").orderBy("t")).alias("n")).join(before, "hour").select("t", (F.col("n") + F.col("had")).alias("n_live"))
    return e.join(live, F.col("ts") == F.col("t")).select("event_id", "n_live")


@case("handoff_asof_version", "with v as (select event_id version, ts from events where event_id % 97 = 0) select e.event_id, (select max(version) from v where (v.ts, v.version) <= (e.ts, e.event_id)) as version from events e")
def handoff_asof_version(s, d):
    """Every event with the last snapshot version at or before it: union, and a running maximum within days, carried over
    days by a second one."""
    e = G.table(s, d, "events").select("event_id", "ts", F.to_date("ts").alias("day"))
    v = F.when(F.col("event_id") % 97 == 0, F.struct("ts", "event_id"))
    own = e.withColumn("own", F.max(v).over(Window.partitionBy("day").orderBy("ts", "event_id")))
    days = e.groupBy("day").agg(F.max(v).alias("last")).withColumn("before", F.max("last").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)))
    return own.join(days.select("day", "before"), "day").select("event_id", F.coalesce("own", "before")["event_id"].alias("version"))


@case("handoff_window_live_edges", "select event_id, count(*) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row)::bigint n_so_far from events")
def handoff_window_live_edges(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return G.table(s, d, "events").select("event_id", F.count("*").over(w).alias("n_so_far"))


def _trace_sql() -> str:
    """States by superstep as recursive queries that run until nothing falls; a row (-1, -1) stays in every state, so that
    an empty state has its superstep too."""
    edge = [(2 * k + d, x, y, d, sum(x in ends for ends in _C5.edges)) for k, e in enumerate(_C5.edges) for d, (x, y) in enumerate((e, e[::-1]))]
    parts = [O.graph("handoff", N, _C5, COPIES, hold=True), O.updated("handoff", N, kind="insert_only", new="e2", tag="_in")]
    parts.append(O.updated("handoff", N, held=False, kind="delete_only", old="e2", new="e3", tag="_out"))
    parts.append(f"qe(need, qid, other, flipped, needs) as (values {', '.join(map(str, edge))})")
    parts.append(f"cand as materialized (select qid, vid from vx join (values {', '.join(f'({i}, {x})' for i, x in enumerate(_C5.labels))}) t(qid, label) using (label))")
    for e in ("e1", "e2", "e3"):
        near = f"select src vid, dst far, 0 flipped from {e} union all select dst, src, 1 from {e}"
        parts.append(f"n{e} as materialized (select need, needs, a.qid, a.vid, b.qid other, b.vid far from qe join cand a on a.qid = qe.qid join ({near}) n on n.vid = a.vid and n.flipped = qe.flipped join cand b on b.qid = qe.other and b.vid = n.far)")

    def eliminated(tag: str, e: str, start: str) -> str:
        held = f"select a.qid, a.vid from n{e} a join {tag} b on b.qid = a.other and b.vid = a.far group by a.qid, a.vid, a.needs having count(distinct a.need) = a.needs"
        step = f"select k + 1, qid, vid, n from (select *, count(*) over () n from {tag}) p where was <> n and (qid < 0 or (qid, vid) in ({held}))"
        rows = f"{tag}(k, qid, vid, was) as (select 0::bigint, qid::bigint, vid::bigint, -1::bigint from ({start} union all select -1, -1) union all {step})"
        return f"{rows}, {tag}_end as materialized (select qid, vid from {tag} where qid >= 0 and k = (select max(k) from {tag}))"

    def back(tag: str, e: str, fresh: str, left: str) -> str:
        spare = f"{tag}_spare as materialized (select qid, vid from cand except select qid, vid from {left})"
        ends = f"select src vid, dst far, 0 flipped from {fresh} union all select dst, src, 1 from {fresh}"
        first = f"select s.qid, s.vid from {tag}_spare s join qe on qe.qid = s.qid join ({ends}) f on f.vid = s.vid and f.flipped = qe.flipped join cand c on c.qid = qe.other and c.vid = f.far"
        return f"{spare}, {tag}(qid, vid) as ({first} union select s.qid, s.vid from {tag} t join n{e} n on n.other = t.qid and n.far = t.vid join {tag}_spare s on s.qid = n.qid and s.vid = n.vid)"

    parts += [
        eliminated("s0", "e1", "select qid, vid from cand"), eliminated("s1", "e1", "select qid, vid from s0_end"), back("b1", "e2", "fresh_in", "s1_end"),
        eliminated("s2", "e2", "select qid, vid from s1_end union all select qid, vid from b1"), eliminated("s3", "e3", "select qid, vid from s2_end"),
        eliminated("s4", "e3", "select qid, vid from s3_end"),
    ]
    rows = lambda moment, phase, tag: (
        f"select '{moment}' as moment, '{phase}' as phase, k::int as superstep, c.vid, coalesce(ms, '') as ms from (select distinct k from {tag} where k < (select max(k) from {tag})) cross join (select distinct vid from cand) c "
        f"left join (select k, vid, string_agg(qid::varchar, ',' order by qid) ms from {tag} group by k, vid) using (k, vid)"
    )
    named = (("insert", "removal", "s1"), ("insert", "addition", "s2"), ("delete", "removal", "s3"), ("delete", "addition", "s4"))
    return f"with recursive {', '.join(parts)} " + " union all ".join(rows(*x) for x in named)


@case("trace_update_walkthrough", _trace_sql())
def trace_update_walkthrough(s, d):
    """Match sets of the handoff graph's candidates by superstep, after a batch of insertions and after one of removals."""
    g, held = held_out(s, d, "handoff", _C5)
    state, out = S.bootstrap(g, _C5), []
    for moment, back, kind in (("insert", held, "insert_only"), ("delete", None, "delete_only")):
        net = cut(with_labels(net_updates(update_batch(g.edges, back, kind), g), g))
        nxt = apply_updates(g, net)
        g = GraphSnapshot(nxt.vertices, cut(nxt.edges), nxt.version)
        rows, state = traced(state, g, net, _C5)
        out.append(rows.withColumn("moment", F.lit(moment)))
    return reduce(DataFrame.unionByName, out).select("moment", "phase", "superstep", "vid", F.array_join("ms", ",").alias("ms"))


_FLOWS, _SWAP = 3, QueryGraph((0, 1), ((0, 1), (1, 0)))


@case(
    "dual_relation_recursive_sql",
    "with n as (select c_nationkey::bigint src, s_nationkey::bigint dst, count(*) n from customer join orders on o_custkey = c_custkey join lineitem on l_orderkey = o_orderkey "
    "join supplier on s_suppkey = l_suppkey where c_nationkey <> s_nationkey group by 1, 2), "
    f"ed as materialized (select src, dst, (src % 2)::int src_label, (dst % 2)::int dst_label from (select *, row_number() over (partition by src order by n desc, dst) rn from n) where rn <= {_FLOWS}), "
    f"vx as materialized (select src vid, src_label as label from ed union select dst, dst_label from ed), {O.relation(_SWAP)} select qid::int qid, vid from r_raw",
)
def dual_relation_recursive_sql(s, d):
    """The bootstrap as one recursive query, on the graph of nations: a nation points at those it buys most from."""
    t = lambda n: G.table(s, d, n)
    sold = t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey")).join(t("lineitem"), F.col("l_orderkey") == F.col("o_orderkey"))
    sold = sold.join(t("supplier"), F.col("s_suppkey") == F.col("l_suppkey")).select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst"))
    n = sold.where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("n"))
    most = n.withColumn("rn", F.row_number().over(Window.partitionBy("src").orderBy(F.col("n").desc(), "dst"))).where(F.col("rn") <= _FLOWS)
    e = cut(most.select("src", "dst"))
    v = G.vertices_of(e).select("vid", (F.col("vid") % 2).cast("int").alias("label"))
    return relation_sql(GraphSnapshot.of(v, e), _SWAP)


@case("degree_ranks", _DEG.replace(G.SQL["trade"], G.SQL["handoff"]) + f", l as (select vid, {O.label('handoff', 'vid', N)} as label, out_degree + in_degree as degree from dg) select vid, rank() over w as rank, dense_rank() over w as dense, ntile(4) over (partition by label order by degree desc, vid) as quarter, round(percent_rank() over w, 6) as pct from l window w as (partition by label order by degree desc)")
def degree_ranks(s, d):
    """Every vertex's place by degree among those of its label."""
    e = cut(G.handoff(s, d))
    g = G.labelled("handoff", e, N)
    v = U.degrees(e).join(g.vertices, "vid").select("vid", "label", (F.col("out_degree") + F.col("in_degree")).alias("degree"))
    w = Window.partitionBy("label").orderBy(F.col("degree").desc())
    whole = Window.partitionBy("label").orderBy(F.col("degree").desc(), "vid")
    long = lambda c: c.cast("long")
    return v.select("vid", long(F.rank().over(w)).alias("rank"), long(F.dense_rank().over(w)).alias("dense"), long(F.ntile(4).over(whole)).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pct"))


@case("update_rate_range_frame", "select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row)::bigint n_hour from events")
def update_rate_range_frame(s, d):
    """For every event, the user's events of the hour up to it."""
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    e = G.table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    return e.select("event_id", F.count("*").over(w).alias("n_hour"))


@case("match_export_json", f"with {O.graph('handoff', 8)}, m as ({O.embeddings(triangle())}) select to_json({{'m_0': m_0, 'm_1': m_1, 'm_2': m_2}})::varchar as line from m")
def match_export_json(s, d):
    return match_join(G.build(s, d, "handoff", 8), triangle()).select(F.to_json(F.struct("m_0", "m_1", "m_2")).alias("line"))


@case("canonical_bindings", f"with {O.graph('handoff', 1)}, m as ({O.embeddings(_ANY3)}) select distinct case least(m_0, m_1, m_2) when m_0 then m_0 || ',' || m_1 || ',' || m_2 when m_1 then m_1 || ',' || m_2 || ',' || m_0 else m_2 || ',' || m_0 || ',' || m_1 end as binding from m")
def canonical_bindings(s, d):
    m = match_join(G.build(s, d, "handoff", 1), _ANY3).select(F.array("m_0", "m_1", "m_2").alias("b"))
    return m.select(F.array_join(canonical(_ANY3)("b"), ",").alias("binding")).distinct()


@case("ball_is_match", _LOCAL.replace("select p.root, p.src || ',' || p.dst || ',' || n.dst binding", ", f as (select distinct p.root").replace("), be as", "), be as") + ") select root, root in (select root from f) as is_match from (select distinct root from be)")
def ball_is_match(s, d):
    """An aggregate over each ball's edges: does it hold the pattern?"""
    e = ball(*_roots(s, d), 2)[1]
    return e.groupBy("root").agg(is_match(_PATH3)("src", "dst", "src_label", "dst_label").alias("is_match"))


@case("mask_bits", f"with {O.graph('trade', N)} select label, (1 << label)::bigint mask, 1::bigint bits from vx where label < 5 group by label")
def mask_bits(s, d):
    v = G.build(s, d, "trade", N).vertices.select("label").distinct().where("label < 5")
    m = M.label_mask(F.col("label"), _C5)
    return v.select("label", m.alias("mask"), F.bit_count(m).cast("long").alias("bits"))
