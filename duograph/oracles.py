"""DuckDB text of what the registered queries compute, built from plain definitions."""

from __future__ import annotations

from duograph.functions.labels import hash_label_sql
from duograph.plans.query import QueryGraph
from duograph.sources.graphs import SQL
from duograph.sources.plant import INSERT_ONE_IN, REMOVE_ONE_IN, planted_sql

LEVELS = 16


def label(name: str, vid: str, n: int) -> str:
    return f"({vid} % {n})::int" if name == "bigram" else hash_label_sql(vid, n)


def graph(name: str, n: int, q: QueryGraph | None = None, copies: int = 3, hold: bool = False) -> str:
    """CTEs vx(vid, label), ed(src, dst, src_label, dst_label); with a query its planted copies, less one edge each if
    ``hold``, which are then in held(src, dst)."""
    parts = [
        f"e0 as materialized ({SQL[name]})",
        f"vx as materialized (select vid, {label(name, 'vid', n)} as label from (select src vid from e0 union select dst from e0))",
    ]
    if q is None:
        parts.append("e1 as materialized (select * from e0)")
    else:
        parts.append(f"pl as materialized ({planted_sql(q, copies, 'vx')})")
        if hold:
            parts.append("held as materialized (select distinct src, dst from pl where k = 0 except select src, dst from pl where k <> 0)")
            parts.append("e1 as materialized (select src, dst from e0 union select src, dst from pl except select src, dst from held)")
        else:
            parts.append("e1 as materialized (select src, dst from e0 union select src, dst from pl)")
    parts.append(labelled("e1", "ed", name, n))
    return ", ".join(parts)


def labelled(source: str, target: str, name: str, n: int) -> str:
    return f"{target} as materialized (select src, dst, {label(name, 'src', n)} src_label, {label(name, 'dst', n)} dst_label from {source})"


def updated(name: str, n: int, held: bool = True, kind: str = "mixed", old: str = "e1", new: str = "e2", k: int = 0, tag: str = "") -> str:
    """CTEs gone, fresh (src, dst) and the next snapshot's labelled edges in ``new``-``l``."""
    gone = f"select src, dst from {old} where (src % 1000003 * 31 + dst % 1000003 * 17) % {REMOVE_ONE_IN} = {k}"
    back = f"select dst src, src dst from {old} where (src % 1000003 * 13 + dst % 1000003 * 7) % {INSERT_ONE_IN} = {k}"
    fresh = f"select * from (({back}) {'union select src, dst from held' if held else ''}) except select src, dst from {old}"
    if kind == "delete_only":
        fresh += " limit 0"
    if kind == "insert_only":
        gone += " limit 0"
    return ", ".join([
        f"gone{tag} as materialized ({gone})", f"fresh{tag} as materialized ({fresh})",
        f"{new} as materialized (select src, dst from {old} except select src, dst from gone{tag} union select src, dst from fresh{tag})",
        labelled(new, f"{new}l", name, n),
    ])


def relation(q: QueryGraph, edges: str = "ed", vertices: str = "vx", levels: int = LEVELS, dual: bool = True, tag: str = "r") -> str:
    """CTEs that eliminate level by level; the last is ``tag``_rel(qid, vid), empty if a query vertex has no match."""
    qv = ", ".join(f"({i}, {x})" for i, x in enumerate(q.labels))
    qe = ", ".join(f"({a}, {b})" for a, b in q.edges)
    pairs = ", ".join(f"({a}, {b})" for a, b in q.label_pairs)
    out = [
        f"{tag}_qe(qsrc, qdst) as (values {qe})",
        f"{tag}_e as materialized (select src, dst from {edges} where (src_label, dst_label) in (values {pairs}))",
        f"{tag}0 as materialized (select qid, vid from {vertices} join (values {qv}) t(qid, label) using (label))",
    ]
    for k in range(levels):
        bad = (
            f"select a.qid, a.vid from {tag}{k} a join {tag}_qe on qsrc = a.qid left join (select distinct e.src vid, b.qid from {tag}_e e join {tag}{k} b on b.vid = e.dst) o "
            f"on o.vid = a.vid and o.qid = qdst where o.vid is null"
        )
        if dual:
            bad += (
                f" union select a.qid, a.vid from {tag}{k} a join {tag}_qe on qdst = a.qid left join (select distinct e.dst vid, b.qid from {tag}_e e join {tag}{k} b on b.vid = e.src) o "
                f"on o.vid = a.vid and o.qid = qsrc where o.vid is null"
            )
        out.append(f"{tag}{k + 1} as materialized (select qid, vid from {tag}{k} except ({bad}))")
    last = f"{tag}{levels}"
    # a relation that has not settled gives a wrong answer on purpose rather than a silently early one
    settled = f"(select count(*) from {tag}{levels - 1}) = (select count(*) from {last})"
    out.append(f"{tag}_raw as materialized (select qid, vid from {last} union all select -1, -1 where not {settled})")
    out.append(f"{tag}_rel as materialized (select qid, vid from {tag}_raw where (select count(distinct qid) from {last}) = {q.n})")
    return ", ".join(out)


def embeddings(q: QueryGraph, edges: str = "ed", induced: bool = False) -> str:
    return q.to_sql(edges, induced)
