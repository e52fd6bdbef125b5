"""Workload pieces: planted copies of a query, held-out edges, update batches.  All by arithmetic on ids, so SQL agrees."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from duograph.plans.query import QueryGraph


def ranks(q: QueryGraph, copy: int) -> list[tuple[int, int, int]]:
    """(query vertex, label, rank among vertices of that label from 1) of a planted copy."""
    per = {x: sum(y == x for y in q.labels) for x in q.labels}
    seen: dict[int, int] = {}
    out = []
    for v, x in enumerate(q.labels):
        out.append((v, x, copy * per[x] + seen.get(x, 0) + 1))
        seen[x] = seen.get(x, 0) + 1
    return out


def planted_edges(vertices: DataFrame, q: QueryGraph, copies: int) -> DataFrame:
    """copy, k (query edge), src, dst: copy j puts query vertices on the next vertices of their labels, by vid."""
    spark = vertices.sparkSession
    wanted = [(j, v, x, r) for j in range(copies) for v, x, r in ranks(q, j)]
    most = max(r for *_, r in wanted)
    first = vertices.withColumn("rn", F.row_number().over(Window.partitionBy("label").orderBy("vid"))).where(F.col("rn") <= most)
    places = first.join(F.broadcast(spark.createDataFrame(wanted, "copy int, q int, label int, rn int")), ["label", "rn"]).select("copy", "q", "vid")
    qe = spark.createDataFrame([(k, a, b) for k, (a, b) in enumerate(q.edges)], "k int, qsrc int, qdst int")
    return (
        F.broadcast(qe).join(places.select("copy", F.col("q").alias("qsrc"), F.col("vid").alias("src")), "qsrc")
        .join(places.select("copy", F.col("q").alias("qdst"), F.col("vid").alias("dst")), ["copy", "qdst"]).select("copy", "k", "src", "dst")
    )


def planted_sql(q: QueryGraph, copies: int, vertices: str) -> str:
    """The same rows over a relation vertices(vid, label)."""
    wanted = ", ".join(f"({j}, {v}, {x}, {r})" for j in range(copies) for v, x, r in ranks(q, j))
    qe = ", ".join(f"({k}, {a}, {b})" for k, (a, b) in enumerate(q.edges))
    return (
        f"select a.copy, e.k, a.vid src, b.vid dst from (values {qe}) e(k, qsrc, qdst) "
        f"join (select w.copy, w.q, n.vid from (values {wanted}) w(copy, q, label, rn) join (select *, row_number() over (partition by label order by vid) rn from {vertices}) n using (label, rn)) a on a.q = e.qsrc "
        f"join (select w.copy, w.q, n.vid from (values {wanted}) w(copy, q, label, rn) join (select *, row_number() over (partition by label order by vid) rn from {vertices}) n using (label, rn)) b on b.q = e.qdst and b.copy = a.copy"
    )


#: Shares of edges that a mixed batch removes and whose reverse it inserts: one in so many, by arithmetic on ends.
REMOVE_ONE_IN, INSERT_ONE_IN = 101, 67


def removal(src, dst, k: int = 0):
    return (src % 1000003 * 31 + dst % 1000003 * 17) % REMOVE_ONE_IN == k


def insertion(src, dst, k: int = 0):
    return (src % 1000003 * 13 + dst % 1000003 * 7) % INSERT_ONE_IN == k


def update_batch(edges: DataFrame, held_out: DataFrame | None = None, kind: str = "mixed", k: int = 0) -> DataFrame:
    """seq, op, src, dst: removals of existing edges, insertions of missing reverses, and held-out edges put back."""
    e = edges.select("src", "dst")
    gone = e.where(removal(F.col("src"), F.col("dst"), k)).withColumn("op", F.lit("-"))
    back = e.where(insertion(F.col("src"), F.col("dst"), k)).select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    fresh = back.join(e, ["src", "dst"], "left_anti")
    fresh = (fresh.unionByName(held_out.select("src", "dst").join(e, ["src", "dst"], "left_anti")).distinct() if held_out is not None else fresh).withColumn("op", F.lit("+"))
    parts = {"mixed": gone.unionByName(fresh), "delete_only": gone, "insert_only": fresh}[kind]
    return parts.withColumn("seq", F.xxhash64("op", "src", "dst")).select("seq", "op", "src", "dst")


def extract_query(g, start: int, n: int) -> QueryGraph:
    """A query cut from the data: the first n vertices by breadth from a vertex, with the edges among them."""
    from duograph.operators.ball import waves

    spark = g.edges.sparkSession
    seen = waves(g.edges, spark.createDataFrame([(0, 0, start)], "root long, side int, vid long"), 2)
    own = [r["vid"] for r in seen.orderBy("depth", "vid").limit(n).collect()]
    place = {v: i for i, v in enumerate(own)}
    rows = g.edges.where(F.col("src").isin(own) & F.col("dst").isin(own)).collect()
    labels = {r["vid"]: r["label"] for r in g.vertices.where(F.col("vid").isin(own)).collect()}
    return QueryGraph(tuple(labels[v] for v in own), tuple(sorted((place[r["src"]], place[r["dst"]]) for r in rows)))
