"""Exact top-k by integer inner product, with block-at-a-time pruning.

Candidates are dealt in document-range chunks; a chunk holds blocks of consecutive ids, each with a forward index (the
matrix of its terms) and its largest and smallest value for every term.  For a query, a block's bound is the sum over
terms of the larger product with those two.  A chunk visits its blocks by falling bound and stops for a query when the
bound is below its k-th score so far; equal bounds are scored, as ties go to smaller ids.  Queries come in blocks too,
and every (query block, chunk) pair is one row of work, so neither side is broadcast.

Vectors that are null or hold a null or non-finite component, and rows with a null id, take no part.  Vectors of unequal
length are padded with zeros.  Of rows with one id the smallest vector is taken.  Empty tables give an empty result.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import durable

SCALE = 1024
BLOCK = 128
#: Fewest and most rows of a chunk and of a query block.  All chunks meet all query blocks, so what is shuffled, and what
#: the driver samples for ranges, falls as both grow; a task holds one of each.
CHUNK = (4096, 65_536)
QUERIES = (1024, 65_536)
#: Chunks to have work for all cores, while they are not small; queries searched together in a task.
SPREAD, TOGETHER = 64, 4096
#: Chunks whose results for a query meet in one group.
MERGE = 256
RESULT = "query_id long, vec_id long, score long"


def quantised(vectors: DataFrame) -> DataFrame:
    """vec_id and terms floor(1024 x) of the vectors that take part, one row for each id."""
    e = F.col("embedding").cast("array<double>")
    fine = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return (
        vectors.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(fine)
        .select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(e, lambda x: F.floor(x * SCALE)).alias("terms"))
        .groupBy("vec_id").agg(F.min("terms").alias("terms"))
    )


def matrix(rows: list[list[int]], width: int) -> np.ndarray:
    out = np.zeros((len(rows), width))
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def search(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, k: int) -> list[tuple[int, int, int]]:
    """(query, candidate, score) of each query's k best in the chunk; blocks by falling bound."""
    order = np.argsort(ids, kind="stable")
    ids, x = ids[order], x[order]
    blocks = [slice(i, i + BLOCK) for i in range(0, len(ids), BLOCK)]
    top = np.array([x[b].max(0) for b in blocks])
    low = np.array([x[b].min(0) for b in blocks])
    plus, minus = np.maximum(q, 0), np.minimum(q, 0)
    # bounds may be larger than any product, so they take the wider numbers
    wide = (lambda a: a) if x.dtype == object else (lambda a: a.astype(np.float64))
    bound = wide(plus) @ wide(top).T + wide(minus) @ wide(low).T
    best: list[tuple[np.ndarray, np.ndarray]] = [(np.empty(0), np.empty(0, np.int64)) for _ in q_ids]
    kth = np.full(len(q_ids), -np.inf)
    # all queries go down their own order of blocks together; at each depth those that ask for one block share a product
    rank = np.argsort(-bound, axis=1, kind="stable")
    for depth in range(len(blocks)):
        live = np.flatnonzero(bound[np.arange(len(q_ids)), rank[:, depth]] >= kth)
        if not len(live):
            break
        for b in np.unique(rank[live, depth]):
            who = live[rank[live, depth] == b]
            part = ids[blocks[b]]
            scores = q[who] @ x[blocks[b]].T
            hit = scores.max(1) >= kth[who]
            for w, s in zip(who[hit], scores[hit]):
                s0, i0 = best[w]
                keep = (s >= kth[w]) & (part != q_ids[w])
                s1, i1 = np.concatenate((s0, s[keep])), np.concatenate((i0, part[keep]))
                pick = np.lexsort((i1, -s1))[:k]
                best[w] = (s1[pick], i1[pick])
                if len(pick) == k:
                    kth[w] = s1[pick[-1]]
    return [(int(w), int(i), int(s)) for w, (ss, ii) in zip(q_ids, best) for s, i in zip(ss, ii)]


def top_k(vectors: DataFrame, is_query: Column, k: int = 10) -> DataFrame:
    """query_id, rank, vec_id, score: the k best candidates of every vector for which ``is_query`` holds."""
    x = durable(quantised(vectors))
    norm = F.aggregate("terms", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double"))
    n, n_queries, width, most, square = x.agg(
        F.count("*"), F.count_if(is_query), F.coalesce(F.max(F.size("terms")), F.lit(0)),
        F.coalesce(F.max(F.array_max(F.transform("terms", F.abs))), F.lit(0)), F.coalesce(F.max(norm), F.lit(0.0)),
    ).first()
    # float products are exact while sums stay below 2^53; in single precision below 2^24, and no sum exceeds the norms' product
    kind = object if most * most * max(width, 1) >= 1 << 53 else np.float32 if square < 1 << 23 else np.float64
    store = next((d for d in ("<i2", "<i4") if most <= np.iinfo(d).max), "<i8")
    chunk, together = min(max(CHUNK[0], -(-n // SPREAD)), CHUNK[1]), min(max(QUERIES[0], n_queries), QUERIES[1])
    n_chunks, n_blocks = max(1, -(-n // chunk)), max(1, -(-n_queries // together))

    def pack(size: int):
        """Rows of consecutive ids to (ids, terms) arrays; partitions come sorted."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, terms = [], []
            for b in batches:
                ids += b.column(0).to_pylist()
                terms += b.column(1).to_pylist()
                while len(ids) >= size:
                    yield batch(ids[:size], terms[:size])
                    ids, terms = ids[size:], terms[size:]
            if ids:
                yield batch(ids, terms)

        def batch(ids: list, terms: list) -> pa.RecordBatch:
            flat = matrix(terms, width).astype(store) if kind is not object else None
            data = flat.tobytes() if flat is not None else json.dumps(terms).encode()
            place = [TaskContext.get().partitionId()]
            return pa.record_batch([pa.array(place, pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([data], pa.binary())], ["p", "ids", "data"])

        return run

    def packed(rows: DataFrame, size: int, parts: int, name: str) -> DataFrame:
        ordered = rows.repartitionByRange(parts, "vec_id").sortWithinPartitions("vec_id")
        out = ordered.select("vec_id", "terms").mapInArrow(pack(size), "p long, ids array<long>, data binary")
        return out.toDF(name, f"{name}_ids", f"{name}_data")

    chunks = packed(x, chunk, n_chunks, "c")
    queries = packed(x.where(is_query), together, n_blocks, "q")
    # a chunk or query block is named by its range; several of one name are all met
    left = chunks.withColumn("q", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_blocks - 1).cast("long"))))
    right = queries.withColumn("c", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_chunks - 1).cast("long"))))
    work = left.join(right, ["c", "q"])

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def unpack(ids, data) -> np.ndarray:
            if kind is not object:
                return np.frombuffer(data, store).reshape(len(ids), -1).astype(kind)
            rows = [[*r, *[0] * (width - len(r))] for r in json.loads(data)]
            return np.array(rows, object)

        for f in frames:
            for ci, cd, qi, qd in zip(f["c_ids"], f["c_data"], f["q_ids"], f["q_data"]):
                qi, q, ci, c = np.asarray(qi), unpack(qi, qd), np.asarray(ci), unpack(ci, cd)
                for i in range(0, len(qi), TOGETHER):
                    found = search(qi[i : i + TOGETHER], q[i : i + TOGETHER], ci, c, k)
                    yield pd.DataFrame(found, columns=["query_id", "vec_id", "score"])

    found = work.select("c_ids", "c_data", "q_ids", "q_data").mapInPandas(run, RESULT)
    def kept(rows: DataFrame, *keys) -> DataFrame:
        return rows.groupBy("query_id", *keys).agg(F.slice(F.array_sort(F.collect_list(F.struct("neg", "vec_id"))), 1, k).alias("best"))

    # a group holds at most k rows of MERGE chunks, a last one k of each part
    rows = found.select("query_id", "vec_id", (-F.col("score")).alias("neg"))
    while n_chunks > MERGE:
        n_chunks = -(-n_chunks // MERGE)
        parted = kept(rows, F.pmod(F.xxhash64("vec_id"), F.lit(n_chunks)).alias("part"))
        rows = parted.select("query_id", F.explode("best").alias("b")).select("query_id", "b.neg", "b.vec_id")
    best = kept(rows)
    return best.select("query_id", F.posexplode("best").alias("i", "b")).select(
        "query_id", (F.col("i") + 1).cast("int").alias("rank"), "b.vec_id", (-F.col("b.neg")).alias("score")
    )


ORACLE = """
with v as (select vec_id, min(list_transform(embedding, lambda x: floor(1024 * x::double)::bigint)) t from embeddings
           where vec_id is not null and embedding is not null
             and list_bool_and(list_transform(embedding, lambda x: x is not null and isfinite(x))) group by vec_id),
p as (select q.vec_id query_id, c.vec_id, list_dot_product(q.t::double[], c.t::double[])::bigint score
      from v q join v c on q.vec_id % 100 = 0 and q.vec_id <> c.vec_id)
select query_id, r::integer rank, vec_id, score
from (select *, row_number() over (partition by query_id order by score desc, vec_id) r from p) where r <= 10
"""
