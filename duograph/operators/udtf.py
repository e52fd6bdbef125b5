"""SQL access to the local matcher: table functions, an aggregate over a ball's edges, least images of bindings."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf

from duograph.operators.localmatch import match_local
from duograph.plans.query import QueryGraph


@udtf(returnType="root long, binding string")
class MatchSubgraphs:
    """match_subgraphs(TABLE(ball_edges) PARTITION BY (root), pattern)."""

    def __init__(self):
        self.rows, self.root, self.pattern = [], None, ""

    def eval(self, row, pattern: str):
        self.root, self.pattern = row["root"], pattern
        self.rows.append((row["src"], row["dst"], row["src_label"], row["dst_label"]))

    def terminate(self):
        for found in match_local(self.rows, QueryGraph.parse(self.pattern)):
            yield self.root, ",".join(map(str, found))


@udtf(returnType="qsrc int, qdst int, src_label int, dst_label int")
class QueryEdges:
    """query_edges(pattern): the edges of a pattern."""

    def eval(self, pattern: str):
        q = QueryGraph.parse(pattern)
        for a, b in q.edges:
            yield a, b, q.labels[a], q.labels[b]


def is_match(q: QueryGraph):
    """Aggregate over a group's (src, dst, src_label, dst_label): does it hold a match?  A group is held whole."""

    def run(src: pd.Series, dst: pd.Series, a: pd.Series, b: pd.Series) -> bool:
        return bool(match_local(zip(src, dst, a, b), q))

    return pandas_udf(run, "boolean")


def canonical(q: QueryGraph):
    """Binding column (array of q.n ids) to the least of its images under the query's automorphisms."""
    turns = [list(p) for p in q.automorphisms()]

    def run(col: pa.Array) -> pa.Array:
        ids = np.asarray(col.flatten()).reshape(-1, q.n)
        best = ids
        for p in turns:
            other = ids[:, p]
            differ = other != best
            at = differ.argmax(axis=1)
            row = np.arange(len(ids))
            less = differ.any(axis=1) & (other[row, at] < best[row, at])
            best = np.where(less[:, None], other, best)
        return pa.array(list(best), pa.list_(pa.int64()))

    return arrow_udf(run, "array<long>")


def register(spark: SparkSession) -> None:
    spark.udtf.register("match_subgraphs", MatchSubgraphs)
    spark.udtf.register("query_edges", QueryEdges)
