"""Pieces shared by the training-data operators."""

from __future__ import annotations

import tempfile

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of characters that are no ASCII white space; fixed value of the contracts.
WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(name: str = "text") -> Column:
    """The whole text; null counts as empty."""
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def words_of(text: Column) -> Column:
    """The words of a text in order."""
    return F.filter(F.split(text, SPACE), lambda w: w != "")


def n_words_of(text: Column) -> Column:
    """Number of words, without a lambda: only the first and the last part of a split can be empty."""
    parts = F.split(text, SPACE)
    return (
        F.size(parts)
        - F.when(F.element_at(parts, 1) == "", 1).otherwise(0)
        - F.when((F.size(parts) > 1) & (F.element_at(parts, -1) == ""), 1).otherwise(0)
    ).cast("long")


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share: the context's checkpoint folder.

    A folder of our own is set only where neither the context nor spark.checkpoint.dir names one and the master is local,
    as in tests; on a cluster that is an error.
    """
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir names no folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="duograph-"))
    return sc.getCheckpointDir()


def durable(df: DataFrame) -> DataFrame:
    """Cuts the lineage by a checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


#: A key is hot from this many rows on, or this part of all rows; so there are at most HOT_PARTS hot keys.
HOT_ROWS, HOT_PARTS = 1_000, 50_000


def join_keyed(rows: DataFrame, one: DataFrame, key: str, total: int, count: str = "n") -> DataFrame:
    """Inner join of ``rows``, ``total`` in number, with a table of one row for each key; its column ``count`` is no less
    than the rows a key has.  Hot keys, of which there can't be more than HOT_PARTS, are broadcast, so that their rows
    stay where they lie; all others have few rows each and are shuffled."""
    limit = max(HOT_ROWS, total // HOT_PARTS)
    hot, rest = one.where(F.col(count) > limit).drop(count), one.where(F.col(count) <= limit).drop(count)
    cold = rows.join(F.broadcast(hot.select(key)), key, "left_anti")
    return rows.join(F.broadcast(hot), key).unionByName(cold.join(rest, key))


#: Distinct edges up to which their components may be worked out on the driver, some 20 MB.
FEW_EDGES = 200_000


def linked(u: list, v: list) -> list:
    """The smallest item that edges u[i] - v[i] reach, for every item: pairs of item and smallest one."""
    names = sorted({*u, *v})
    place = {x: i for i, x in enumerate(names)}
    up = list(range(len(names)))

    def top(i: int) -> int:
        while up[i] != i:
            up[i] = i = up[up[i]]
        return i

    for x, y in zip(u, v):
        i, j = top(place[x]), top(place[y])
        up[max(i, j)] = min(i, j)
    return [(x, names[top(i)]) for i, x in enumerate(names)]


def components(edges: DataFrame, a: str = "a", b: str = "b", guard: int = 60, few: int = 0) -> DataFrame:
    """(node, root): the smallest node reachable over undirected edges (a, b), for every node that has an edge.

    Alternates two rewirings until nothing moves: every node hands its larger neighbours, then its smaller ones, the
    smallest node it knows.  Rounds grow with the logarithm of the longest chain; each is two grouped minima with
    partial aggregation, and hubs' minima are broadcast, so that a hub's neighbours never meet in one task.  Up to
    ``few`` distinct edges, as counted, are joined up on the driver instead: a round there is many plans for few rows.
    """
    e = durable(
        edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    )
    seen, rows = None, 2 * e.count()
    if 0 < rows <= 2 * few:
        known = e.toArrow()
        pairs = linked(known["u"].to_pylist(), known["v"].to_pylist())
        kind = known.schema.field("u").type
        found = pa.table({"node": pa.array([x for x, _ in pairs], kind), "root": pa.array([y for _, y in pairs], kind)})
        return durable(e.sparkSession.createDataFrame(found))
    for _ in range(guard if rows else 0):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")).select("u", F.least("u", "m").alias("m"), "n")
        large = join_keyed(both.where("v > u"), low, "u", rows).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        e = durable(
            join_keyed(large, small, "u", rows).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
            .unionByName(small.select("u", F.col("m").alias("v"))).distinct()
        )
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        rows = 2 * now[0]
        if now == seen:
            break
        seen = now
    else:
        if rows:
            raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(
        e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    )
