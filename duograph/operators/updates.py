"""Batches of edge updates: netting, planning, application."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from duograph.model import GraphSnapshot
from duograph.plans.loop import cut, cut_counting


def single_updates(updates: DataFrame, conflict: str = "cancel") -> DataFrame:
    """op, src, dst with one update at most for each edge, whatever the snapshot has."""
    if conflict == "last_wins":
        w = Window.partitionBy("src", "dst").orderBy(F.col("seq").desc())
        return updates.withColumn("rn", F.row_number().over(w)).where("rn = 1").select("op", "src", "dst")
    if conflict == "cancel":
        score = F.sum(F.when(F.col("op") == "+", 1).otherwise(-1)).alias("score")
        return updates.groupBy("src", "dst").agg(score).where("score <> 0").select(F.when(F.col("score") > 0, "+").otherwise("-").alias("op"), "src", "dst")
    raise ValueError(conflict)


def net_updates(updates: DataFrame, g: GraphSnapshot, conflict: str = "cancel") -> DataFrame:
    """op, src, dst with one effective update at most for each edge.

    ``cancel`` lets insertions and removals of one edge cancel each other; ``last_wins`` keeps the last operation.
    Operations that leave the snapshot as it is go in both modes.
    """
    kept = single_updates(updates, conflict)
    there = g.edges.select("src", "dst")
    return kept.where("op = '+'").join(there, ["src", "dst"], "left_anti").unionByName(
        kept.where("op = '-'").join(there, ["src", "dst"], "left_semi")
    ).select("op", "src", "dst")


def with_labels(net: DataFrame, g: GraphSnapshot) -> DataFrame:
    """Ends' labels; an unseen end has a null label and is never a candidate."""
    for end in ("src", "dst"):
        net = net.join(g.vertices.select(F.col("vid").alias(end), F.col("label").alias(f"{end}_label")), end, "left")
    return net.select("op", "src", "dst", "src_label", "dst_label")


def apply_updates(g: GraphSnapshot, net: DataFrame) -> GraphSnapshot:
    """The next snapshot; only the batch's end state counts.  net carries labels."""
    gone, fresh = net.where("op = '-'"), net.where("op = '+'")
    edges = g.edges.join(gone.select("src", "dst"), ["src", "dst"], "left_anti").unionByName(fresh.select("src", "dst", "src_label", "dst_label"))
    unseen = fresh.where("src_label is null").select(F.col("src").alias("vid")).unionByName(fresh.where("dst_label is null").select(F.col("dst").alias("vid"))).distinct()
    vertices = g.vertices.unionByName(unseen.join(g.vertices, "vid", "left_anti").withColumn("label", F.lit(None).cast("int")))
    return GraphSnapshot(vertices, edges.select("src", "dst", "src_label", "dst_label"), g.version + 1)


def advanced(g: GraphSnapshot, updates: DataFrame, conflict: str = "cancel") -> tuple[DataFrame, GraphSnapshot, DataFrame]:
    """The netted, labelled batch, the next snapshot, and the one materialised join of batch and edges that serves both:
    edges of either snapshot with ``op``, if the batch has one, and whether the edge was ``there`` before.

    Vertices stay the table they are unless an insertion has an end without a label."""
    ops = with_labels(single_updates(updates, conflict), g).toDF("op", "src", "dst", "a", "b")
    both = g.edges.withColumn("there", F.lit(True)).join(ops, ["src", "dst"], "full").where("there or op = '+'")
    both = both.select(
        "op", "src", "dst", *[F.when(F.col("there"), F.col(c)).otherwise(F.col(x)).alias(c) for c, x in (("src_label", "a"), ("dst_label", "b"))],
        F.coalesce("there", F.lit(False)).alias("there"),
    )
    bare = F.expr("op = '+' and not there and (src_label is null or dst_label is null)")
    both, unseen, _ = cut_counting(both, bare)
    net = both.where("(op = '+') <> there").select("op", "src", "dst", "src_label", "dst_label")
    edges = both.where("op is null or op = '+'").select("src", "dst", "src_label", "dst_label")
    vertices = cut(apply_updates(g, net).vertices) if unseen else g.vertices
    return net, GraphSnapshot(vertices, edges, g.version + 1), both


def partition_updates(updates: DataFrame, n: int, by: str = "src") -> DataFrame:
    """Updates with their worker: by the hash of the source (default), of the destination, or a copy for either."""
    worker = lambda c: F.pmod(F.xxhash64(c), F.lit(n)).cast("int").alias("worker")
    if by in ("src", "dst"):
        return updates.select("*", worker(by))
    if by == "both":
        return updates.select("*", worker("src")).unionByName(updates.select("*", worker("dst"))).distinct()
    raise ValueError(by)


def split_batches(updates: DataFrame, size: int) -> DataFrame:
    """Adds batch numbers: consecutive runs of ``size`` updates by seq, for dense seq from 0 or 1 without a global sort."""
    first = updates.agg(F.min("seq")).first()[0] or 0
    return updates.withColumn("batch", ((F.col("seq") - first) / size).cast("long"))
