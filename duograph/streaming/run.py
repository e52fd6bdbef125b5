"""The matcher over a stream of updates, and windowed statistics beside it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from duograph.model import GraphSnapshot
from duograph.operators.delta import DeltaMatcher, MatcherState
from duograph.plans.loop import cut
from duograph.streaming.store import VersionedStore

UPDATES = "seq long, ts timestamp_ntz, op string, src long, dst long"


def update_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """Updates from files, in batches of so many files."""
    return spark.readStream.schema(UPDATES).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


#: Batches between two bases in the store.
BASE_EVERY = 16
MATCHES = ("match_id", "binding", "edge_image")


class StreamingMatcher:
    """One step for each micro-batch; a version is the batch's number, and a batch that is repeated is skipped.

    Before a version is committed its net updates and its match changes are in the store, beside a base from time to
    time.  A new matcher over a store with versions goes on from the last committed one; ``graph`` is then not read.
    """

    def __init__(self, matcher: DeltaMatcher, graph: GraphSnapshot, store: VersionedStore, conflict: str = "cancel", base_every: int = BASE_EVERY):
        self.matcher, self.store, self.conflict, self.base_every = matcher, store, conflict, base_every
        self.version = store.version()
        if store.base() is None:
            self.state = matcher.initialise(graph)
            self._write_base()
        else:
            self.state = self.restored()

    def _write_base(self) -> None:
        g = self.state.graph
        self.store.write_base(self.version, {"vertices": g.vertices, "edges": g.edges, "matches": self.state.matches})

    def restored(self) -> MatcherState:
        """Graph and matches from the last base and the changes since; the pruner's state is the graph's unique maximum
        relation, so it is computed from the graph."""
        base, last = self.store.base(), self.version
        vertices, edges, matches = (self.store.read(f"base_{x}", base) for x in ("vertices", "edges", "matches"))
        net = self.store.read_all("net", last, base)
        if net is not None:
            # an edge is there if its last update put it there
            log = net.groupBy("src", "dst").agg(F.max_by(F.struct("op", "src_label", "dst_label"), "version").alias("x")).select("src", "dst", "x.*")
            edges = edges.join(log, ["src", "dst"], "left_anti").unionByName(log.where("op = '+'").drop("op"))
            ends = log.select(F.col("src").alias("vid"), F.col("src_label").alias("label")).unionByName(log.select(F.col("dst").alias("vid"), F.col("dst_label").alias("label")))
            vertices = vertices.unionByName(ends.where("label is null").distinct().join(vertices, "vid", "left_anti"))
            change = self.store.read_all("match_delta", last, base).groupBy("match_id", "binding").agg(F.max_by(F.struct("change", "edge_image"), "version").alias("x"))
            kept = matches.join(change, ["match_id", "binding"], "left_anti").select(*MATCHES)
            matches = kept.unionByName(change.where("x.change = '+'").select("match_id", "binding", "x.edge_image"))
        g = GraphSnapshot(cut(vertices), cut(edges), last)
        return MatcherState(g, self.matcher.pruner(g), cut(matches.select(*MATCHES)))

    def step(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.version:
            return
        result = self.matcher.step(self.state, batch.select("seq", "op", "src", "dst"), self.conflict)
        self.store.write("net", batch_id, result.net)
        self.store.write("match_delta", batch_id, result.delta)
        self.store.commit(batch_id)
        self.state, self.version = result.state, batch_id
        if (batch_id + 1) % self.base_every == 0:
            self._write_base()

    def start(self, updates: DataFrame, checkpoint: str) -> StreamingQuery:
        return updates.writeStream.foreachBatch(self.step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def tumbling_rate(updates: DataFrame, width: str = "1 hour", late: str | None = None) -> DataFrame:
    """Updates for each window of event time; with ``late`` a watermark closes windows."""
    u = updates.withWatermark("ts", late) if late else updates
    return u.groupBy(F.window("ts", width).alias("w")).agg(F.count("*").alias("n_updates")).select(F.col("w.start").alias("start"), "n_updates")


def sliding_rate(updates: DataFrame, width: str = "2 hours", slide: str = "1 hour") -> DataFrame:
    return updates.groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").alias("n_updates")).select(F.col("w.start").alias("start"), "n_updates")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Runs of a user's events without a pause of ``gap``."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n_events")).select("user_id", F.col("w.start").alias("start"), "n_events")


def deduplicated(updates: DataFrame, late: str = "10 minutes") -> DataFrame:
    """A stream of updates without repeated deliveries of one sequence number inside the watermark."""
    return updates.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["seq"])


def short_lived(updates: DataFrame, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """src, dst, added, removed: insertions whose removal follows in time, by an interval join of the stream with itself."""
    u = updates.withColumn("ts", F.col("ts").cast("timestamp"))
    plus = u.where("op = '+'").select("src", "dst", F.col("ts").alias("added")).withWatermark("added", late)
    minus = u.where("op = '-'").select(F.col("src").alias("r_src"), F.col("dst").alias("r_dst"), F.col("ts").alias("removed")).withWatermark("removed", late)
    follows = F.expr(f"src = r_src and dst = r_dst and removed >= added and removed <= added + interval {within}")
    return plus.join(minus, follows).select("src", "dst", "added", "removed")
