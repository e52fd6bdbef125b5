"""Token ids in a compact binary file: written in document order, read back by block.

A token file is a table of segments in shards.  Shards follow the order of doc_id; a segment holds whole documents, the
ids of ``codec`` groups in ``payload`` and an index of its documents, so that any segment is read on its own.  Every
document ends with ``END``.

Null and empty texts give a document of the end id alone.  Null ids come first; repeated rows are written as often as
they occur, in the order of a hash of the text.  Extra columns are not written.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from duograph.llm import codec
from duograph.llm.common import durable, shared_folder, text_of
from duograph.llm.tokens import default_tokenizer, encoder

END = 0
SEGMENT = codec.GROUP * codec.BLOCK
#: Bytes of text that are encoded together, give or take a document.
SLICE = 8 << 20
SCHEMA = "shard int, seq int, n_ids long, payload binary, doc_ids array<long>, counts array<long>"


def slices(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Rows in order, some SLICE bytes of text at a time."""
    before = np.cumsum(pc.binary_length(b.column(1)).to_numpy(zero_copy_only=False).astype(np.int64)) // SLICE
    cuts = [0, *(np.flatnonzero(np.diff(before)) + 1).tolist(), b.num_rows]
    for i, j in zip(cuts, cuts[1:]):
        if j > i:
            yield b.slice(i, j - i)


def write(docs: DataFrame, folder: str, tokenizer: str | None = None) -> None:
    path = tokenizer or default_tokenizer()
    spark = docs.sparkSession

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, seq = TaskContext.get().partitionId(), 0
        ids, names, counts, held = [], [], [], 0

        def segment() -> pa.RecordBatch:
            flat = np.concatenate(ids)
            payload = b"".join(codec.encode_group(flat[i : i + SEGMENT]) for i in range(0, len(flat), SEGMENT))
            row = [[shard], [seq], [len(flat)], [payload], [pa.concat_arrays(names)], [np.concatenate(counts)]]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64())]
            return pa.record_batch([pa.array(v, k) for v, k in zip(row, kinds)], ["shard", "seq", "n_ids", "payload", "doc_ids", "counts"])

        for b in batches:
            for part in slices(b):
                flat, sizes = encoder(path).encode_column(part.column(1))
                ends = np.cumsum(sizes)
                flat = np.insert(flat, ends, END)
                ends += np.arange(1, len(ends) + 1)
                at = 0
                while at < len(ends):
                    # documents up to the one that fills the segment
                    base = ends[at - 1] if at else 0
                    to = min(int(np.searchsorted(ends, base + SEGMENT - held)) + 1, len(ends))
                    ids.append(flat[base : ends[to - 1]])
                    names.append(part.column(0).slice(at, to - at))
                    counts.append(sizes[at:to] + 1)
                    held += int(ends[to - 1] - base)
                    at = to
                    if held >= SEGMENT:
                        yield segment()
                        seq += 1
                        ids, names, counts, held = [], [], [], 0
        if held:
            yield segment()

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = (
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text"))
        .withColumn("h", F.xxhash64("text")).repartitionByRange(parts, "doc_id", "h").sortWithinPartitions("doc_id", "h")
    )
    ordered.select("doc_id", "text").mapInArrow(run, SCHEMA).write.parquet(folder)


def read(spark: SparkSession, folder: str) -> DataFrame:
    """doc_id, shard, seq, at (ids before it in the segment), ids for every document, in no particular order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for row in b.to_pylist():
                flat = codec.decode_groups(row["payload"])
                bounds = np.concatenate(([0], np.cumsum(row["counts"]))).astype(np.int64)
                for i in range(0, len(row["counts"]), 512):
                    own = range(i, min(i + 512, len(row["counts"])))
                    yield pa.record_batch(
                        [
                            pa.array([row["doc_ids"][k] for k in own], pa.int64()), pa.array([row["shard"]] * len(own), pa.int32()),
                            pa.array([row["seq"]] * len(own), pa.int32()), pa.array(bounds[own.start : own.stop], pa.int64()),
                            pa.array([flat[bounds[k] : bounds[k + 1]].astype(np.int64) for k in own], pa.list_(pa.int64())),
                        ],
                        ["doc_id", "shard", "seq", "at", "ids"],
                    )

    return spark.read.parquet(folder).mapInArrow(run, "doc_id long, shard int, seq int, at long, ids array<long>")


def segment_starts(spark: SparkSession, folder: str) -> DataFrame:
    """shard, seq, base: ids before each segment.  Shards are as many as write tasks, so their sums may meet."""
    sizes = spark.read.parquet(folder).select("shard", "seq", "n_ids")
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    shards = sizes.groupBy("shard").agg(F.sum("n_ids").alias("n")).withColumn("of_shard", F.coalesce(F.sum("n").over(before(Window.orderBy("shard"))), F.lit(0)))
    within = sizes.withColumn("of_seq", F.coalesce(F.sum("n_ids").over(before(Window.partitionBy("shard").orderBy("seq"))), F.lit(0)))
    return within.join(shards, "shard").select("shard", "seq", (F.col("of_shard") + F.col("of_seq")).alias("base"))


def index(spark: SparkSession, folder: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the decoded files."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for row in b.to_pylist():
                flat = codec.decode_groups(row["payload"]).astype("<u4")
                ends = np.cumsum(row["counts"])
                starts = ends - np.array(row["counts"], np.int64)
                crc = [zlib.crc32(flat[s:e].tobytes()) for s, e in zip(starts.tolist(), ends.tolist())]
                n = len(crc)
                yield pa.record_batch(
                    [pa.array(row["doc_ids"], pa.int64()), pa.array([row["shard"]] * n, pa.int32()), pa.array([row["seq"]] * n, pa.int32()), pa.array(starts, pa.int64()), pa.array(row["counts"], pa.int64()), pa.array(crc, pa.int64())],
                    ["doc_id", "shard", "seq", "at", "n_tokens", "ids_crc32"],
                )

    found = spark.read.parquet(folder).mapInArrow(run, "doc_id long, shard int, seq int, at long, n_tokens long, ids_crc32 long")
    # a few numbers for each document are kept, so that no later stage decodes again
    return durable(found).join(segment_starts(spark, folder), ["shard", "seq"]).select(
        "doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens", "ids_crc32"
    )


def write_and_index(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    folder = f"{shared_folder(docs.sparkSession)}/tokens-{uuid.uuid4().hex}"
    write(docs, folder, tokenizer)
    return index(docs.sparkSession, folder)
