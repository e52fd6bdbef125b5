"""SimHash near-duplicates through a byte-position inverted index with count filtering.

A fingerprint is eight positional bytes.  Two fingerprints that differ in at most two bits differ in at most two bytes,
so they share at least six positional bytes, and of the four two-byte blocks at least two are whole.  The index
therefore lists fingerprints under every pair of blocks (six lists); a pair of fingerprints met in a list is tallied for
shared positional bytes, kept from six on, and verified bit by bit.  Lists longer than ``DENSE`` are not paired: their
members are listed under all their one-bit neighbours instead, where everything under one neighbour is within two bits
of everything else, so a star to the smallest member loses no connection and grows linearly.

``near_groups`` is the general operator for word shingles and a Jaccard bound.  At a bound of 0.8 two fingerprints may
differ in 14 bits, where no byte is sure to be shared, so the index there works on a sketch of 56 positional bytes,
each from a minimum over the shingles' hashes: two texts share a byte with the probability of their similarity.
Lists are kept for groups of four bytes, pairs are tallied over all positions, and what passes is verified on the whole
shingle sets.  Hubs connect most of a long list; members they leave in different components meet one by one.

Nulls and empty texts have fingerprint zero.  A null id is kept and never becomes a component's smallest id unless
nothing else is in it.  Repeated rows come back as often as they came in.  Extra columns are ignored by ``fingerprints``
and passed through by ``deduplicate``.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import FEW_EDGES, components, durable, text_of

SEED = 42
BITS = 2
DENSE = 64
CHUNK = 1 << 15


def shingle_hashes(text: str, k: int) -> np.ndarray:
    """XXH64 of every k-word shingle, repeats included; A-Z lowered.  Works on UTF-8, where splitting at ASCII white
    space and lowering ASCII letters leave all other characters alone."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    joined = b" ".join(words)
    if len(words) <= k:
        return np.array([xxhash.xxh64_intdigest(joined, SEED)], np.uint64)
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 1
    starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    ends = (starts + sizes - 1)[k - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[s:e], SEED) for s, e in zip(starts.tolist(), ends)), np.uint64, len(ends))


def fingerprint(hashes: np.ndarray) -> int:
    """Bit b is set if over half of the hashes have it, as an unsigned integer."""
    n = len(hashes)
    if not n:
        return 0
    ones = np.zeros(64, np.int64)
    for i in range(0, n, CHUNK):
        part = hashes[i : i + CHUNK].astype(">u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > n).tobytes(), "big")


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, k: int = 3) -> DataFrame:
    """(doc_id, fp): one signed 64-bit fingerprint for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [signed(fingerprint(shingle_hashes(t.as_py(), k))) for t in b.column(1)]
            yield pa.record_batch([b.column(0), pa.array(fps, pa.int64())], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, "doc_id long, fp long")


def block_lists(fp: Column) -> Column:
    """The six lists of a fingerprint: number of the pair of blocks, then the four bytes."""
    block = [F.shiftrightunsigned(fp, 48 - 16 * i).bitwiseAND(F.lit(0xFFFF)) for i in range(4)]
    pairs = [(i, j) for i in range(4) for j in range(i + 1, 4)]
    return F.array(*[F.lit(n << 32) + block[i] * F.lit(1 << 16) + block[j] for n, (i, j) in enumerate(pairs)])


def shared_bytes(a: Column, b: Column) -> Column:
    """Positional bytes that two fingerprints share."""
    x = a.bitwiseXOR(b)
    return reduce(lambda s, i: s + (F.shiftrightunsigned(x, 8 * i).bitwiseAND(F.lit(255)) == 0).cast("int"), range(8), F.lit(0))


def fingerprint_links(distinct: DataFrame, dense: int = DENSE) -> DataFrame:
    """(a, b): connects exactly those distinct fingerprints (column fp) that chains of two-bit steps connect."""
    listed = distinct.select("fp", F.explode(block_lists(F.col("fp"))).alias("key"))
    sized = listed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    met = durable(listed.join(sized, "key"))
    light = met.where(F.col("n") <= dense).select("key", "fp")
    pairs = light.alias("x").join(light.alias("y"), "key").where("x.fp < y.fp").select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b"))
    near = pairs.where(shared_bytes(F.col("a"), F.col("b")) >= 8 - BITS).where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= BITS)
    flips = F.array(F.lit(0).cast("long"), *[F.lit(signed(1 << i)) for i in range(64)])
    crowd = met.where(F.col("n") > dense).select("fp").distinct()
    stars = (
        crowd.select("fp", F.explode(F.transform(flips, lambda x: F.col("fp").bitwiseXOR(x))).alias("near"))
        .groupBy("near").agg(F.min("fp").alias("b"), F.collect_list("fp").alias("all"))
        .select(F.explode("all").alias("a"), "b").where("a <> b")
    )
    return near.unionByName(stars).distinct()


def fingerprint_components(docs: DataFrame, k: int = 3) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id for every row."""
    fps = durable(fingerprints(docs, k))
    heads = durable(fps.groupBy("fp").agg(F.min("doc_id").alias("head")))
    root = components(fingerprint_links(heads.select("fp")))
    placed = heads.join(root.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = placed.groupBy("root").agg(F.min("head").alias("component_id"))
    known = placed.join(least, "root").select("fp", "component_id")
    return fps.join(known, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


# -- word shingles and a Jaccard bound -------------------------------------------------------------------------------

POSITIONS = 56
GROUP = 4
HUBS = 4
PASSES = 2
#: Members, and shingles, on either side of a cell in which the members of a long list meet.
BLOCK, ITEMS = 2048, 4_000_000
#: Rows (some 60 bytes each) up to which a counted table of documents' names is broadcast.
BROADCAST_ROWS = 500_000
#: Standard errors by which a pair's tally may stay under its expectation.
SLACK = 4.0
_MIX = np.random.default_rng(SEED).integers(1, 1 << 32, (2, POSITIONS), dtype=np.uint64).astype(np.uint32)


def sketch(hashes: np.ndarray) -> bytes:
    """One byte for each position: a hash of the position's least shingle."""
    low = np.full(POSITIONS, 0xFFFFFFFF, np.uint32)
    folded = (hashes ^ (hashes >> np.uint64(32))).astype(np.uint32)
    for i in range(0, len(folded), 4096):
        x = folded[i : i + 4096, None] * (_MIX[0] | np.uint32(1)) + _MIX[1]
        low = np.minimum(low, (x ^ (x >> np.uint32(16))).min(0))
    return ((low * np.uint32(0x9E3779B1)) >> np.uint32(24)).astype(np.uint8).tobytes()


def keyed(docs: DataFrame) -> DataFrame:
    """The rows with what tells them apart: doc_id and a hash of the whole text (row_key)."""
    return docs.withColumn("row_key", F.xxhash64(text_of()))


def sketches(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, row_key, node (digest of the shingle set), words (the sketch), size (of the set) for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            nodes, rows, sizes = [], [], []
            for t in b.column(2):
                h = np.unique(shingle_hashes(t.as_py(), k))
                nodes.append(xxhash.xxh3_128_digest(h.tobytes()))
                rows.append(np.frombuffer(sketch(h), np.int64) if len(h) else None)
                sizes.append(len(h))
            yield pa.record_batch(
                [b.column(0), b.column(1), pa.array(nodes, pa.binary()), pa.array(rows, pa.list_(pa.int64())), pa.array(sizes, pa.int64())],
                ["doc_id", "row_key", "node", "words", "size"],
            )

    columns = keyed(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "row_key", text_of().alias("text"))
    return columns.mapInArrow(run, "doc_id long, row_key long, node binary, words array<long>, size long")


def shingle_sets(docs: DataFrame, k: int) -> DataFrame:
    """node and the sorted distinct shingle hashes of rows that carry node and text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [np.unique(shingle_hashes(t.as_py(), k)).view(np.int64) for t in b.column(1)]
            yield pa.record_batch([b.column(0), pa.array(sets, pa.list_(pa.int64()))], ["node", "items"])

    return docs.select("node", text_of().alias("text")).mapInArrow(run, "node binary, items array<long>")


def matching(docs: DataFrame, wanted: DataFrame, how: str = "inner") -> DataFrame:
    """Joins documents with rows (doc_id, row_key, ...) of a materialised table, which is broadcast while it has few rows,
    so that whole texts move only where it is large."""
    rows = wanted.withColumnsRenamed({"doc_id": "_d", "row_key": "_r"})
    rows = F.broadcast(rows) if wanted.count() <= BROADCAST_ROWS else rows
    return keyed(docs).join(rows, F.col("doc_id").cast("long").eqNullSafe(F.col("_d")) & (F.col("row_key") == F.col("_r")), how)


def tally(a: Column, b: Column) -> Column:
    """Positions at which two sketches, as words of eight bytes, have the same byte."""

    def unlike(i: int) -> Column:
        x = F.get(a, F.lit(i)).bitwiseXOR(F.get(b, F.lit(i)))
        for step, low in ((4, 0x0F), (2, 0x03), (1, 0x01)):
            x = x.bitwiseOR(F.shiftrightunsigned(x, step)).bitwiseAND(F.lit(int.from_bytes(bytes([low]) * 8, "big")))
        return F.bit_count(x)

    return reduce(lambda s, i: s - unlike(i), range(POSITIONS // 8), F.lit(POSITIONS))


def least_tally(bound: float) -> int:
    return int(POSITIONS * bound - SLACK * (POSITIONS * bound * (1 - bound)) ** 0.5)


def crossing_links(crowd: DataFrame, roots: DataFrame, sets_of, bound: float) -> DataFrame:
    """(a, b): links between members (key, node, words, size) of a list that lie in different components.

    Members of a list's largest component needn't meet each other.  All others meet the whole list, block by block: the
    lists are dealt out in cells of up to BLOCK members, or ITEMS shingles, on either side.  Members that share several
    lists meet in the first of them.
    """
    placed = durable(crowd.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")))
    total = F.struct(F.count("*").alias("n"), F.sum("size").alias("items"))
    mixed = (
        placed.groupBy("key", "root").agg(total.alias("t"))
        .groupBy("key").agg(F.max(F.struct("t.n", "root", "t.items")).alias("top"), F.sum("t.n").alias("n"), F.sum("t.items").alias("items"))
        .where("n > top.n")
    )
    parts = lambda n, items: F.ceil(F.greatest(n / BLOCK, items / ITEMS))
    dealt = placed.join(
        mixed.select("key", F.col("top.root").alias("top"), parts(F.col("n") - F.col("top.n"), F.col("items") - F.col("top.items")).alias("rows"), parts(F.col("n"), F.col("items")).alias("columns")),
        "key",
    )
    dealt = durable(dealt.withColumn("h", F.xxhash64("node")).withColumn("first", F.col("root") != F.col("top")))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    one = dealt.where("first").select("key", F.pmod("h", "rows").alias("i"), every("columns").alias("j"), F.lit(True).alias("asks"), "first", "node", "root", "words")
    other = dealt.select("key", every("rows").alias("i"), F.pmod("h", "columns").alias("j"), F.lit(False).alias("asks"), "first", "node", "root", "words")
    cells = one.unionByName(other).join(sets_of(dealt.select("node").distinct()), "node")

    def run(cell: pa.Table) -> pa.Table:
        node, root = cell["node"].to_pylist(), cell["root"].to_pylist()
        asks, first = np.array(cell["asks"].to_pylist()), np.array(cell["first"].to_pylist())
        words = np.array(cell["words"].to_pylist(), np.int64).reshape(len(node), -1).view(np.uint8)
        items = cell["items"].combine_chunks()
        ends = np.cumsum([0, *(len(x) for x in items)])
        known, ids = np.unique(items.flatten().to_numpy(zero_copy_only=False), return_inverse=True)
        flag, a, b = np.zeros(len(known), bool), [], []
        met, group = np.flatnonzero(~asks), cell["key"][0].as_py() >> 32
        for x in np.flatnonzero(asks):
            # two members that both ask meet once
            ask = [y for y in met if root[y] != root[x] and (not first[y] or node[x] < node[y])]
            if not ask:
                continue
            alike = words[ask] == words[x]
            earlier = alike.reshape(len(ask), -1, GROUP).all(2)[:, :group].any(1)
            ask = [y for y, n, seen in zip(ask, alike.sum(1), earlier) if n >= least_tally(bound) and not seen]
            mine = ids[ends[x] : ends[x + 1]]
            flag[mine] = True
            for y in ask:
                common = int(flag[ids[ends[y] : ends[y + 1]]].sum())
                if common >= bound * (len(mine) + ends[y + 1] - ends[y] - common) - 1e-9:
                    a.append(min(node[x], node[y]))
                    b.append(max(node[x], node[y]))
            flag[mine] = False
        return pa.table([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])

    return durable(cells.select("key", "i", "j", "asks", "first", "node", "root", "words", "items").groupBy("key", "i", "j").applyInArrow(run, "a binary, b binary"))


def similar_links(docs: DataFrame, sketched: DataFrame, k: int, bound: float) -> DataFrame:
    """(a, b): links that connect exactly those nodes which chains of pairs connect that share a list, have the tally
    and have a Jaccard similarity of ``bound`` or more.

    Short lists are paired wholly.  In a long list every member first meets up to HUBS hubs, those whose lists are
    longest, as an original's are among its copies, and tries the likeliest; members without a link go on in shorter
    lists with other hubs for PASSES passes.  That only saves work: afterwards all members of a long list meet that are not connected yet.
    Every accepted link is verified on whole sets.
    """
    nodes = durable(
        sketched.where("words is not null").groupBy("node")
        .agg(F.min(F.struct("doc_id", "row_key")).alias("head"), F.min("words").alias("words"), F.min("size").alias("size"))
    )
    half = lambda i: F.shiftrightunsigned(F.get("words", F.lit(i // 2)), 32 * (i % 2)).bitwiseAND(F.lit(0xFFFFFFFF))
    keys = F.array(*[F.lit(i << 32).bitwiseOR(half(i)) for i in range(POSITIONS // GROUP)])
    alike = F.least("size", "hub_size") >= F.lit(bound) * F.greatest("size", "hub_size") - 1e-9
    near = alike & (tally(F.col("words"), F.col("hub_words")) >= least_tally(bound))
    ends = [F.least("node", "hub").alias("a"), F.greatest("node", "hub").alias("b")]

    def sets_of(who: DataFrame) -> DataFrame:
        """The shingle sets of distinct nodes; only their texts are read into sets."""
        wanted = durable(who.join(nodes, "node").select("node", "head.*"))
        return durable(shingle_sets(matching(docs, wanted).select("node", "text"), k).dropDuplicates(["node"]))

    def verified(asked: DataFrame) -> DataFrame:
        """Those of the pairs (a, b) that whole shingle sets confirm."""
        sets = sets_of(asked.select(F.col("a").alias("node")).unionByName(asked.select(F.col("b").alias("node"))).distinct())
        both = asked.join(sets.toDF("a", "of_a"), "a").join(sets.toDF("b", "of_b"), "b")
        common = F.size(F.array_intersect("of_a", "of_b"))
        return durable(both.where(common >= F.lit(bound) * (F.size("of_a") + F.size("of_b") - common) - 1e-9).select("a", "b"))

    # lists hold names alone; sketches join only what shares a list
    members, crowd, found = nodes.select("node", F.explode(keys).alias("key")), None, None
    for _ in range(PASSES):
        sized = members.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
        met = durable(members.join(sized, "key"))
        if met.isEmpty():
            break
        own = nodes.join(met.select("node").distinct(), "node", "left_semi").select("node", "words", "size")
        met = durable(met.join(own, "node"))
        light, dense = met.where(F.col("n") <= 2 * HUBS), met.where(F.col("n") > 2 * HUBS)
        crowd = dense.drop("n") if crowd is None else crowd
        dense = durable(dense.join(dense.groupBy("node").agg(F.sum("n").alias("score")), "node"))
        hub = (
            dense.groupBy("key", F.pmod(F.xxhash64("node"), F.lit(HUBS)).alias("salt")).agg(F.max(F.struct("score", "node", "words", "size")).alias("hub"))
            .select("key", F.col("hub.score").alias("fame"), F.col("hub.node").alias("hub"), F.col("hub.words").alias("hub_words"), F.col("hub.size").alias("hub_size"))
        )
        rest = light.select("key", F.col("node").alias("hub"), F.col("words").alias("hub_words"), F.col("size").alias("hub_size"))
        few = light.join(rest, "key").where((F.col("node") < F.col("hub")) & near).select(*ends)
        # of its hubs a member tries one in a pass: sets are large
        shared = tally(F.col("words"), F.col("hub_words"))
        tried = (
            dense.join(hub, "key").where((F.col("node") != F.col("hub")) & near)
            .groupBy("node").agg(F.max(F.struct(shared >= F.lit(POSITIONS * bound), "fame", shared, "hub")).getField("hub").alias("hub")).select(*ends)
        )
        link = verified(durable(few.unionByName(tried).distinct()))
        found = link if found is None else found.unionByName(link)
        linked = link.select(F.col("a").alias("node")).unionByName(link.select(F.col("b").alias("node"))).distinct()
        members = durable(dense.join(linked, "node", "left_anti").select("node", "key"))
    if found is None:
        return docs.sparkSession.createDataFrame([], "a binary, b binary")
    return found.unionByName(crossing_links(crowd, components(found, few=FEW_EDGES), sets_of, bound)).distinct()


def near_groups(docs: DataFrame, k: int = 5, bound: float = 0.8) -> tuple[DataFrame, DataFrame]:
    """Per row (doc_id, row_key, node) and per linked node (node, root)."""
    sketched = durable(sketches(docs, k))
    return sketched.select("doc_id", "row_key", "node"), components(similar_links(docs, sketched, k, bound), few=FEW_EDGES)


def deduplicate(docs: DataFrame, k: int = 5, bound: float = 0.8) -> DataFrame:
    """One document of each group of near copies: the one with the smallest id; all columns as they came."""
    rows, roots = near_groups(docs, k, bound)
    best = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row_key")).alias("best")
    # copies of one shingle set first, so that a hot node is summed up where it lies
    node = rows.groupBy("node", "doc_id", "row_key").agg(F.count("*").alias("rows")).groupBy("node").agg(best)
    placed = node.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    kept = placed.groupBy("root").agg(F.min("best").alias("best")).select("best.doc_id", "best.row_key", F.lit(True).alias("stays"))
    # what goes is less than what stays: all other rows, and repeats of rows that stay
    every = rows.groupBy("doc_id", "row_key").agg(F.count("*").alias("rows"))
    same = lambda x, y: x.doc_id.eqNullSafe(y.doc_id) & (x.row_key == y.row_key)
    gone = durable(
        every.join(kept, same(every, kept), "left").where(kept["stays"].isNull() | (every["rows"] > 1)).select(every["doc_id"], every["row_key"], kept["stays"])
    )
    columns = docs.columns
    again = durable(gone.where("stays").drop("stays"))
    once = matching(docs, gone.drop("stays"), "left_anti").select(columns)
    return once.unionByName(matching(docs, again).dropDuplicates(["_d", "_r"]).select(columns))
