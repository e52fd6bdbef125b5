"""Mixing sources to target weights by pivotal dependent rounding.

Sources get weights by rank and share a budget of words; a target is capped at a multiple of its source's size and the
excess is shared again.  Every document of a source has the same expected number of copies x = target / source size.
Its whole part is taken outright; the fractions are rounded dependently: two documents exchange mass, in words, until
one of them is integral, in a random direction that keeps both expectations.  Buckets of documents reduce in parallel to
one fractional document each, and these residuals reduce again in a tree of fan-in ``FAN``.  What is left at a source's
root, one document, is taken in part, so that a source meets its target to the word.

All draws are hashes of the documents' ids, so reruns agree.  A null source is a source of its own, ranked last; null and
empty texts have size 0 and are never taken; null ids and repeated rows are rounded like any other row.
"""

from __future__ import annotations

import math

import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import durable, n_words_of, text_of

#: Fixed values of the contract: weights by rank of the source, the budget as a multiple of all sizes, the cap.
WEIGHTS = (5, 2, 1)
BUDGET = 1.5
CAP = 2.0
#: Sources are a catalogue, not data; more than this many are refused rather than collected.
MAX_SOURCES = 1_000_000
BUCKET = 4096
FAN = 256
SEED = 17


def targets(sizes: list[tuple[str | None, int]]) -> list[tuple[str | None, int, float]]:
    """(source, size, target), by code point with null last: the budget by weight under the caps."""
    ranked = sorted(sizes, key=lambda x: (x[0] is None, x[0] or ""))
    weight = [WEIGHTS[i % len(WEIGHTS)] for i in range(len(ranked))]
    cap = [CAP * n for _, n in ranked]
    open_, left, out = set(range(len(ranked))), BUDGET * sum(n for _, n in ranked), [0.0] * len(ranked)
    while open_:
        share = left / sum(weight[i] for i in open_)
        full = [i for i in sorted(open_) if weight[i] * share >= cap[i]]
        if not full:
            for i in open_:
                out[i] = weight[i] * share
            break
        for i in full:
            out[i] = cap[i]
            left -= cap[i]
            open_.discard(i)
    return [(s, n, t) for (s, n), t in zip(ranked, out)]


def draw(*parts: object) -> float:
    """Uniform in [0, 1) from what identifies the exchange."""
    return xxhash.xxh64_intdigest(repr(parts), SEED) / 2.0**64


def pivot(items: list[tuple[object, int, float]]) -> tuple[list[int], tuple[int, float] | None]:
    """Rounds (key, size, fraction) in their order: 0 or 1 for each, and the residual (place, fraction) if one is left.

    Keeps the sum of size times fraction and every expectation."""
    done, held = [0] * len(items), None
    for j, (key, size, p) in enumerate(items):
        if size <= 0 or p <= 1e-12:
            continue
        if p >= 1 - 1e-12:
            done[j] = 1
            continue
        if held is None:
            held = (j, p)
            continue
        i, q = held
        a, b = items[i][1], size
        up, down = min((1 - q) * a, p * b), min(q * a, (1 - p) * b)
        shift = up if draw(items[i][0], key) * (up + down) < down else -down
        q, p = q + shift / a, p - shift / b
        held = None
        for k, x in ((i, q), (j, p)):
            if x >= 1 - 1e-9:
                done[k] = 1
            elif x > 1e-9:
                held = (k, x)
    return done, held


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, row_key, source, size for every row, without the text."""
    text = text_of()
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("row_key"),
        F.col("source").cast("string").alias("source"), n_words_of(text).alias("size"),
    )


def decide(docs: DataFrame) -> DataFrame:
    """doc_id, row_key, size, source_size, target, copies (whole ones), part (of one more) for every row."""
    spark = docs.sparkSession
    rows = durable(sized(docs))
    totals = rows.groupBy("source").agg(F.sum("size").alias("size"), F.count("*").alias("rows")).limit(MAX_SOURCES + 1).collect()
    if len(totals) > MAX_SOURCES:
        raise ValueError(f"over {MAX_SOURCES} sources")
    count = {r["source"]: r["rows"] for r in totals}
    plan = [
        (i, s, n, float(t), t / n if n else 0.0, max(1, math.ceil(count[s] / BUCKET)))
        for i, (s, n, t) in enumerate(targets([(r["source"], r["size"]) for r in totals]))
    ]
    plans = spark.createDataFrame(plan, "sid int, src string, source_size long, target double, rate double, buckets long")
    bucketed = rows.join(plans, F.col("source").eqNullSafe(F.col("src"))).withColumn(
        "bucket", F.pmod(F.xxhash64("doc_id", "row_key"), F.col("buckets"))
    )
    shape = "doc_id long, row_key long, size long, source_size long, target double, sid int, bucket long, copies long, part double"

    def reduce_rows(x: pd.DataFrame) -> pd.DataFrame:
        x = x.sort_values(["row_key", "doc_id", "size"], kind="stable", na_position="last")
        whole = math.floor(x["rate"].iloc[0] + 1e-12)
        rest = max(0.0, x["rate"].iloc[0] - whole)
        keys = zip(x["doc_id"].astype(object).where(x["doc_id"].notna(), None), x["row_key"])
        done, held = pivot([(k, n, rest) for k, n in zip(keys, x["size"])])
        x["copies"] = [whole + d for d in done]
        x["part"] = 0.0
        if held:
            x.iloc[held[0], x.columns.get_loc("part")] = held[1]
        return x[["doc_id", "row_key", "size", "source_size", "target", "sid", "bucket", "copies", "part"]]

    first = durable(bucketed.groupBy("sid", "bucket").applyInPandas(reduce_rows, shape))
    # the tree: (sid, bucket) names the document that a bucket leaves, at names its place on the level
    level = first.where("part > 0").select("sid", "bucket", F.col("bucket").alias("at"), "size", "part")
    most, settled = max([p[5] for p in plan], default=1), None

    def reduce_residuals(x: pd.DataFrame) -> pd.DataFrame:
        x = x.sort_values("bucket")
        done, held = pivot([((int(s), int(b)), n, p) for s, b, n, p in zip(x["sid"], x["bucket"], x["size"], x["part"])])
        x["copies"], x["part"] = done, 0.0
        if held:
            x.iloc[held[0], x.columns.get_loc("part")] = held[1]
        return x[["sid", "bucket", "at", "size", "copies", "part"]]

    while most > 1:
        most = math.ceil(most / FAN)
        met = level.withColumn("at", F.expr(f"at div {FAN}")).groupBy("sid", "at")
        out = durable(met.applyInPandas(reduce_residuals, "sid int, bucket long, at long, size long, copies long, part double"))
        final = (out if most == 1 else out.where("part = 0")).select("sid", "bucket", F.col("copies").alias("more"), F.col("part").alias("rest"))
        settled = final if settled is None else settled.unionByName(final)
        level = out.where("part > 0").select("sid", "bucket", "at", "size", "part")
    if settled is None:
        return first.drop("sid", "bucket")
    risen = first.where("part > 0").join(settled, ["sid", "bucket"]).withColumn("copies", F.col("copies") + F.col("more")).withColumn("part", F.col("rest"))
    return first.where("part = 0").unionByName(risen.select(first.columns)).drop("sid", "bucket")


def taken_words() -> Column:
    return F.col("copies") * F.col("size") + F.round(F.col("part") * F.col("size")).cast("long")


def mix_report(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target, taken, copies for every row."""
    return decide(docs).select("doc_id", "size", "source_size", "target", taken_words().alias("taken"), "copies")


def mix(docs: DataFrame) -> DataFrame:
    """The mix itself: every document as often as it is taken, a partly taken one cut after so many words; all columns
    as they came."""
    columns = docs.columns
    plan = (
        decide(docs).withColumn("words", F.round(F.col("part") * F.col("size")).cast("int"))
        .groupBy("doc_id", "row_key").agg(F.count("*").alias("_n"), F.sum("copies").cast("int").alias("_c"), F.collect_list("words").alias("_w"))
        .select(F.col("doc_id").alias("_d"), F.col("row_key").alias("_r"), "_n", "_c", F.filter("_w", lambda w: w > 0).alias("_w"))
        .where((F.col("_c") > 0) | (F.size("_w") > 0))
    )
    met = docs.withColumn("_k", F.xxhash64(text_of())).join(
        plan, F.col("doc_id").cast("long").eqNullSafe(F.col("_d")) & (F.col("_k") == F.col("_r"))
    )
    one = met.where("_n = 1").unionByName(met.where("_n > 1").dropDuplicates(["_d", "_r"]))
    whole = F.array_repeat(F.lit(-1), F.col("_c"))
    words = F.filter(F.split(text_of(), r"[\x20\x09-\x0D]+"), lambda w: w != "")
    cut = F.when(F.col("_t") < 0, F.col("text")).otherwise(F.array_join(F.slice(words, 1, F.greatest("_t", F.lit(0))), " "))
    return one.withColumn("_t", F.explode(F.concat(whole, F.col("_w")))).withColumn("text", cut).select(columns)
