"""Data graphs built from the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from duograph.functions.labels import hash_label, string_id
from duograph.model import GraphSnapshot


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _clean(edges: DataFrame) -> DataFrame:
    return edges.where("src is not null and dst is not null and src <> dst").distinct()


def succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An event points at the next event of its user and at the next of its type: sparse, long paths."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    nxt = lambda key: F.lead("event_id").over(Window.partitionBy(key).orderBy("ts", "event_id"))
    by_user = e.select(F.col("event_id").alias("src"), nxt("user_id").alias("dst"))
    by_type = e.select(F.col("event_id").alias("src"), nxt("event_type").alias("dst"))
    return _clean(by_user.unionByName(by_type))


def handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user points at the user of the next event in time: dense, everything within two steps.

    The successor in global order comes from days: within a day by a window, across days by the day's first event, so
    no window runs over the whole table in one task.
    """
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", F.to_date("ts").alias("day"))
    order = F.struct("ts", "event_id")
    inner = e.select("day", F.col("user_id").alias("src"), F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id")).alias("dst"))
    days = e.groupBy("day").agg(F.min_by("user_id", order).alias("first"), F.max_by("user_id", order).alias("last"))
    chain = days.select(F.col("last").alias("src"), F.lead("first").over(Window.orderBy("day")).alias("dst"))
    return _clean(inner.select("src", "dst").unionByName(chain))


def handoff_stream(spark: SparkSession, sf_dir: str, cuts: int) -> DataFrame:
    """src, dst, k: the handoffs in the order of time, in ``cuts`` parts of like size.

    Places in the order come from days, as the successors do: a day's first place is a running sum over days."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", F.to_date("ts").alias("day"))
    own = Window.partitionBy("day").orderBy("ts", "event_id")
    order = F.struct("ts", "event_id")
    days = e.groupBy("day").agg(F.count("*").alias("n"), F.min_by("user_id", order).alias("first"))
    by_day = Window.orderBy("day")
    days = days.select(
        "day", (F.sum("n").over(by_day) - F.col("n")).alias("before"), F.lead("first").over(by_day).alias("next"),
        F.sum("n").over(Window.partitionBy(F.lit(0))).alias("all"),
    )
    inner = e.select("day", F.col("user_id").alias("src"), F.lead("user_id").over(own).alias("dst"), (F.row_number().over(own) - 1).alias("i"))
    met = inner.join(days, "day").select("src", F.coalesce("dst", "next").alias("dst"), F.floor((F.col("before") + F.col("i")) * cuts / F.col("all")).alias("k"))
    return met.where("dst is not null and src <> dst").distinct()


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers point at their suppliers, and suppliers back where goods were returned: hubs and two-cycles."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    x = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_returnflag")
    both = o.join(x, F.col("o_orderkey") == F.col("l_orderkey")).select(
        (2 * F.col("o_custkey")).alias("c"), (2 * F.col("l_suppkey") + 1).alias("s"), "l_returnflag"
    )
    there = both.select(F.col("c").alias("src"), F.col("s").alias("dst"))
    back = both.where("l_returnflag = 'R'").select(F.col("s").alias("src"), F.col("c").alias("dst"))
    return _clean(there.unionByName(back))


def bigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A word points at the word after it, over English texts: power-law degrees."""
    texts = table(spark, sf_dir, "documents").where("lang = 'en'").select("text")
    # a file of few row groups is read by few tasks; the words are cut by all
    d = texts.repartition(max(spark.sparkContext.defaultParallelism, texts.rdd.getNumPartitions()))
    d = d.select(F.regexp_extract_all("text", F.lit("[A-Za-z]+"), F.lit(0)).alias("w"))
    pairs = d.where(F.size("w") > 1).select(F.explode(F.arrays_zip(F.slice("w", 1, F.size("w") - 1).alias("a"), F.slice("w", 2, F.size("w") - 1).alias("b"))).alias("p"))
    words = pairs.select(F.col("p.a").alias("a"), F.col("p.b").alias("b")).distinct()
    return _clean(words.select(string_id(F.col("a")).alias("src"), string_id(F.col("b")).alias("dst")))


def supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer -> order -> part -> supplier -> customer (returns): typed graph with directed four-cycles."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    x = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag")
    c, s = 4 * F.col("o_custkey"), 4 * F.col("l_suppkey") + 3
    own = o.select(c.alias("src"), (4 * F.col("o_orderkey") + 1).alias("dst"))
    part = x.select((4 * F.col("l_orderkey") + 1).alias("src"), (4 * F.col("l_partkey") + 2).alias("dst"))
    made = x.select((4 * F.col("l_partkey") + 2).alias("src"), s.alias("dst"))
    back = x.where("l_returnflag = 'R'").join(o, F.col("o_orderkey") == F.col("l_orderkey")).select(s.alias("src"), c.alias("dst"))
    return _clean(own.unionByName(part).unionByName(made).unionByName(back))


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "succession": succession, "handoff": handoff, "trade": trade, "bigram": bigram, "supply": supply,
}


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("vid")).unionByName(edges.select(F.col("dst").alias("vid"))).distinct()


def label_of(name: str, n_labels: int):
    return (lambda v: (v % n_labels).cast("int")) if name == "bigram" else (lambda v: hash_label(v, n_labels))


def labelled(name: str, edges: DataFrame, n_labels: int) -> GraphSnapshot:
    """Labels are a function of the id, so no join attaches them."""
    f = label_of(name, n_labels)
    e = edges.select("src", "dst", f(F.col("src")).alias("src_label"), f(F.col("dst")).alias("dst_label"))
    return GraphSnapshot(vertices_of(edges).select("vid", f(F.col("vid")).alias("label")), e)


def build(spark: SparkSession, sf_dir: str, name: str, n_labels: int = 24) -> GraphSnapshot:
    return labelled(name, BUILDERS[name](spark, sf_dir), n_labels)


# -- the same in SQL, for oracles -------------------------------------------------------------------------------------

_CLEAN = "select distinct src, dst from ({}) where src is not null and dst is not null and src <> dst"
SQL = {
    "succession": _CLEAN.format(
        "select event_id src, lead(event_id) over (partition by user_id order by ts, event_id) dst from events union all "
        "select event_id, lead(event_id) over (partition by event_type order by ts, event_id) from events"
    ),
    "handoff": _CLEAN.format("select user_id src, lead(user_id) over (order by ts, event_id) dst from events"),
    "trade": _CLEAN.format(
        "select 2 * o_custkey src, 2 * l_suppkey + 1 dst from orders join lineitem on o_orderkey = l_orderkey union all "
        "select 2 * l_suppkey + 1, 2 * o_custkey from orders join lineitem on o_orderkey = l_orderkey where l_returnflag = 'R'"
    ),
    "bigram": _CLEAN.format(
        "select ('0x' || substring(md5(w[i]), 1, 15))::bigint src, ('0x' || substring(md5(w[i + 1]), 1, 15))::bigint dst from "
        "(select w, unnest(range(1, len(w))) i from (select regexp_extract_all(text, '[A-Za-z]+') w from documents where lang = 'en'))"
    ),
    "supply": _CLEAN.format(
        "select 4 * o_custkey src, 4 * o_orderkey + 1 dst from orders union all select 4 * l_orderkey + 1, 4 * l_partkey + 2 from lineitem "
        "union all select 4 * l_partkey + 2, 4 * l_suppkey + 3 from lineitem union all select 4 * l_suppkey + 3, 4 * o_custkey "
        "from orders join lineitem on o_orderkey = l_orderkey where l_returnflag = 'R'"
    ),
}
