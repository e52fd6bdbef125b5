"""Graph utilities: degrees, cycles, levels, components, profiles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.operators.ball import undirected, waves
from duograph.plans.loop import cut, cut_counting


def degrees(edges: DataFrame) -> DataFrame:
    """vid, out_degree, in_degree."""
    ends = edges.select(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(
        edges.select(F.col("dst").alias("vid"), F.lit(0).alias("o"), F.lit(1).alias("i"))
    )
    return ends.groupBy("vid").agg(F.sum("o").cast("long").alias("out_degree"), F.sum("i").cast("long").alias("in_degree"))


def symmetrise(edges: DataFrame) -> DataFrame:
    """Both arcs of every edge."""
    return undirected(edges).select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()


def induced_subgraph(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    v = vertices.select("vid")
    return edges.join(v.withColumnRenamed("vid", "src"), "src", "left_semi").join(v.withColumnRenamed("vid", "dst"), "dst", "left_semi").select(edges.columns)


def two_cycles(edges: DataFrame) -> DataFrame:
    """a, b with a < b and arcs both ways: one grouped count, no self-join."""
    e = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), (F.col("src") < F.col("dst")).alias("up")).distinct()
    return e.groupBy("a", "b").agg(F.count("*").alias("n")).where("n = 2").select("a", "b")


def triangles(edges: DataFrame) -> DataFrame:
    """Undirected triangles a < b < c.  Arcs point from the smaller degree, which bounds the pairs at a hub."""
    e = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a <> b").distinct()
    deg = undirected(e.toDF("src", "dst")).groupBy(F.col("a").alias("v")).agg(F.count("*").alias("n"))
    ranked = e.join(deg.toDF("a", "na"), "a").join(deg.toDF("b", "nb"), "b")
    up = (F.col("na") < F.col("nb")) | ((F.col("na") == F.col("nb")) & (F.col("a") < F.col("b")))
    arcs = ranked.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("x"), F.when(up, F.col("b")).otherwise(F.col("a")).alias("y"))
    wedge = arcs.toDF("x", "y").join(arcs.toDF("x", "z"), "x").where("y < z")
    closed = wedge.join(e.toDF("y", "z"), ["y", "z"], "left_semi")
    three = F.array_sort(F.array("x", "y", "z"))
    return closed.select(three[0].alias("a"), three[1].alias("b"), three[2].alias("c"))


def k_hop(edges: DataFrame, starts: DataFrame, k: int) -> DataFrame:
    """root, vid, depth within k undirected steps of starts(vid)."""
    own = starts.select(F.col("vid").alias("root"), F.lit(0).alias("side"), "vid")
    return waves(edges, own, k).select("root", "vid", "depth")


def bfs_levels(edges: DataFrame, start: int, directed: bool = True) -> DataFrame:
    """vid, depth of everything reachable from a vertex; the loop ends with an empty wave."""
    arcs = edges.select(F.col("src").alias("a"), F.col("dst").alias("b")) if directed else undirected(edges)
    front = cut(edges.sparkSession.createDataFrame([(start, 0)], "vid long, depth int"))
    seen, depth, left = front, 0, 1
    while left:
        depth += 1
        step = front.join(arcs, F.col("vid") == F.col("a")).select(F.col("b").alias("vid")).distinct().join(seen, "vid", "left_anti")
        front, left, _ = cut_counting(step.withColumn("depth", F.lit(depth)), F.lit(True))
        seen = cut(seen.unionByName(front)) if left else seen
    return seen


def weak_components(edges: DataFrame) -> DataFrame:
    """vid, component (smallest id reachable without direction): neighbours' minima until nothing changes, with a jump
    to the component's own minimum in each round."""
    near = undirected(edges).distinct()
    label = cut(near.select(F.col("a").alias("vid")).distinct().withColumn("component", F.col("vid")))
    left = 1
    while left:
        heard = near.join(label.toDF("b", "c"), "b").groupBy(F.col("a").alias("vid")).agg(F.min("c").alias("c"))
        low = label.join(heard, "vid").select("vid", "component", F.least("component", "c").alias("low"))
        jump = low.join(label.toDF("low", "root"), "low").select("vid", "component", F.least("low", "root").alias("new"))
        done, left, _ = cut_counting(jump, F.col("new") < F.col("component"))
        label = done.select("vid", F.col("new").alias("component"))
    return label


def double_sweep_diameter(edges: DataFrame, start: int) -> int:
    """Lower bound: the farthest vertex from the farthest vertex."""
    far = bfs_levels(edges, start, directed=False).orderBy(F.col("depth").desc(), "vid").first()["vid"]
    return bfs_levels(edges, far, directed=False).agg(F.max("depth")).first()[0]


def effective_diameter(edges: DataFrame, roots: DataFrame, share: float = 0.9, most: int = 40) -> int:
    """Smallest distance within which ``share`` of the reachable pairs of sampled roots lie."""
    depth = k_hop(edges, roots, most).where("depth > 0").groupBy("depth").count().orderBy("depth").collect()
    total, run = sum(r["count"] for r in depth), 0
    for r in depth:
        run += r["count"]
        if run >= share * total:
            return r["depth"]
    return 0


def profile(edges: DataFrame) -> DataFrame:
    """vertices, edges, degree percentiles and maximum."""
    d = degrees(edges).select((F.col("out_degree") + F.col("in_degree")).alias("degree"))
    return d.agg(
        F.count("*").alias("vertices"), (F.sum("degree") / 2).cast("long").alias("edges"),
        F.expr("percentile_disc(0.5) within group (order by degree)").alias("p50"), F.max("degree").alias("max_degree"),
    )


def four_cycles(edges: DataFrame) -> DataFrame:
    """n: directed cycles over four vertices.  Two-step paths are counted by their ends, so only their counts are joined;
    walks that return through the same middle vertex are taken off."""
    e = edges.select("src", "dst").where("src <> dst").distinct()
    back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    both = e.join(back.withColumn("mutual", F.lit(1)), ["src", "dst"], "left").na.fill(0, ["mutual"])
    x, y = both.toDF("a", "m", "first"), both.toDF("m", "c", "second")
    paths = cut(x.join(y, "m").where("a <> c").groupBy("a", "c").agg(F.count("*").alias("n"), F.sum(F.col("first") * F.col("second")).alias("same")))
    closed = paths.join(paths.select(F.col("c").alias("a"), F.col("a").alias("c"), F.col("n").alias("home")), ["a", "c"])
    return closed.agg(F.coalesce(F.sum(F.col("n") * F.col("home") - F.col("same")) / 4, F.lit(0)).cast("long").alias("n"))
