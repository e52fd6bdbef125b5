"""Edges and updates from files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def oriented(edges: DataFrame, orient: str = "as_given") -> DataFrame:
    """``symmetric`` turns every line of an undirected file into two arcs."""
    e = edges.where("src is not null and dst is not null and src <> dst")
    if orient == "symmetric":
        e = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    elif orient != "as_given":
        raise ValueError(orient)
    return e.distinct()


def edge_list(spark: SparkSession, path: str, orient: str = "as_given", comment: str = "#") -> DataFrame:
    """src, dst from text lines of two ids apart by white space or a comma; comment lines are passed over."""
    parts = F.split(F.trim("value"), r"[\s,]+")
    rows = spark.read.text(path).where(~F.col("value").startswith(comment) & (F.length(F.trim("value")) > 0))
    return oriented(rows.select(F.get(parts, 0).try_cast("long").alias("src"), F.get(parts, 1).try_cast("long").alias("dst")), orient)


def arc_lines(spark: SparkSession, path: str) -> DataFrame:
    """src, dst from road files whose arcs are lines ``a src dst weight``."""
    parts = F.split("value", r"\s+")
    rows = spark.read.text(path).where(F.col("value").startswith("a "))
    return oriented(rows.select(F.get(parts, 1).try_cast("long").alias("src"), F.get(parts, 2).try_cast("long").alias("dst")))


def update_json(spark: SparkSession, path: str) -> DataFrame:
    """Updates from JSON lines with a fixed schema."""
    return spark.read.schema("seq long, ts timestamp_ntz, op string, src long, dst long").json(path)
