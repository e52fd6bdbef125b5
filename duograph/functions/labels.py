"""Labels and ids that Spark and SQL compute alike."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Multiplier of the label function; a fixed odd constant.
MIX = 2654435761


def hash_label(vid: Column, n_labels: int) -> Column:
    """Pseudo-random label of an integer id below 2^31."""
    mixed = (vid.cast("long") * F.lit(MIX)).bitwiseAND(F.lit(0xFFFFFFFF))
    return (F.shiftright(mixed, 16) % n_labels).cast("int")


def hash_label_sql(vid: str, n_labels: int) -> str:
    return f"(((({vid}) * {MIX}) % 4294967296) // 65536 % {n_labels})::int"


def string_id(s: Column) -> Column:
    """Sixty-bit id of a string."""
    return F.conv(F.substring(F.md5(s), 1, 15), 16, 10).cast("long")


def string_id_sql(s: str) -> str:
    return f"('0x' || substring(md5({s}), 1, 15))::bigint"


def label_dictionary(values: DataFrame, column: str) -> DataFrame:
    """label_value, label: dense codes of the distinct values, by value.  A label pool is small by nature."""
    distinct = values.select(F.col(column).cast("string").alias("label_value")).where(F.col(column).isNotNull()).distinct()
    return distinct.select("label_value", (F.row_number().over(Window.orderBy("label_value")) - 1).cast("int").alias("label"))
