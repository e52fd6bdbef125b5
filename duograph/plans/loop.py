"""Loops over DataFrames: one owner of checkpoints, counters and guards."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: the context's checkpoint folder, or the one that spark.checkpoint.dir names;
    a folder of our own only where there is neither and the master is local."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir names no folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="duograph-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialises in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def cut_counting(df: DataFrame, busy: Column) -> tuple[DataFrame, int, int]:
    """Materialises and, in the same job, counts the rows for which ``busy`` holds, and all rows."""
    seen = Observation()
    done = cut(df.observe(seen, F.count_if(busy).alias("busy"), F.count(F.lit(1)).alias("rows")))
    found = seen.get
    return done, found["busy"], found["rows"]


def until_quiet(state: DataFrame, step: Callable[[DataFrame], DataFrame], busy: Column, per_row: int) -> tuple[DataFrame, int]:
    """Applies ``step`` until no row is ``busy``; the last state and the number of steps.

    A row can be busy ``per_row`` times at most, which bounds the steps: a loop that does not settle is an error, not a
    hang.  Every step is one job.
    """
    steps = 0
    state, left, rows = cut_counting(state, busy)
    while left:
        if steps > per_row * rows + 2:
            raise RuntimeError(f"not quiet after {steps} supersteps")
        state, left, _ = cut_counting(step(state), busy)
        steps += 1
    return state, steps
