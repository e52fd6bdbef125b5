"""Expressions over bit masks and support counters of query vertices; all inside generated code."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from duograph.plans.query import QueryGraph


def bit(mask: Column, q: int) -> Column:
    return F.shiftright(mask, q).bitwiseAND(F.lit(1))


def either(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), parts, F.lit(0).cast("long"))


def covers(mask: Column, need: int) -> Column:
    return mask.bitwiseAND(F.lit(need)) == F.lit(need)


def surviving(mask: Column, child: Column, parent: Column, q: QueryGraph, dual: bool = True) -> Column:
    """Bits whose every child, and in dual mode every parent, some neighbour can play."""
    keep = [
        F.when(covers(child, q.children[i]) & (covers(parent, q.parents[i]) if dual else F.lit(True)), F.lit(1 << i)).otherwise(F.lit(0))
        for i in range(q.n)
    ]
    return mask.bitwiseAND(either([k.cast("long") for k in keep]))


def supported(counts: Column, n: int) -> Column:
    """Mask of the positions with a positive count."""
    return either([F.when(F.get(counts, i) > 0, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i in range(n)])


def spread(mask: Column, table: list[int]) -> Column:
    """Union of table[q] over the bits of a mask."""
    return either([F.when(bit(mask, i) == 1, F.lit(t)).otherwise(F.lit(0)).cast("long") for i, t in enumerate(table)])


def label_mask(label: Column, q: QueryGraph) -> Column:
    """Query vertices that carry a label; zero for none."""
    found = F.lit(0).cast("long")
    for x, m in q.label_masks.items():
        found = F.when(label == x, F.lit(m).cast("long")).otherwise(found)
    return found
