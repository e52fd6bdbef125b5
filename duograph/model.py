"""What the operators pass round: a snapshot of the data graph and the pruner's state."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class GraphSnapshot:
    """vertices(vid, label) and edges(src, dst, src_label, dst_label); edges are distinct and carry their ends' labels,
    which never change, so no hot loop joins vertices."""

    vertices: DataFrame
    edges: DataFrame
    version: int = 0

    @staticmethod
    def of(vertices: DataFrame, edges: DataFrame, version: int = 0) -> GraphSnapshot:
        """Attaches labels to (src, dst) edges; an end without a vertex has a null label and matches nothing."""
        v = vertices.select("vid", F.col("label").cast("int").alias("label"))
        e = edges.select("src", "dst").distinct()
        for end in ("src", "dst"):
            e = e.join(v.select(F.col("vid").alias(end), F.col("label").alias(f"{end}_label")), end, "left")
        return GraphSnapshot(v, e.select("src", "dst", "src_label", "dst_label"), version)


@dataclass(frozen=True)
class PrunerState:
    """vertex_state(vid, label, cand_mask, match_mask, child_support, parent_support) over label candidates: bit q of a
    mask stands for query vertex q; supports count, for each q, neighbours that hold bit q."""

    vertices: DataFrame
    supersteps: int = 0


@dataclass(frozen=True)
class LateState:
    """A PrunerState whose vertices are worked out when first asked for: ``work`` gives them materialised."""

    work: Callable[[], DataFrame]
    supersteps: int = 0

    @cached_property
    def vertices(self) -> DataFrame:
        return self.work()


STATE_COLUMNS = ("vid", "label", "cand_mask", "match_mask", "child_support", "parent_support")
