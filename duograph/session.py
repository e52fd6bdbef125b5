"""Session glue: what makes graphs and functions reachable from SQL, and plans readable."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from duograph.operators import udtf
from duograph.operators.delta import DeltaMatcher, MatcherState
from duograph.plans.query import QueryGraph
from duograph.sources import graphs


@dataclass(frozen=True)
class MatcherConfig:
    """A matcher's choices in one value."""

    pattern: str
    mode: str = "anchored"
    prune: str | bool = "dual"

    def matcher(self) -> DeltaMatcher:
        return DeltaMatcher(QueryGraph.parse(self.pattern), self.mode, self.prune)


def register(spark: SparkSession, sf_dir: str | None = None, n_labels: int = 24) -> list[str]:
    """Registers the table functions and, with a folder of tables, views NAME_vertices and NAME_edges of every graph."""
    udtf.register(spark)
    made = []
    for name in graphs.BUILDERS if sf_dir else ():
        g = graphs.build(spark, sf_dir, name, n_labels)
        for part in ("vertices", "edges"):
            getattr(g, part).createOrReplaceTempView(f"{name}_{part}")
            made.append(f"{name}_{part}")
    return made


def explain_step(matcher: DeltaMatcher, state: MatcherState, updates: DataFrame) -> str:
    """The plans, logical to physical, of a step's match changes."""
    return matcher.step(state, updates).delta._jdf.queryExecution().toString()
