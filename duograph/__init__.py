"""Incremental exact subgraph matching on Spark."""
