"""Registered queries and their oracles."""

from gridbfs.operators import relational_aggs, relational_joins, relational_scalar  # noqa: F401  (registers)
from gridbfs.plans import bfs_queries, experiments  # noqa: F401
from gridbfs.plans.registry import ORACLES, QUERIES
from gridbfs.streaming import event_graph  # noqa: F401

__all__ = ["ORACLES", "QUERIES"]
