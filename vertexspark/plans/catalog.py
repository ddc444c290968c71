"""All queries of the engine."""

from __future__ import annotations

from vertexspark.plans import experiment_queries, graph_queries, relational_queries, surface_queries  # noqa: F401
from vertexspark.plans.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
