"""All queries of the engine itself."""

from segsieve.plans import eval_queries, stage_queries, surface_queries  # noqa: F401
from segsieve.plans.registry import ORACLE, QUERIES

__all__ = ["ORACLE", "QUERIES"]
