"""The cost model and the registered queries with their DuckDB twins."""

from centroid_engine.plans import relational, streams, workloads  # noqa: F401  (they register)
from centroid_engine.plans.registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
