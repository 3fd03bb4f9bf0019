"""All queries of the engine and their oracles."""

from quadindex.plans import query_workloads, stream_workloads  # noqa: F401  they register themselves
from quadindex.plans.workloads import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
