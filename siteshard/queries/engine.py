"""All queries of the engine."""

from siteshard.queries import compare, compiled, flow, live, more, own, surface  # noqa: F401
from siteshard.queries.base import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
