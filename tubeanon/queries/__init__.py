"""All queries of the method, its baselines, measures and workloads, by name."""

from . import core, costs, experiments, others, streams, surround, whole  # noqa: F401
from .registry import FIXTURE_SQL, FIXTURES, ORACLE_SQL, QUERIES

__all__ = ["FIXTURES", "FIXTURE_SQL", "ORACLE_SQL", "QUERIES"]
