"""The query registry: every method, baseline, measure and workload on the given tables, with SQL where it exists."""

from netquantiles.queries import core, network, relational, streams  # noqa: F401
from netquantiles.queries.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
