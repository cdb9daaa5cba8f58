"""All queries of the library, by name, with their oracles."""

from framewise.plans import frames, live, relational, retrieval, scenes  # noqa: F401  they register themselves
from framewise.plans.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
