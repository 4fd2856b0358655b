"""All workloads of the engine, with their SQL twins."""

from __future__ import annotations

from tilecube.registry import ORACLES, QUERIES
from tilecube.workloads import archive, pictures, queries, relational

__all__ = ["ORACLES", "QUERIES", "archive", "pictures", "queries", "relational"]
