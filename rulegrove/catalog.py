"""All queries of the library, and their SQL."""

from __future__ import annotations

from rulegrove.queries import generation, pipeline, relational, rules, scale, streams, synonyms, systems, upkeep, workloads  # noqa: F401  each module registers its queries
from rulegrove.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
