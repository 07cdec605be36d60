"""All queries of the engine, gathered from their modules."""

from __future__ import annotations

from entity_engine.plans import blocks, matches, streams, surface  # noqa: F401  they register themselves
from entity_engine.plans.catalogue import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
