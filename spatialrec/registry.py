"""Queries and oracle SQL of the recommendation engine."""

from __future__ import annotations

from .plans import methods, surround

FLAGSHIP = "combined_topk"
QUERIES: dict = methods.QUERIES | surround.QUERIES
ORACLES: dict[str, str] = methods.ORACLES | surround.ORACLES
