"""Queries of the discovery engine by name, with the SQL that checks them."""

from __future__ import annotations

from lakegram.queries import baseline, core, maintenance, surface, system  # noqa: F401  (they fill the register)
from lakegram.queries.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
