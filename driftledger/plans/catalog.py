"""All queries of the core and their SQL."""

from __future__ import annotations

from driftledger.plans import core, exhibits, relational, streams  # noqa: F401  they register their queries
from driftledger.plans.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
