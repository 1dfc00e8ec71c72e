"""All queries by name, and the SQL that gives the same rows."""

from __future__ import annotations

from . import learning, mining, relational, variants  # noqa: F401
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
