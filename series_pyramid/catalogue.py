"""Imports every module that registers queries."""

from __future__ import annotations

from .queries import costs, methods, prep, relational, streams, tree, views  # noqa: F401
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
