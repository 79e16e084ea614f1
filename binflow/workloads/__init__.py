"""Registered queries of the ranking engine."""

from . import ranking, relational, traffic  # noqa: F401
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
