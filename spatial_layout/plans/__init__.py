"""Registered queries of the layout engine and their SQL twins."""

from . import reading, relational, workloads, writing  # noqa: F401
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
