"""Queries over the given tables, one per method, variant, baseline, measure and workload."""

from __future__ import annotations

from . import addressing, balancing, experiments, fields, operators, placement, scheduling, stored, tracking  # noqa: F401
from .fields import flagship
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "flagship"]
