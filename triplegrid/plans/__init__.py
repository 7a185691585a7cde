"""Plans built from operators: rules, queries over patterns, workloads."""

from . import reasoning, retrieval, services, surface
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "reasoning", "retrieval", "services", "surface"]
