"""All registered queries of the engine."""

from . import samplers, surface, workloads  # noqa: F401  register
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
