"""Query ids with their Spark form and, where there is one, the SQL they must agree with."""

from . import generic, graphs, inference, matrices, methods, platforms, reach, regressions, resampling, texts  # noqa: F401
from .base import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
