"""All registered queries and their oracles."""

from . import core, experiments, models, relational, streams, variants  # noqa: F401
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
