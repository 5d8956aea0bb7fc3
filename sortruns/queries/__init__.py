"""All queries of the engine, and SQL for those that SQL can express."""

from .base import ORACLES, QUERIES
from . import engine, relational, replays, streams, studies  # noqa: F401  these register their queries
from .engine import flagship

__all__ = ["ORACLES", "QUERIES", "flagship"]
