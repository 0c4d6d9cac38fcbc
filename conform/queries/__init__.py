"""All queries of the library and the SQL of those that SQL can express."""

from . import experiments, methods, surroundings  # noqa: F401
from .base import ORACLE, QUERIES

__all__ = ["ORACLE", "QUERIES"]
