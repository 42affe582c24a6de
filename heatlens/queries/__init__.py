"""Queries by name, and their SQL."""

from . import buildings, surroundings  # noqa: F401  they add to the same tables
from .season import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
