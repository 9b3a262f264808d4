"""Registry of the queries over the library's own methods."""

from . import companions, methods, studies  # noqa: F401
from .base import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
