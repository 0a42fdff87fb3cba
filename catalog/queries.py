"""All queries by name."""

from __future__ import annotations

from catalog import measures, methods, surface  # noqa: F401  they register
from catalog.base import QUERIES

__all__ = ["QUERIES"]
