"""The SQL of every query that has one."""

from __future__ import annotations

from catalog import queries  # noqa: F401  it registers
from catalog.base import ORACLES

__all__ = ["ORACLES"]
