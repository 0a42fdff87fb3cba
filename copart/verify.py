"""Whether two ways to run the same operations give the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame


def differences(a: DataFrame, b: DataFrame) -> int:
    """Rows, with repeats, that only one side has."""
    b = b.select(*a.columns)
    return a.exceptAll(b).union(b.exceptAll(a)).count()


def same(a: DataFrame, b: DataFrame) -> bool:
    return differences(a, b) == 0
