"""How many regions a group gets."""

from __future__ import annotations

from math import ceil

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def region_count(bytes_resident: float, mem_bytes: float, slack: float = 0.3, most: int = 1 << 20) -> int:
    """Regions so that one fits memory with `slack` of it to spare, for unevenness."""
    if mem_bytes <= 0 or not 0 <= slack < 1:
        raise ValueError("memory must be positive and slack in [0, 1)")
    return min(most, max(1, ceil(bytes_resident / (mem_bytes * (1 - slack)))))


def resident_bytes(df: DataFrame, blow_up: float = 3.0) -> float:
    """Plain bytes of all columns times what objects in memory take beyond that; one aggregate."""
    size = sum((F.coalesce(F.octet_length(F.col(c).cast("string")), F.lit(0)) if t == "string" else F.lit(8)) for c, t in df.dtypes)
    return float(df.agg(F.sum(size)).first()[0] or 0) * blow_up


def two_levels(regions: int, files: int = 8192) -> tuple[int, int]:
    """(bucket files, regions drained one after the other inside a file) for numbers beyond one shuffle."""
    return (regions, 1) if regions <= files else (files, ceil(regions / files))
