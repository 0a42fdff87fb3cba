"""Object ids: the region in the high bits, a number inside the region in the low 40."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LOCAL_BITS = 40


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def pack(region: Column | str, local: Column | str) -> Column:
    return F.shiftleft(_col(region).cast("long"), LOCAL_BITS).bitwiseOR(_col(local).cast("long"))


def region(oid: Column | str) -> Column:
    return F.shiftrightunsigned(_col(oid), LOCAL_BITS).cast("int")


def local(oid: Column | str) -> Column:
    return _col(oid).bitwiseAND(F.lit((1 << LOCAL_BITS) - 1))
