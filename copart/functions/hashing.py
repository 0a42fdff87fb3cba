"""Hashes of names and the regions that they fall into."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MOST_REGIONS = 1 << 20


def key_hash(key: Column | str, mode: str = "portable", bits: int = 32) -> Column:
    """A hash of `bits` bits as a long. portable: the first 32 bits of md5, the same in any engine; native: xxhash64."""
    key = F.col(key) if isinstance(key, str) else key
    if mode == "portable":
        out = F.conv(F.substring(F.md5(key.cast("binary")), 1, 8), 16, 10).cast("long")
    elif mode == "native":
        out = F.shiftrightunsigned(F.xxhash64(key), 32)
    else:
        raise ValueError(f"no hash mode {mode!r}")
    return out if bits == 32 else F.shiftright(out, 32 - bits)


def region_of(h: Column | str, regions: int, how: str = "range", bits: int = 32) -> Column:
    """Region of a hash: equal ranges of its values (any number of regions), or its remainder."""
    h = F.col(h) if isinstance(h, str) else h
    if not 1 <= regions <= MOST_REGIONS:
        raise ValueError("regions must lie between 1 and 2^20")
    if how == "range":
        return F.shiftright(h * F.lit(regions).cast("long"), bits).cast("int")
    if how == "modulo":
        return F.pmod(h, F.lit(regions)).cast("int")
    raise ValueError(f"no region rule {how!r}")


def host_of(url: Column | str) -> Column:
    url = F.col(url) if isinstance(url, str) else url
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))


def url_region(url: Column | str, regions: int, how: str = "url", salt: int = 4, mode: str = "portable") -> Column:
    """Region of a URL by its whole name, by its host, or by its host and one of `salt` parts of each host."""
    url = F.col(url) if isinstance(url, str) else url
    if how == "url":
        return region_of(key_hash(url, mode), regions)
    if how == "host":
        return region_of(key_hash(host_of(url), mode), regions)
    if how == "host_salted":
        part = F.pmod(key_hash(url, mode), F.lit(salt)).cast("string")
        return region_of(key_hash(F.concat_ws("#", host_of(url), part), mode), regions)
    raise ValueError(f"no URL rule {how!r}")
