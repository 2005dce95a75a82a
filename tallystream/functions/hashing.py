"""Reproducible pseudo-random columns that SQL engines agree on."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

TWO32 = 1 << 32


def uint32(key: Column, seed: str = "") -> Column:
    """First 32 bits of an MD5 of the key, as a long."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")


def uint32_sql(key: str, seed: str = "") -> str:
    """The same in DuckDB."""
    return f"CAST(('0x' || substr(md5('{seed}:' || CAST({key} AS VARCHAR)), 1, 8)) AS BIGINT)"


def unit(key: Column, seed: str = "") -> Column:
    """Uniform in (0, 1)."""
    return (uint32(key, seed).cast("double") + 0.5) / F.lit(float(TWO32))


def unit_sql(key: str, seed: str = "") -> str:
    return f"((CAST({uint32_sql(key, seed)} AS DOUBLE) + 0.5) / CAST({float(TWO32)!r} AS DOUBLE))"


def ordering(key: Column, seed: str = "") -> Column:
    """A sort key in random order: the whole MD5."""
    return F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string")).cast("binary"))
