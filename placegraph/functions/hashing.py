"""Portable hashing: the first 8 hex digits of md5 of a text, equal in every SQL engine."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def h32(*parts: Column | str | int) -> Column:
    """32-bit hash of the parts, written in decimal and joined by colons."""
    cols = [F.lit(str(p)) if isinstance(p, int) else (F.col(p) if isinstance(p, str) else p).cast("string") for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *cols)), 1, 8), 16, 10).cast("long")


def sql_h32(*parts: str) -> str:
    return f"cast(concat('0x', substr(md5(concat_ws(':', {', '.join(f'cast({p} as varchar)' for p in parts)})), 1, 8)) as bigint)"


def coin(p_percent: int, *parts: Column | str | int) -> Column:
    """True for about ``p_percent`` of hundred values."""
    return h32(*parts) * 100 < F.lit(p_percent) * F.lit(1 << 32)
