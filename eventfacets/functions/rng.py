"""Uniform draws that depend on nothing but their key, so that partitions, retries and engines can't change them."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = float(1 << 48)


def uniform_bits(seed: int, *parts: Column | str) -> Column:
    """The first 48 bits of md5(seed|part|part...), as a long. Strings are constant parts; columns are cast to text."""
    text = F.concat_ws("|", F.lit(str(seed)), *(F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts))
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")


def uniform(seed: int, *parts: Column | str) -> Column:
    """A draw from [0, 1)."""
    return uniform_bits(seed, *parts) / F.lit(SCALE)


def uniform_sql(seed: int, *parts: str) -> str:
    """The same draw as text for DuckDB; parts are SQL expressions."""
    return f"(('0x' || substr(md5(concat_ws('|', '{seed}', {', '.join(parts)})), 1, 12))::BIGINT / 281474976710656::DOUBLE)"
