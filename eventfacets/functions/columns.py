"""Column functions of the models: no Python per row."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def tick_of(ts: Column, length_s: int, origin: str = "2024-01-01 00:00:00") -> Column:
    """Number of the interval of length_s seconds that ts lies in, from 0 at the origin; negative before it."""
    seconds = F.timestamp_diff("SECOND", F.lit(origin).cast("timestamp_ntz"), ts.cast("timestamp_ntz"))
    return F.floor(seconds / length_s).cast("long")


def pick(weights: Sequence[Column], u: Column) -> Column:
    """The least r with u * (sum of weights) < weights[0] + ... + weights[r]."""
    sums = [weights[0]]
    for w in weights[1:]:
        sums.append(sums[-1] + w)
    out = F.lit(len(sums) - 1)
    for r in reversed(range(len(sums) - 1)):
        out = F.when(u * sums[-1] < sums[r], F.lit(r)).otherwise(out)
    return out.cast("int")


def dot(a: Column, b: Column) -> Column:
    """Inner product of two arrays of doubles."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def entropy(weights: Sequence[Column]) -> Column:
    return -reduce(lambda a, b: a + b, (F.when(w > 0, w * F.log(w)).otherwise(0.0) for w in weights))
