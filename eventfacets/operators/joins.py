"""Joins that Spark has no single operator for, built from equi-joins, unions and windows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def join_asof(left: DataFrame, right: DataFrame, by: Sequence[str], at: str, values: Sequence[str], tie: str) -> DataFrame:
    """left with, for each row, the values of the last right row of the same key that is not later (of equals the greatest tie).

    Both sides go through one window by key, so nothing is multiplied: right rows carry their values forward.
    """
    carried = F.struct(F.col(at).alias("right_at"), *values)
    both = left.select("*", F.lit(1).alias("_side"), F.lit(None).cast(right.select(carried.alias("v")).schema["v"].dataType).alias("_v")).unionByName(
        right.select(*by, at, tie, F.lit(0).alias("_side"), carried.alias("_v")), allowMissingColumns=True
    )
    w = Window.partitionBy(*by).orderBy(at, "_side", tie).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_v", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(*left.columns, "_v.*")


def join_interval(left: DataFrame, right: DataFrame, by: Sequence[str], at: str, radius: int) -> DataFrame:
    """Pairs of rows of the same key whose times (long, aliased l and r) are at most radius apart.

    Times are cut into buckets of the radius; a left row looks into its own bucket and both neighbours, so it is an equi-join.
    """
    lefts = left.withColumn("_b", F.explode(F.array(*((F.floor(F.col(at) / radius) + i) for i in (-1, 0, 1)))))
    rights = right.withColumn("_b", F.floor(F.col(at) / radius))
    on = [F.col(f"l.{c}") == F.col(f"r.{c}") for c in (*by, "_b")]
    return lefts.alias("l").join(rights.alias("r"), on).where(F.abs(F.col(f"l.{at}") - F.col(f"r.{at}")) <= radius)


def join_salted(big: DataFrame, small: DataFrame, key: str, salts: int, spread: Column) -> DataFrame:
    """An inner join for a hot key: rows of big are spread over salts, rows of small repeated once for each.

    Always by shuffle: the planner sizes small by what is read, not by its repeats, and would collect all of them on the driver.
    """
    many = big.withColumn("_salt", F.pmod(spread, F.lit(salts)))
    repeated = small.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return many.join(repeated.hint("merge"), [key, "_salt"]).drop("_salt")


def sample_hash(df: DataFrame, key: Column, share: float, seed: int = 42) -> DataFrame:
    """Rows whose key hashes below a share; the same rows on any partitioning."""
    from eventfacets.functions.rng import uniform

    return df.where(uniform(seed, key, "sample") < share)
