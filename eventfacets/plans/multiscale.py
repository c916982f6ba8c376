"""Time matrices at many window lengths from the one of single ticks.

Series are rows (topic, tick, weight); k topics times n ticks are few rows, whatever the number of events.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def windows_geometric(n: int, base: int = 2, cap: bool = True) -> list[int]:
    """1, base, base**2, ... up to ceil(log n) more levels; with cap none longer than n."""
    if n < 1 or base < 2:
        raise ValueError("n is at least 1, the base at least 2")
    out = [base**h for h in range(math.ceil(math.log(n, base) - 1e-12) + 1)]
    return [w for w in out if w <= n] if cap else out


def windows_calendar(tick_hours: int = 1) -> list[int]:
    """Hour, day, week and month in ticks, as far as they are whole ticks."""
    return [h // tick_hours for h in (1, 24, 168, 720) if h >= tick_hours and h % tick_hours == 0]


def windows_arithmetic(n: int, step: int) -> list[int]:
    return list(range(1, n + 1, step))


def dense_grid(series: DataFrame, spark: SparkSession, k: int, n: int, first: int = 0, fill: float = 0.0) -> DataFrame:
    """Every (topic, tick); ticks that the series lacks have the fill."""
    grid = spark.range(k * n).select(F.expr(f"cast(id div {n} as int)").alias("topic"), (F.col("id") % n + first).alias("tick"))
    return grid.join(series, ["topic", "tick"], "left").select("topic", "tick", F.coalesce("weight", F.lit(fill)).alias("weight"))


def scale_up(c0: DataFrame, windows: Sequence[int], pad: str = "available") -> DataFrame:
    """level, topic, tick, weight: the mean over the window of each length that ends at the tick.

    Prefix sums are made once; each length is a difference of two. pad says what stands before the first tick: available
    (mean over the ticks there are), zero, or drop (no row).
    """
    if any(w < 1 for w in windows) or pad not in ("available", "zero", "drop"):
        raise ValueError("windows are at least 1; pad is available, zero or drop")
    by = Window.partitionBy("topic").orderBy("tick")
    sums = c0.withColumns({"upto": F.sum("weight").over(by), "place": F.row_number().over(by)})
    levels = F.array(*(F.struct(F.lit(h).alias("level"), F.lit(w).alias("length"), (F.col("upto") - F.coalesce(F.lag("upto", w).over(by), F.lit(0.0))).alias("total")) for h, w in enumerate(windows)))
    rows = sums.withColumn("levels", levels).select("topic", "tick", "place", F.explode("levels").alias("l")).select("topic", "tick", "place", "l.level", "l.length", "l.total")
    over = F.least("length", "place") if pad == "available" else F.col("length")
    rows = rows.where("place >= length") if pad == "drop" else rows
    return rows.select("level", "topic", "tick", (F.col("total") / over).alias("weight"))


def scale_at(c0: DataFrame, length: int) -> DataFrame:
    """topic, tick, weight: sums over any one window length."""
    return scale_up(c0, [length], "zero").select("topic", "tick", (F.col("weight") * length).alias("weight"))


def tumble(c0: DataFrame, length: int) -> DataFrame:
    """topic, tick (of the coarser grid), weight: sums of windows that don't overlap."""
    return c0.groupBy("topic", F.expr(f"tick div {length}").alias("tick")).agg(F.sum("weight").alias("weight"))


def window_totals(ticks: DataFrame, windows: Sequence[int]) -> DataFrame:
    """level, length, windows, busiest: of rows tick, x, how many windows of each length have any, and the greatest sum of one."""
    levels = ticks.sparkSession.createDataFrame(list(enumerate(windows)), "level long, length long")
    sums = ticks.crossJoin(F.broadcast(levels)).groupBy("level", "length", F.floor(F.col("tick") / F.col("length")).alias("place")).agg(F.sum("x").alias("x"))
    return sums.groupBy("level", "length").agg(F.count(F.lit(1)).alias("windows"), F.max("x").alias("busiest"))
