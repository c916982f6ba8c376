"""Sparse count tensors over events: only cells that occur are rows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from eventfacets.functions.columns import tick_of
from eventfacets.scratch import settle


def with_tick(df: DataFrame, ts: str = "ts", length_s: int = 3600, origin: str = "2024-01-01 00:00:00") -> DataFrame:
    if length_s <= 0:
        raise ValueError("a tick needs a positive length")
    return df.withColumn("tick", tick_of(F.col(ts), length_s, origin))


def event_tensor(df: DataFrame, modes: Sequence[str], weight: str | None = None) -> DataFrame:
    """modes, x: number (or sum of weights) of the events of each cell that has any."""
    if missing := set(modes) - set(df.columns):
        raise ValueError(f"no such modes: {sorted(missing)}")
    return df.groupBy(*modes).agg((F.sum(weight) if weight else F.count(F.lit(1))).cast("long").alias("x"))


def encode_mode(df: DataFrame, col: str, blocks: int = 64) -> DataFrame:
    """col, id: dense numbers from 0 in the order of col, without a window over all rows.

    Values are cut into ranges; each is numbered within its range, and ranges are offset by the counts of earlier ones.
    """
    values = df.select(col).where(F.col(col).isNotNull()).distinct().repartitionByRange(blocks, col)
    values = settle(values.withColumn("block", F.spark_partition_id()), "dictionary")  # both uses must see the same blocks
    counts = values.groupBy("block").count()
    before = F.coalesce(F.sum("count").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("block", before.alias("before"))  # one row a block
    inner = F.row_number().over(Window.partitionBy("block").orderBy(col)) - 1
    return values.withColumn("inner", inner).join(F.broadcast(offsets), "block").select(col, (F.col("before") + F.col("inner")).cast("long").alias("id"))


def tensor_profile(cells: DataFrame, modes: Sequence[str]) -> DataFrame:
    """Sizes of the modes, events, cells, and the share of all possible cells that occur."""
    sizes = [F.count_distinct(m).alias(f"n_{m}") for m in modes]
    out = cells.agg(*sizes, F.sum("x").alias("n_events"), F.count(F.lit(1)).alias("n_cells"), F.max("x").alias("max_x"))
    every = F.lit(1.0)
    for m in modes:
        every = every * F.col(f"n_{m}")
    return out.withColumn("density", F.col("n_cells") / every)


def marginal(cells: DataFrame, keep: Sequence[str]) -> DataFrame:
    return cells.groupBy(*keep).agg(F.sum("x").alias("x"))


def marginal_cube(cells: DataFrame, modes: Sequence[str]) -> DataFrame:
    """Sums for every subset of the modes in one pass; kept says by bits which modes a row keeps."""
    return cells.cube(*modes).agg(F.sum("x").alias("x"), F.grouping_id().cast("long").alias("gid"))


def object_rates(cells: DataFrame, n: int) -> DataFrame:
    """object, total, xbar: mean events a tick."""
    return cells.groupBy("object").agg(F.sum("x").alias("total")).withColumn("xbar", F.col("total") / n)


def split(cells: DataFrame, n_train: int) -> tuple[DataFrame, DataFrame]:
    return cells.where(F.col("tick") < n_train), cells.where(F.col("tick") >= n_train)
