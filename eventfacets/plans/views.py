"""What a fitted model shows: ternary points, time plots, profiles, groups and outliers."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from eventfacets.functions.columns import entropy
from eventfacets.functions.rng import uniform_bits

#: Vertices of the triangle at 90, 210 and 330 degrees.
VERTICES = ((0.0, 1.0), (-math.sqrt(3) / 2, -0.5), (math.sqrt(3) / 2, -0.5))


def _wide(matrix: DataFrame, topics: Sequence[int]) -> DataFrame:
    return matrix.groupBy("id").agg(*(F.coalesce(F.max(F.when(F.col("topic") == r, F.col("weight"))), F.lit(0.0)).alias(f"w{r}") for r in topics))


def ternary(matrix: DataFrame, topics: Sequence[int] = (0, 1, 2), renorm: bool = False) -> DataFrame:
    """id, px, py: three topics' weights as a point of a triangle; unless renormalised, mass elsewhere pulls it to the centre."""
    rows = _wide(matrix, topics)
    w = [F.col(f"w{r}") for r in topics]
    if renorm:
        w = [x / (F.col(f"w{topics[0]}") + F.col(f"w{topics[1]}") + F.col(f"w{topics[2]}")) for x in w]
    at = lambda axis: w[0] * VERTICES[0][axis] + w[1] * VERTICES[1][axis] + w[2] * VERTICES[2][axis]
    return rows.select("id", at(0).alias("px"), at(1).alias("py"))


def groups(matrix: DataFrame) -> DataFrame:
    """id, topic of the greatest weight (the lesser topic of equals)."""
    return matrix.groupBy("id").agg(F.max_by("topic", F.struct("weight", -F.col("topic"))).alias("topic"))


def top_members(matrix: DataFrame, m: int, by: str = "n") -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("topic").orderBy(F.col(by).desc(), "id"))
    return matrix.withColumn("rank", rank).where(F.col("rank") <= m)


def major_topics(state: DataFrame, m: int) -> DataFrame:
    return state.groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "topic").limit(m)


def profile(series: DataFrame, slots: int, divide: int = 1) -> DataFrame:
    """topic, slot, weight: sums of a series by place in a cycle of `slots` units of `divide` ticks."""
    return series.groupBy("topic", F.expr(f"tick div {divide} % {slots}").alias("slot")).agg(F.sum("weight").alias("weight"))


def raw_series(cells: DataFrame, obj: int, actors: int, seed: int) -> DataFrame:
    """actor, tick, x of one object, for so many of its actors, chosen by hash."""
    own = cells.where(F.col("object") == obj)
    chosen = own.select("actor").distinct().orderBy(uniform_bits(seed, F.col("actor"), "raw"), "actor").limit(actors)
    return own.join(F.broadcast(chosen), "actor", "left_semi").groupBy("actor", "tick").agg(F.sum("x").alias("x"))


def _segment(px: Column, py: Column, v: tuple[float, float]) -> Column:
    along = F.greatest(F.lit(0.0), F.least(F.lit(1.0), px * v[0] + py * v[1]))
    return F.sqrt((px - along * v[0]) * (px - along * v[0]) + (py - along * v[1]) * (py - along * v[1]))


def membership_outliers(matrix: DataFrame, k: int, least: int) -> DataFrame:
    """id, n, entropy, spoke: mixture entropy, and distance of the ternary point from the nearest line from centre to vertex."""
    rows = matrix.groupBy("id").agg(F.sum("n").alias("n"), *(F.max(F.when(F.col("topic") == r, F.col("weight"))).alias(f"w{r}") for r in range(k))).where(F.col("n") >= least)
    w = [F.col(f"w{r}") for r in range(3)]
    px, py = (w[0] * VERTICES[0][a] + w[1] * VERTICES[1][a] + w[2] * VERTICES[2][a] for a in (0, 1))
    spoke = F.least(*(_segment(F.col("px"), F.col("py"), v) for v in VERTICES))
    return rows.withColumns({"px": px, "py": py}).select("id", "n", entropy([F.col(f"w{r}") for r in range(k)]).alias("entropy"), spoke.alias("spoke"))


def residuals(cells: DataFrame, expected: DataFrame, keys: Sequence[str], eps: float = 0.5) -> DataFrame:
    """keys, x, xhat, score = (x - xhat) / sqrt(xhat + eps) of the expected rows; cells that don't occur count 0."""
    rows = expected.join(cells, list(keys), "left").withColumn("x", F.coalesce("x", F.lit(0)))
    return rows.select(*keys, "x", "xhat", ((F.col("x") - F.col("xhat")) / F.sqrt(F.col("xhat") + eps)).alias("score"))
