"""Functions for SQL users: SQL functions where they do, Arrow functions where they don't."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from eventfacets.ship import ship_package


class _Windows:
    """windows_geometric(n, base): level, length."""

    def eval(self, n: int, base: int) -> Iterator[tuple[int, int]]:
        length, level = 1, 0
        while length <= n:
            yield level, length
            length, level = length * base, level + 1


def register(spark: SparkSession) -> None:
    """facet_tick(ts, seconds), facet_uniform(seed, key), ternary_x/ternary_y(w0, w1, w2), facet_entropy(array), ridge_slope(x, y), windows_geometric(n, base)."""
    ship_package(spark)
    for text in (
        "facet_tick(ts TIMESTAMP_NTZ, seconds INT) RETURNS BIGINT RETURN CAST(floor(timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01', ts) / seconds) AS BIGINT)",
        "facet_uniform(seed INT, key STRING) RETURNS DOUBLE RETURN CAST(conv(substring(md5(concat_ws('|', CAST(seed AS STRING), key)), 1, 12), 16, 10) AS BIGINT) / 281474976710656.0D",
        "ternary_x(w0 DOUBLE, w1 DOUBLE, w2 DOUBLE) RETURNS DOUBLE RETURN (w2 - w1) * sqrt(3D) / 2",
        "ternary_y(w0 DOUBLE, w1 DOUBLE, w2 DOUBLE) RETURNS DOUBLE RETURN w0 - (w1 + w2) / 2",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")

    @F.pandas_udf("double")
    def facet_entropy(weights: pd.Series) -> pd.Series:
        return pd.Series([float(-sum(w * np.log(w) for w in row if w > 0)) for row in weights])

    @F.pandas_udf("double")
    def ridge_slope(x: pd.Series, y: pd.Series) -> float:
        dx = x - x.mean()
        return float((dx * (y - y.mean())).sum() / ((dx * dx).sum() + 1e-9))

    spark.udf.register("facet_entropy", facet_entropy)
    spark.udf.register("ridge_slope", ridge_slope)
    spark.udtf.register("windows_geometric", F.udtf(_Windows, returnType="level: int, length: int"))
