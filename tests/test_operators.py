"""Joins on rows that the smallest tables lack."""

import datetime

from pyspark.sql import functions as F

from eventfacets.operators import joins
from eventfacets.registry import QUERIES


def test_salted_join_never_collects_the_repeated_side(spark):
    """A small side that the planner would broadcast grows by the salts: it must be shuffled."""
    big, small = spark.range(1000).select((F.col("id") % 7).alias("k"), "id"), spark.range(5).select(F.col("id").alias("k"), (F.col("id") * 10).alias("v"))
    got = joins.join_salted(big, small, "k", 8, F.xxhash64("id"))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Broadcast" not in plan and "SortMergeJoin" in plan
    assert sorted(map(tuple, got.collect())) == sorted((i % 7, i, i % 7 * 10) for i in range(1000) if i % 7 < 5)


def test_interval_join_counts_fractions_of_seconds(spark, tmp_path):
    """Half an hour and 0.4 seconds apart is too far, half an hour to the microsecond is not, on either side and before 1970."""
    rows = []
    for user, start in enumerate((datetime.datetime(2024, 1, 1, 0, 0, 0, 900_000), datetime.datetime(1969, 12, 31, 23, 45, 0, 300_000))):
        for i, (kind, micros) in enumerate((("click", 0), ("purchase", 1_800_400_000), ("purchase", 1_800_000_000), ("purchase", -1_800_000_001), ("purchase", -1_800_000_000))):
            rows.append((10 * user + i, start + datetime.timedelta(microseconds=micros), user, kind))
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    got = QUERIES["o_join_interval"](spark, str(tmp_path)).collect()
    assert sorted(map(tuple, got)) == [(0, 2), (0, 4), (10, 12), (10, 14)]
