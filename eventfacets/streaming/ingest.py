"""Streaming ingest: tensor increments, sliding levels, duplicates, joins and folding new events into a fitted model."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from eventfacets.functions.columns import tick_of

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1, late: str = "2 hours") -> DataFrame:
    """Events of the Parquet files of a folder, with ts as a zoned timestamp, which watermarks need."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.get_json_object("props", "$.k").cast("long").alias("object"), F.col("user_id").alias("actor"), F.col("event_type").alias("extra")).withWatermark("ts", late)


def tensor_increments(events: DataFrame, tick: str = "2 hours", modes: tuple[str, ...] = ("object", "actor")) -> DataFrame:
    return events.groupBy(F.window("ts", tick), *modes).agg(F.count(F.lit(1)).alias("x")).select(F.col("window.start").alias("start"), *modes, "x")


def level_counts(events: DataFrame, length: str, step: str) -> DataFrame:
    """Counts over windows of a length that move by a step: a level of the multi-scale family on raw counts."""
    return events.groupBy(F.window("ts", length, step)).agg(F.count(F.lit(1)).alias("x")).select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), "x")


def without_duplicates(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def enrich(events: DataFrame, dictionary: DataFrame, on: str) -> DataFrame:
    return events.join(dictionary, on, "left")


def clicks_to_purchases(clicks: DataFrame, purchases: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream to stream: purchases of an actor within a time after a click; both sides need watermarks."""
    a = clicks.select(F.col("event_id").alias("click"), F.col("actor").alias("actor_c"), F.col("ts").alias("ts_c"))
    b = purchases.select(F.col("event_id").alias("purchase"), "actor", "ts")
    return a.join(b, F.expr(f"actor_c = actor AND ts >= ts_c AND ts <= ts_c + INTERVAL {within}")).select("actor", "click", "purchase")


def running_activity(labelled: DataFrame) -> DataFrame:
    """topic, n: events of each topic so far, one row for each topic that a batch touches."""

    def update(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"topic": [key[0]], "n": [n]})

    return labelled.groupBy("topic").applyInPandasWithState(update, "topic int, n long", "n long", "update", "NoTimeout")


def label_events(events: DataFrame, objects: DataFrame) -> DataFrame:
    """topic of each event: its object's greatest weight in a fitted model."""
    best = objects.groupBy(F.col("id").alias("object")).agg(F.max_by("topic", F.struct("weight", -F.col("topic"))).alias("topic"))
    return events.join(best, "object")  # the planner sends best to all tasks if it is small


def fold_in(cells: DataFrame, actors: DataFrame, chat: DataFrame, k: int, rounds: int = 20, alpha: float = 0.5) -> DataFrame:
    """object, topic, weight of new objects at fixed actor and time matrices: expected topic counts, improved in rounds.

    An object's cells are summed to k numbers in each round; unseen actors and ticks are left out.
    """
    from eventfacets.plans.forecast import by_tick, vectors

    a, c = vectors(actors, k).withColumnRenamed("id", "actor").withColumnRenamed("v", "a"), by_tick(chat, k).withColumnRenamed("v", "c")
    base = cells.join(a, "actor").join(F.broadcast(c), "tick").select("object", "x", F.zip_with("a", "c", lambda p, q: p * q).alias("l"))
    rows = base.groupBy("object").agg(F.collect_list(F.struct("x", "l")).alias("cells"))

    def improve(pdf: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import numpy as np

        for part in pdf:
            for obj, cs in zip(part["object"], part["cells"]):
                x, like = np.array([r["x"] for r in cs], float), np.array([list(r["l"]) for r in cs])
                o = np.full(k, 1 / k)
                for _ in range(rounds):
                    p = like * o
                    o = (x[:, None] * p / p.sum(1, keepdims=True)).sum(0) + alpha
                    o /= o.sum()
                yield pd.DataFrame({"object": obj, "topic": range(k), "weight": o}).astype({"topic": "int32"})

    return rows.mapInPandas(improve, f"object {dict(cells.dtypes)['object']}, topic int, weight double")


def write_increments(stream: DataFrame, out: str, checkpoint: str) -> StreamingQuery:
    """Each batch to its own folder, overwritten if the batch is repeated after a failure: every row lands once."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    return stream.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(put).trigger(availableNow=True).start()


def fold_stream(stream: DataFrame, actors: DataFrame, times: DataFrame, k: int, out: str, checkpoint: str, decay: float = 0.9, tick_s: int = 7200, origin: str = "2024-01-01 00:00:00") -> StreamingQuery:
    """Folds each batch's events into fixed actor and time matrices and merges object, topic, n: what was known times decay, plus
    the batch's expected counts.

    Batch b writes the folder batch=b from that of b - 1, so a batch repeated after a failure gives the same rows, and every
    version stays readable. Objects that a batch lacks keep their decayed counts.
    """

    def put(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        cells = batch.withColumn("tick", tick_of(F.col("ts"), tick_s, origin)).groupBy("object", "actor", "tick").agg(F.count(F.lit(1)).alias("x"))
        total = cells.groupBy("object").agg(F.sum("x").alias("x"))
        new = fold_in(cells, actors, times, k).join(total, "object").select("object", "topic", (F.col("weight") * F.col("x")).alias("n"))
        if number > 0:
            new = new.unionByName(spark.read.parquet(f"{out}/batch={number - 1}").withColumn("n", F.col("n") * decay))
        new.groupBy("object", "topic").agg(F.sum("n").alias("n")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return stream.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(put).trigger(availableNow=True).start()
