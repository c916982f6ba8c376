"""Synthetic events drawn from the generative model, as a DataFrame and as a data source."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from eventfacets.plans.tensor import encode_mode
from eventfacets.scratch import settle
from eventfacets.ship import ship_package

SCHEMA = "event_id long, object long, actor long, tick long, z int"


def _topics(actors: int, ticks: int, k: int, beta: float, gamma: float, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Cumulative actor and tick distributions of each topic: Dirichlet draws, the same in every task."""
    rng = np.random.default_rng([seed, 0])
    a, c = rng.gamma(beta, size=(k, actors)) + 1e-12, rng.gamma(gamma, size=(k, ticks)) + 1e-12
    return np.cumsum(a / a.sum(1, keepdims=True), 1), np.cumsum(c / c.sum(1, keepdims=True), 1)


#: Events that are drawn at once.
BLOCK = 65_536


def _object_events(obj: int, n: int, a: np.ndarray, c: np.ndarray, k: int, alpha: float, seed: int, event_id: Callable[[np.ndarray], np.ndarray]) -> Iterator[pa.RecordBatch]:
    """One object's n events in blocks; draws are keyed by the object and the block alone. event_id: of the entries' numbers."""
    shares = np.random.default_rng([seed, 1, obj % 2**64]).dirichlet([alpha] * k)
    for start in range(0, n, BLOCK):
        size = min(BLOCK, n - start)
        rng = np.random.default_rng([seed, 2, obj % 2**64, start])
        z = rng.choice(k, size, p=shares)
        actor, tick = np.empty(size, np.int64), np.empty(size, np.int64)
        for r in range(k):
            own = z == r
            actor[own] = np.minimum(np.searchsorted(a[r], rng.random(own.sum())), a.shape[1] - 1)
            tick[own] = np.minimum(np.searchsorted(c[r], rng.random(own.sum())), c.shape[1] - 1)
        ids = event_id(np.arange(start, start + size))
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(np.full(size, obj)), pa.array(actor), pa.array(tick), pa.array(z, pa.int32())], names=["event_id", "object", "actor", "tick", "z"])


def prior_events(spark: SparkSession, objects: int, actors: int, ticks: int, k: int, per_object: int, alpha: float = 0.3, beta: float = 0.1, gamma: float = 0.3, seed: int = 1) -> DataFrame:
    """event_id, object, actor, tick, z: per_object events for each object."""
    if min(objects, actors, ticks, k, per_object) < 1:
        raise ValueError("all sizes are at least 1")
    ship_package(spark)

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, c = _topics(actors, ticks, k, beta, gamma, seed)
        for b in batches:
            for obj in b.column(0).to_pylist():
                yield from _object_events(obj, per_object, a, c, k, alpha, seed, lambda i, obj=obj: obj * per_object + i)

    return spark.range(objects).mapInArrow(draw, SCHEMA)


def prior_log(log: DataFrame, ticks: int, k: int, alpha: float = 0.3, beta: float = 0.1, gamma: float = 0.3, seed: int = 1) -> DataFrame:
    """event_id, object, actor, tick, z: for each object of a log (object long, actor) as many events as it has there, drawn among the log's actors."""
    if min(ticks, k) < 1:
        raise ValueError("all sizes are at least 1")
    ship_package(log.sparkSession)
    objects, actors = (settle(encode_mode(log, m), "dictionary") for m in ("object", "actor"))
    u, v = objects.count(), actors.count()

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, c = _topics(v, ticks, k, beta, gamma, seed)
        for b in batches:
            for obj, place, n in zip(*(col.to_pylist() for col in b.columns)):
                yield from _object_events(obj, n, a, c, k, alpha, seed, lambda i, place=place: i * u + place)

    counts = log.groupBy("object").agg(F.count(F.lit(1)).alias("n")).join(objects, "object").select("object", "id", "n")
    return _named(counts.mapInArrow(draw, SCHEMA), actors)


def prior_source_log(log: DataFrame, ticks: int, k: int, seed: int = 1) -> DataFrame:
    """prior_log's rows through the data source, which gets the log's number of events by object as an option."""
    spark = log.sparkSession
    ship_package(spark)
    spark.dataSource.register(PriorEvents)
    actors = settle(encode_mode(log, "actor"), "dictionary")
    counts = {str(r.object): r.n for r in log.where("object IS NOT NULL").groupBy("object").agg(F.count(F.lit(1)).alias("n")).collect()}
    options = {"counts": json.dumps(counts), "actors": actors.count(), "ticks": ticks, "k": k, "seed": seed, "partitions": spark.sparkContext.defaultParallelism}
    return _named(spark.read.format("prior_events").options(**options).load(), actors)


def _named(drawn: DataFrame, actors: DataFrame) -> DataFrame:
    """Numbers of actors as the log's own."""
    return drawn.withColumnRenamed("actor", "id").join(actors, "id").select("event_id", "object", "actor", "tick", "z")


class PriorEvents(DataSource):
    """spark.dataSource.register(PriorEvents); spark.read.format("prior_events").option("objects", 100)...

    With the option counts, a JSON object of events by object, in place of objects and per_object.
    """

    @classmethod
    def name(cls) -> str:
        return "prior_events"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader({k: int(self.options.get(k, v)) for k, v in {"objects": 10, "actors": 10, "ticks": 24, "k": 3, "per_object": 10, "seed": 1, "partitions": 4}.items()}, self.options.get("counts"))


class _Reader(DataSourceReader):
    def __init__(self, o: dict, counts: str | None):
        self.o, self.counts = o, counts

    def partitions(self):
        return [InputPartition(i) for i in range(self.o["partitions"])]

    def read(self, partition):
        o = self.o
        counts = sorted((int(obj), n) for obj, n in json.loads(self.counts).items()) if self.counts else [(obj, o["per_object"]) for obj in range(o["objects"])]
        a, c = _topics(o["actors"], o["ticks"], o["k"], 0.1, 0.3, o["seed"])
        for place in range(partition.value, len(counts), o["partitions"]):
            obj, n = counts[place]
            ids = (lambda i, place=place: i * len(counts) + place) if self.counts else (lambda i, obj=obj: obj * o["per_object"] + i)
            yield from _object_events(obj, n, a, c, o["k"], 0.3, o["seed"], ids)
