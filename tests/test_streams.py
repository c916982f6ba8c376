"""Streams give the batch's rows; duplicates, late rows, restarts and state."""

import pytest
from pyspark.sql import functions as F

from eventfacets.sources.events import clicks, load
from eventfacets.streaming import ingest


@pytest.fixture(scope="module")
def chunks(spark, sf_dir, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("chunks"))
    load(spark, sf_dir, "events").repartitionByRange(4, "event_id").write.mode("overwrite").parquet(folder)
    return folder


def run(spark, df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_tensor_increments_equal_batch(spark, sf_dir, chunks):
    got = run(spark, ingest.tensor_increments(ingest.event_stream(spark, chunks, 4, "40 days")), "inc", "complete")
    batch = clicks(spark, sf_dir).groupBy("object", "actor", "tick").agg(F.count(F.lit(1)).alias("x"))
    rows = got.select("object", "actor", F.floor(F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp"), "start") / 7200).cast("long").alias("tick"), "x")
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, batch.collect()))


def test_sliding_level_totals(spark, chunks):
    got = run(spark, ingest.level_counts(ingest.event_stream(spark, chunks, 4, "40 days"), "8 hours", "2 hours"), "level", "complete")
    assert got.agg(F.sum("x")).first()[0] == 4 * 1000


def test_duplicates_are_dropped(spark, sf_dir, tmp_path):
    e = load(spark, sf_dir, "events")
    for k in range(2):
        e.coalesce(1).write.mode("append").parquet(str(tmp_path / "twice"))
    got = run(spark, ingest.without_duplicates(ingest.event_stream(spark, str(tmp_path / "twice"), 2, "40 days")), "once")
    assert got.count() == e.count()


def test_late_rows_are_dropped(spark, sf_dir, tmp_path):
    e = load(spark, sf_dir, "events")
    folder = str(tmp_path / "late")
    e.where("event_id >= 500").coalesce(1).write.mode("append").parquet(folder)
    events = ingest.event_stream(spark, folder, 1, "1 hour")
    out, mark = str(tmp_path / "out"), str(tmp_path / "mark")
    inc = ingest.tensor_increments(events)
    ingest.write_increments(inc, out, mark).awaitTermination()
    e.where("event_id < 100").coalesce(1).write.mode("append").parquet(folder)
    ingest.write_increments(ingest.tensor_increments(ingest.event_stream(spark, folder, 1, "1 hour")), out, mark).awaitTermination()  # goes on from its checkpoint
    got = spark.read.parquet(out + "/batch=*")
    first = e.where("event_id = 500").first().ts
    assert got.where(F.col("start") < F.lit(first) - F.expr("INTERVAL 2 HOURS")).count() == 0


def test_state_and_joins(spark, chunks):
    events = ingest.event_stream(spark, chunks, 4, "40 days")
    objects = spark.createDataFrame([(i, i % 2, 1.0) for i in range(100)], "id long, topic int, weight double")
    got = run(spark, ingest.running_activity(ingest.label_events(events, objects)), "running", "update")
    assert got.groupBy("topic").agg(F.max("n").alias("n")).agg(F.sum("n")).first()[0] == 1000
    clicks_, buys = events.where("extra = 'click'"), events.where("extra = 'purchase'")
    pairs = run(spark, ingest.clicks_to_purchases(clicks_, buys, "24 hours"), "pairs")
    assert set(pairs.columns) == {"actor", "click", "purchase"}
    named = run(spark, ingest.enrich(events, objects.select(F.col("id").alias("object"), "topic"), "object"), "named")
    assert named.count() == 1000


def test_batches_fold_in_with_decay(spark, chunks, tmp_path):
    """Each batch adds its events' number and decays what was there; a repeated batch changes nothing."""
    actors = spark.createDataFrame([(a, r, 0.5 + (a % 2 == r)) for a in range(20) for r in range(2)], "id long, topic int, weight double")
    times = spark.createDataFrame([(t, r, 1.0) for t in range(400) for r in range(2)], "tick long, topic int, weight double")
    out = str(tmp_path / "counts")
    ingest.fold_stream(ingest.event_stream(spark, chunks, 1, "40 days"), actors, times, 2, out, str(tmp_path / "mark"), 0.5).awaitTermination()
    total = [spark.read.parquet(f"{out}/batch={b}").agg(F.sum("n")).first()[0] for b in range(4)]
    assert total == pytest.approx([250, 375, 437.5, 468.75], abs=1)


def test_prior_source_is_deterministic(spark):
    from eventfacets.sources.prior import PriorEvents, prior_events

    spark.dataSource.register(PriorEvents)
    opts = {"objects": "12", "actors": "30", "ticks": "24", "k": "2", "per_object": "50", "seed": "4"}
    a = spark.read.format("prior_events").options(**opts, partitions="3").load()
    b = prior_events(spark, 12, 30, 24, 2, 50, seed=4)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    with pytest.raises(ValueError):
        prior_events(spark, 0, 1, 1, 1, 1)


def test_prior_events_have_the_log_s_objects_and_actors(spark, sf_dir):
    """Each object as often as in the table, its actors only, ids of their own, and the data source draws the same."""
    from eventfacets.registry import QUERIES

    log = clicks(spark, sf_dir)
    rows = QUERIES["m_prior_events"](spark, sf_dir).collect()
    assert {(o, sum(r.object == o for r in rows)) for o in {r.object for r in rows}} == {tuple(r) for r in log.groupBy("object").count().collect()}
    assert {r.actor for r in rows} <= {r.actor for r in log.select("actor").collect()} and len({r.event_id for r in rows}) == len(rows) == log.count()
    assert {r.z for r in rows} == {0, 1, 2} and {r.tick for r in rows} <= set(range(360))
    assert sorted(map(tuple, QUERIES["m_prior_source"](spark, sf_dir).collect())) == sorted(map(tuple, rows))
