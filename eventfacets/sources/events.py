"""The given tables as events: object, actor, further modes, tick. Each view has a twin in SQL for the oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.functions.columns import tick_of
from eventfacets.functions.rng import uniform, uniform_sql

SEED = 42
HOUR, TWO_HOURS = 3600, 7200
N_TICKS, N_TRAIN = 360, 168  # two-hour ticks of the month, and those of its first two weeks


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def clicks(spark: SparkSession, sf_dir: str, length_s: int = TWO_HOURS) -> DataFrame:
    """event_id, object (props.k), actor (user), extra (event type), ts, tick."""
    e = load(spark, sf_dir, "events")
    return e.select(
        "event_id", F.get_json_object("props", "$.k").cast("long").alias("object"), F.col("user_id").alias("actor"), F.col("event_type").alias("extra"), "ts", tick_of(F.col("ts"), length_s).alias("tick")
    )


def clicks_sql(length_s: int = TWO_HOURS) -> str:
    return f"""clicks AS (SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS object, user_id AS actor, event_type AS extra, ts,
      floor(epoch(ts - TIMESTAMP '2024-01-01') / {length_s})::BIGINT AS tick FROM events)"""


# -- planted view: known topics behind the events ----------------------------------------------------------------------

#: Weights of the days of a week and of the two-hour slots of a day, by topic.
DAYS = ((10, 10, 10, 10, 10, 2, 2), (4, 4, 4, 4, 4, 16, 16), (8, 8, 8, 8, 8, 8, 8))
SLOTS = ((1, 1, 1, 2, 8, 10, 8, 8, 6, 3, 2, 1), (1, 1, 1, 1, 4, 8, 10, 10, 8, 4, 2, 1), (2, 1, 1, 4, 6, 4, 4, 4, 4, 8, 10, 6))
K = 3
STRADDLER = 99


def tick_weights(z: int) -> list[int]:
    return [DAYS[z][t // 12 % 7] * SLOTS[z][t % 12] for t in range(N_TICKS)]


def planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, actor, z (the true topic), object, tick. Topics have a home among actors and objects, and their own week and day."""
    e = load(spark, sf_dir, "events")
    draw = lambda salt: uniform(SEED, F.col("event_id"), salt)
    z = F.when(draw("home") < 0.9, F.col("user_id") % K).otherwise(F.floor(K * draw("away"))).cast("int")
    rows = e.select("event_id", F.col("user_id").alias("actor"), z.alias("z"))
    home = 3 * F.floor(33 * draw("obj") * draw("obj")) + F.col("z")
    obj = F.when((F.col("z") < 2) & (draw("str") < 0.06), STRADDLER).when(draw("noise") < 0.05, F.floor(99 * draw("nobj"))).otherwise(home)
    # A draw times the sum of the integer weights, cut to an integer, is looked up in the list of ticks by weight.
    lists = [(r, [t for t, w in enumerate(tick_weights(r)) for _ in range(w)]) for r in range(K)]
    looked = spark.createDataFrame(lists, "topic int, ticks array<int>")
    return (
        rows.join(F.broadcast(looked), F.col("z") == F.col("topic"))
        .withColumn("tick", F.get("ticks", F.floor(draw("tick") * F.size("ticks")).cast("int")).cast("long"))
        .select("event_id", "actor", "z", obj.cast("long").alias("object"), "tick")
    )


def planted_sql() -> str:
    u = lambda salt: uniform_sql(SEED, "event_id", f"'{salt}'")
    cdf = ", ".join(f"({r}, {t}, {sum(tick_weights(r)[:t])}, {sum(tick_weights(r)[:t + 1])}, {sum(tick_weights(r))})" for r in range(K) for t in range(N_TICKS))
    return f"""cdf(topic, tick, lo, hi, total) AS (VALUES {cdf}),
    pz AS (SELECT event_id, user_id AS actor, (CASE WHEN {u('home')} < 0.9::DOUBLE THEN user_id % 3 ELSE floor(3 * {u('away')}) END)::INTEGER AS z FROM events),
    planted AS (SELECT event_id, actor, z,
      (CASE WHEN z < 2 AND {u('str')} < 0.06::DOUBLE THEN 99 WHEN {u('noise')} < 0.05::DOUBLE THEN floor(99 * {u('nobj')}) ELSE 3 * floor(33 * {u('obj')} * {u('obj')}) + z END)::BIGINT AS object,
      cdf.tick::BIGINT AS tick
      FROM pz JOIN cdf ON cdf.topic = z AND floor({u('tick')} * total) >= lo AND floor({u('tick')} * total) < hi)"""


def planted_six(spark: SparkSession, sf_dir: str) -> DataFrame:
    """planted with twice the topics: half of the events go to topics 3 to 5, with objects from 100 on and the slots of a day turned by six."""
    rows = planted(spark, sf_dir)
    second = uniform(SEED, F.col("event_id"), "second") < 0.5
    turned = F.expr("tick div 12 * 12 + (tick + 6) % 12")
    return rows.select(
        "event_id", "actor", F.when(second, F.col("z") + K).otherwise(F.col("z")).cast("int").alias("z"), F.when(second, F.col("object") + 100).otherwise(F.col("object")).alias("object"),
        F.when(second, turned).otherwise(F.col("tick")).alias("tick"),
    )


def planted_six_sql() -> str:
    return f"""six AS (SELECT event_id, actor, (CASE WHEN b THEN z + {K} ELSE z END)::INTEGER AS z, CASE WHEN b THEN object + 100 ELSE object END AS object,
      CASE WHEN b THEN floor(tick / 12)::BIGINT * 12 + (tick + 6) % 12 ELSE tick END AS tick FROM (SELECT *, {uniform_sql(SEED, 'event_id', "'second'")} < 0.5::DOUBLE AS b FROM planted))"""


# -- viewing: purchases as a second log --------------------------------------------------------------------------------


def viewing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id (order and line), object (brand), part, actor (customer), segment, priority, week and month of the order, weight (quantity)."""
    li, o = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    p, c = load(spark, sf_dir, "part"), load(spark, sf_dir, "customer")
    day = F.date_diff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    month = (F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate") - 1
    return (
        li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
        .select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).cast("long").alias("event_id"), F.col("p_brand").alias("object"), F.col("l_partkey").alias("part"), F.col("o_custkey").alias("actor"), F.col("c_mktsegment").alias("segment"), F.col("o_orderpriority").alias("priority"),
                F.floor(day / 7).cast("long").alias("week"), month.cast("long").alias("month"), F.col("l_quantity").cast("long").alias("weight"))
    )


def viewing_top(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    """event_id, object (one of the m most bought parts), actor, tick (week)."""
    v = viewing(spark, sf_dir)
    top = v.groupBy("part").count().orderBy(F.col("count").desc(), "part").limit(m).select("part")  # m rows
    rows = v.join(F.broadcast(top), "part", "left_semi")
    return rows.select("event_id", F.col("part").alias("object"), "actor", F.col("week").alias("tick"))


VIEWING_SQL = """viewing AS (SELECT p_brand AS object, l_partkey AS part, o_custkey AS actor, c_mktsegment AS segment, o_orderpriority AS priority,
  floor(datediff('day', DATE '1995-01-01', o_orderdate::DATE) / 7)::BIGINT AS week, ((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1)::BIGINT AS month, l_quantity::BIGINT AS weight
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey)"""
