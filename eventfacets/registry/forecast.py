"""Splits, lag designs, regressions, forecasts of topics and counts, and generated event sets."""

from __future__ import annotations

from pyspark.sql import functions as F

from eventfacets.functions.rng import uniform_sql
from eventfacets.plans import forecast as fc
from eventfacets.plans import tensor
from eventfacets.plans.multiscale import windows_geometric
from eventfacets.registry import query
from eventfacets.registry.common import AR2, CELLS_SQL, CHAIN, CHAT_SQL, HORIZON, LAG, PERIOD, PL, RUN2, TRAIN_SQL, Chain, Inferred, Planted, Y, r6, with_
from eventfacets.registry.methods import level_sql
from eventfacets.sources.events import K, N_TICKS, N_TRAIN

BASE = (PL, TRAIN_SQL)


def series(spark, d):
    return Planted(spark, d).series


@query("f_split", with_(PL, then=f"SELECT tick < {N_TRAIN} AS train, count(*) AS n_events, min(tick) AS first, max(tick) AS last FROM planted GROUP BY 1"))
def _(spark, d):
    cells = Planted(spark, d).cells
    train, test = tensor.split(cells, N_TRAIN)
    both = train.withColumn("train", F.lit(True)).unionByName(test.withColumn("train", F.lit(False)))
    return both.groupBy("train").agg(F.sum("x").alias("n_events"), F.min("tick").alias("first"), F.max("tick").alias("last"))


@query("f_dense_grid", with_(*BASE, then="SELECT topic, tick, round(weight, 9) AS weight FROM cg"))
def _(spark, d):
    return Planted(spark, d).times.withColumn("weight", F.round("weight", 9))


@query("f_lags_single", with_(*BASE, Y, LAG, then="SELECT topic, tick, round(y, 6) AS y, round(x1, 6) AS x1, round(x2, 6) AS x2 FROM lg WHERE x2 IS NOT NULL"))
def _(spark, d):
    return fc.lag_design(series(spark, d), 2).select("topic", "tick", *r6("y", "x1", "x2"))


WINDOWS = [1, 4, 12]
_LEVELS = level_sql(WINDOWS).replace("FROM cg)", "FROM y)")


@query("f_lags_multi", with_(*BASE, Y, _LEVELS, then="SELECT l.topic, l.tick, l.level, s.lag, round(p.weight, 6) AS x FROM levels l CROSS JOIN (SELECT unnest([1, 2, 3]) AS lag) s JOIN levels p ON p.level = l.level AND p.topic = l.topic AND p.tick = l.tick - s.lag"))
def _(spark, d):
    return fc.lag_design_ms(series(spark, d), WINDOWS, 3).select("topic", "tick", "level", "lag", *r6("x"))


@query("f_lags_strided", with_(*BASE, Y, _LEVELS, then="""SELECT l.topic, l.tick, l.level, s.lag, round(p.weight, 6) AS x FROM levels l JOIN lv USING (level) CROSS JOIN (SELECT unnest([1, 2, 3]) AS lag) s
JOIN levels p ON p.level = l.level AND p.topic = l.topic AND p.tick = l.tick - 1 - (s.lag - 1) * lv.length"""))
def _(spark, d):
    return fc.lag_design_ms(series(spark, d), WINDOWS, 3, "strided").select("topic", "tick", "level", "lag", *r6("x"))


@query("f_gram_multi", with_(*BASE, Y, _LEVELS, "z AS (SELECT l.topic, l.tick, l.level * 10 + s.lag AS col, p.weight AS x FROM levels l CROSS JOIN (SELECT unnest([1, 2]) AS lag) s JOIN levels p ON p.level = l.level AND p.topic = l.topic AND p.tick = l.tick - s.lag)",
    then="SELECT a.topic, a.col AS i, b.col AS j, round(sum(a.x * b.x), 4) AS g FROM z a JOIN z b USING (topic, tick) WHERE a.col <= b.col GROUP BY ALL"))
def _(spark, d):
    rows = fc.lag_design_ms(series(spark, d), WINDOWS, 2).select("topic", "tick", (F.col("level") * 10 + F.col("lag")).alias("col"), "x")
    pair = rows.alias("a").join(rows.alias("b"), ["topic", "tick"]).where("a.col <= b.col")
    return pair.groupBy("topic", F.col("a.col").alias("i"), F.col("b.col").alias("j")).agg(F.round(F.sum(F.col("a.x") * F.col("b.x")), 4).alias("g"))


AR1 = """ar AS (SELECT topic, count(*) AS m, sum(x1) AS x, sum(y) AS yy, sum(x1 * x1) AS xx, sum(x1 * y) AS xy FROM lg WHERE x1 IS NOT NULL GROUP BY topic),
c1 AS (SELECT topic, (m * xy - x * yy) / (m * xx - x * x) AS b, m, x, yy FROM ar), coef AS (SELECT topic, (yy - b * x) / m AS a, b FROM c1)"""


@query("f_ar1_fit", with_(*BASE, Y, LAG, AR1, then="SELECT topic, round(a, 6) AS a, round(b, 6) AS b FROM coef"))
def _(spark, d):
    return fc.fit_ar1(series(spark, d)).select("topic", *r6("a", "b"))


@query("f_ar2_fit", with_(*BASE, Y, LAG, AR2, then="SELECT topic, round(a, 6) AS a, round(b1, 6) AS b1, round(b2, 6) AS b2 FROM coef"))
def _(spark, d):
    return fc.fit_ar2(series(spark, d)).select("topic", *r6("a", "b1", "b2"))


@query("f_ar1_forecast", with_(*BASE, Y, LAG, AR1, f"""fw AS (SELECT topic, {N_TRAIN - 1}::BIGINT AS tick, weight FROM y WHERE tick = {N_TRAIN - 1}
  UNION ALL SELECT fw.topic, fw.tick + 1, coef.a + coef.b * fw.weight FROM fw JOIN coef USING (topic) WHERE fw.tick < {N_TICKS - 1})""", then=f"SELECT topic, tick, round(weight, 6) AS weight FROM fw WHERE tick >= {N_TRAIN}"))
def _(spark, d):
    y = series(spark, d)
    return fc.forecast_ar(y, fc.fit_ar1(y), HORIZON).withColumn("weight", F.round("weight", 6))


@query("f_ar2_forecast", with_(*BASE, Y, LAG, AR2, RUN2, then=f"SELECT topic, tick, round(weight, 6) AS weight FROM fw WHERE tick >= {N_TRAIN}"))
def _(spark, d):
    y = series(spark, d)
    return fc.forecast_ar(y, fc.fit_ar2(y), HORIZON).withColumn("weight", F.round("weight", 6))


@query("f_onestep", with_(*BASE, Y, LAG, AR1, then="SELECT topic, tick, round(a + b * x1, 6) AS weight FROM lg JOIN coef USING (topic) WHERE x1 IS NOT NULL"))
def _(spark, d):
    y = series(spark, d)
    return fc.one_step(y, fc.fit_ar1(y)).withColumn("weight", F.round("weight", 6))


@query("f_multi_scale")
def _(spark, d):
    """Forty coefficients: four window lengths with ten strided lags each, free-running over the test weeks."""
    return fc.multi_scale(N_TRAIN).forecast(series(spark, d), HORIZON)


@query("f_multi_scale_literal")
def _(spark, d):
    """One fixed design: eight lengths, five sliding lags each."""
    return fc.Forecaster((fc.Design(tuple(windows_geometric(N_TRAIN)), 5),)).forecast(series(spark, d), HORIZON)


@query("f_multi_scale_strided")
def _(spark, d):
    return fc.Forecaster((fc.Design(tuple(windows_geometric(16)), 8, "strided"),)).forecast(series(spark, d), HORIZON)


@query("f_single_scale")
def _(spark, d):
    return fc.single_scale(40).forecast(series(spark, d), HORIZON)


# -- counts and event sets: from the weekly profile of true labels (f_), from the chain that SQL can follow (c_), and from the
# method end to end (e_), whose labels and multi-scale forecast SQL has not -----------------------------------------------

FULL = (PL, TRAIN_SQL, CHAT_SQL)
#: Prefix of the queries, their model, and the SQL of its factors and forecast.
MODELS = (("f", Planted, FULL), ("c", Chain, CHAIN), ("e", Inferred, None))


#: The SQL that follows from labels and a forecast, by name: what a query of any model computes.
EACH: dict[str, tuple[tuple[str, ...], str]] = {}


def each(name: str, *ctes: str, then: str, known: str | None = None):
    """Registers a query of a model under each prefix (that of the true labels under another name, if given); of the model without SQL, without an oracle."""

    def put(f):
        EACH[name] = ctes, then
        for prefix, model, base in MODELS:
            query(known if known and prefix == "f" else f"{prefix}_{name}", with_(*base, *ctes, then=then) if base else None)(lambda spark, d, model=model: f(model(spark, d)))
        return f

    return put


@query("f_seasonal_profile", with_(*FULL, then="SELECT topic, tick, round(weight, 9) AS weight FROM raw"))
def _(spark, d):
    return fc.seasonal_profile(Planted(spark, d).times, PERIOD, N_TRAIN, HORIZON).withColumn("weight", F.round("weight", 9))


@query("c_labels", with_(*CHAIN, then="SELECT event_id, z FROM st"))
def _(spark, d):
    return Chain(spark, d).state.select("event_id", "z")


@query("e_labels")
def _(spark, d):
    return Inferred(spark, d).state.select("event_id", "z")


@each("scale_horizon", then="SELECT topic, tick, round(weight, 9) AS weight FROM chat")
def _(p):
    return p.chat.withColumn("weight", F.round("weight", 9))


EST_SQL = "est AS (SELECT t.object, t.actor, t.tick, t.x, any_value(gain.g) * sum(o.weight * a.weight * c.weight) AS xhat FROM test t JOIN gain USING (object) JOIN om o ON o.id = t.object JOIN am a ON a.id = t.actor AND a.topic = o.topic JOIN chat c ON c.tick = t.tick AND c.topic = o.topic GROUP BY t.object, t.actor, t.tick, t.x)"


@each("count_cells", CELLS_SQL, EST_SQL, then="SELECT object, actor, tick, round(xhat, 6) AS xhat FROM est")
def _(p):
    return fc.estimate_counts(p.test.drop("x"), p.objects, p.actors, p.chat, p.gain, K).select("object", "actor", "tick", *r6("xhat"))


MASS = "mass AS (SELECT topic, sum(g * weight) AS q FROM om JOIN gain ON gain.object = om.id GROUP BY topic)"
MARGINAL_SQL = {
    "user": "SELECT id AS actor, tick, round(sum(q * a.weight * c.weight), 6) AS xhat FROM am a JOIN mass USING (topic) JOIN chat c USING (topic) GROUP BY id, tick",
    "object": "SELECT object, tick, round(sum(g * o.weight * c.weight), 6) AS xhat FROM om o JOIN gain ON gain.object = o.id JOIN chat c USING (topic) GROUP BY object, tick",
    "total": "SELECT tick, round(sum(q * weight), 6) AS xhat FROM chat JOIN mass USING (topic) GROUP BY tick",
}
for _name, _keep in (("user", "actor"), ("object", "object"), ("total", "tick")):

    @each(f"marginal_{_name}", MASS, then=MARGINAL_SQL[_name])
    def _(p, keep=_keep):
        return fc.estimate_marginal(keep, p.objects, p.actors, p.chat, p.gain).withColumn("xhat", F.round("xhat", 6))


@each("pair_long", then="SELECT a.id AS actor, round(sum(gain.g * o.weight * a.weight * c.weight), 6) AS xhat FROM om o JOIN gain ON gain.object = o.id JOIN am a USING (topic) JOIN chat c USING (topic) WHERE o.id = 0 GROUP BY a.id")
def _(p):
    """Totals of object 0 for every actor over the whole horizon: the forecast is summed over ticks before it meets pairs."""
    whole = p.chat.groupBy("topic").agg(F.sum("weight").alias("weight")).withColumn("tick", F.lit(0).cast("long"))
    wanted = p.actors.select(F.col("id").alias("actor")).distinct().select(F.lit(0).cast("long").alias("object"), "actor", F.lit(0).cast("long").alias("tick"))
    return fc.estimate_counts(wanted, p.objects, p.actors, whole, p.gain, K).select("actor", *r6("xhat"))


@each("top_cells", then=f"""SELECT object, actor, tick, round(xhat, 6) AS xhat FROM (
  SELECT o.id AS object, a.id AS actor, c.tick, any_value(gain.g) * sum(o.weight * a.weight * c.weight) AS xhat FROM om o JOIN gain ON gain.object = o.id JOIN am a USING (topic) JOIN chat c USING (topic)
  WHERE c.tick = {N_TRAIN + 4} GROUP BY o.id, a.id, c.tick) ORDER BY xhat DESC, object, actor LIMIT 10""")
def _(p):
    return fc.top_forecasts(p.objects, p.actors, p.chat, p.gain, N_TRAIN + 4, 10, K).select("object", "actor", "tick", *r6("xhat"))


def generate_sql(replicates: str = "(SELECT 0 AS rep)") -> str:
    u = lambda salt: uniform_sql(11, "rep", "object", "entry", repr(salt))
    return f"""reps AS {replicates},
    bud AS (SELECT object, floor(count(*) * {HORIZON} / {N_TRAIN}::DOUBLE + 0.5::DOUBLE)::BIGINT AS m FROM st GROUP BY object),
    ent AS (SELECT rep, object, unnest(range(1, m + 1)) AS entry FROM bud CROSS JOIN reps WHERE m > 0),
    oc AS (SELECT object, z, count(*) AS n FROM st GROUP BY object, z), oi AS (SELECT object, z, sum(n) OVER (PARTITION BY object ORDER BY z) - n AS lo, sum(n) OVER (PARTITION BY object ORDER BY z) AS hi, sum(n) OVER (PARTITION BY object) AS total FROM oc),
    ac AS (SELECT z, actor, count(*) AS n FROM st GROUP BY z, actor), ai AS (SELECT z, actor, sum(n) OVER (PARTITION BY z ORDER BY actor) - n AS lo, sum(n) OVER (PARTITION BY z ORDER BY actor) AS hi, sum(n) OVER (PARTITION BY z) AS total FROM ac),
    tc AS (SELECT topic AS z, tick, round(weight * {fc.TICK_UNITS})::BIGINT AS n FROM chat WHERE round(weight * {fc.TICK_UNITS}) > 0),
    ti AS (SELECT z, tick, sum(n) OVER (PARTITION BY z ORDER BY tick) - n AS lo, sum(n) OVER (PARTITION BY z ORDER BY tick) AS hi, sum(n) OVER (PARTITION BY z) AS total FROM tc),
    g1 AS (SELECT rep, e.object, entry, z FROM ent e JOIN oi ON oi.object = e.object AND floor({u('topic').replace('object', 'e.object')} * total) >= lo AND floor({u('topic').replace('object', 'e.object')} * total) < hi),
    g2 AS (SELECT g1.*, actor FROM g1 JOIN ai ON ai.z = g1.z AND floor({u('actor')} * total) >= lo AND floor({u('actor')} * total) < hi),
    gen AS (SELECT g2.*, tick FROM g2 JOIN ti ON ti.z = g2.z AND floor({u('tick')} * total) >= lo AND floor({u('tick')} * total) < hi)"""


@each("generate", generate_sql(), then="SELECT object, entry, z, actor, tick FROM gen")
def _(p):
    return fc.generate_events(p.state, p.chat, N_TRAIN, HORIZON, 11)


@each("mc_mean_var", generate_sql("(SELECT unnest(range(0, 3)) AS rep)"), "day AS (SELECT z, floor(tick / 12)::BIGINT AS day, rep, count(*) AS n FROM gen GROUP BY ALL)",
    then="SELECT z, day, round(sum(n) / 3::DOUBLE, 6) AS mean, round(sum(n * n) / 3::DOUBLE - (sum(n) / 3::DOUBLE) * (sum(n) / 3::DOUBLE), 6) AS variance FROM day GROUP BY z, day")
def _(p):
    """Mean and variance over three generated sets of the events by topic and day."""
    chat = p.chat
    sets = [fc.generate_events(p.state, chat, N_TRAIN, HORIZON, 11, r).withColumn("rep", F.lit(r)) for r in range(3)]
    day = sets[0].unionByName(sets[1]).unionByName(sets[2]).groupBy("z", F.expr("tick div 12").alias("day"), "rep").agg(F.count(F.lit(1)).alias("n"))
    mean = F.sum("n") / 3.0
    return day.groupBy("z", "day").agg(F.round(mean, 6).alias("mean"), F.round(F.sum(F.col("n") * F.col("n")) / 3.0 - mean * mean, 6).alias("variance"))
