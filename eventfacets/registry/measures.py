"""Accuracy and cost measures, and the experiments' workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from eventfacets.plans import forecast as fc
from eventfacets.plans import gibbs, measures, tensor, views
from eventfacets.plans.baselines import control_mean, control_seasonal, drifting_weights, fit_long_ar, fit_sparse_ar, forecast_sparse_ar, forecast_state_space, tick_shares, track
from eventfacets.plans.multiscale import windows_geometric
from eventfacets.registry import query
from eventfacets.registry.common import CELLS_SQL, HORIZON, PERIOD, PL, Inferred, InferredSix, InferredThirty, InferredViewing, Planted, gibbs_sql, model_sql, planted_table, r6, sized, with_
from eventfacets.registry.forecast import FULL, MASS, each, generate_sql
from eventfacets.registry.methods import EV3, outlier_sql
from eventfacets.scratch import settle
from eventfacets.sources.events import K, N_TICKS, N_TRAIN, VIEWING_SQL, clicks, clicks_sql, planted_six, planted_six_sql, viewing

MODES = ["object", "actor", "tick"]
PROB = """pr AS (SELECT t.object, t.actor, t.tick, t.x, sum(o.weight * c.weight * a.weight) AS pj, sum(o.weight * c.weight) AS pt
  FROM test t JOIN om o ON o.id = t.object JOIN am a ON a.id = t.actor AND a.topic = o.topic JOIN chat c ON c.tick = t.tick AND c.topic = o.topic GROUP BY t.object, t.actor, t.tick, t.x)"""


def _prob(p, kind):
    return measures.cell_probability(p.test, p.objects, p.actors, p.chat, kind, K)


@each("perplexity_tick", CELLS_SQL, PROB, then="SELECT tick, round(exp(-sum(x * ln(pj / pt)) / sum(x)), 4) AS perplexity, sum(x)::BIGINT AS n_events FROM pr GROUP BY tick", known="a_perplexity_tick")
def _(p):
    return measures.perplexity(_prob(p, "given_object_tick"), ("tick",)).select("tick", F.round("perplexity", 4).alias("perplexity"), "n_events")


@each("perplexity_joint", CELLS_SQL, PROB, then="SELECT tick, round(exp(-sum(x * ln(pj)) / sum(x)), 3) AS perplexity, sum(x)::BIGINT AS n_events FROM pr GROUP BY tick", known="a_perplexity_joint")
def _(p):
    return measures.perplexity(_prob(p, "given_object"), ("tick",)).select("tick", F.round("perplexity", 3).alias("perplexity"), "n_events")


@each("perplexity_all", CELLS_SQL, PROB, then="SELECT round(exp(-sum(x * ln(pj / pt)) / sum(x)), 4) AS perplexity, sum(x)::BIGINT AS n_events FROM pr", known="a_perplexity_all")
def _(p):
    return measures.perplexity(_prob(p, "given_object_tick")).select(F.round("perplexity", 4).alias("perplexity"), "n_events")


# The oracle expands every cell, which shows that the factored sum is the same.
DENSE = """dense AS (SELECT o.id AS object, a.id AS actor, c.tick, any_value(g) * sum(o.weight * a.weight * c.weight) AS xhat FROM om o JOIN gain ON gain.object = o.id JOIN am a USING (topic) JOIN chat c USING (topic) GROUP BY o.id, a.id, c.tick),
er AS (SELECT tick, sum((coalesce(x, 0) - xhat) * (coalesce(x, 0) - xhat)) AS sse, count(*) AS cells FROM dense LEFT JOIN test USING (object, actor, tick) GROUP BY tick)"""


def _rmse(p):
    chat = p.chat
    est = fc.estimate_counts(p.test.drop("x"), p.objects, p.actors, chat, p.gain, K)
    return measures.rmse_individual(p.test, est, p.objects, p.actors, chat, p.gain, K)


@each("rmse_cell_tick", CELLS_SQL, DENSE, then="SELECT tick, round(sqrt(sse / cells), 6) AS rmse FROM er", known="a_rmse_cell_tick")
def _(p):
    return _rmse(p).select("tick", *r6("rmse"))


@each("rmse_cell_all", CELLS_SQL, DENSE, then="SELECT round(sqrt(sum(sse) / sum(cells)), 6) AS rmse FROM er", known="a_rmse_cell_all")
def _(p):
    return _rmse(p).agg(F.round(F.sqrt(F.avg(F.col("rmse") * F.col("rmse"))), 6).alias("rmse"))


MARGIN = f"""mt AS (SELECT actor, tick, count(*) AS x FROM planted WHERE tick >= {N_TRAIN} AND actor IN (SELECT id FROM am) GROUP BY ALL),
me AS (SELECT id AS actor, tick, sum(q * a.weight * c.weight) AS xhat FROM am a JOIN mass USING (topic) JOIN chat c USING (topic) GROUP BY id, tick),
er AS (SELECT tick, sum((coalesce(x, 0) - xhat) * (coalesce(x, 0) - xhat)) AS sse, count(*) AS cells, sum(abs(xhat - coalesce(x, 0))) AS ad, sum(xhat - coalesce(x, 0)) AS sd, sum(coalesce(x, 0)) AS sx FROM me LEFT JOIN mt USING (actor, tick) GROUP BY tick)"""


def _marginal(p):
    known = p.actors.select(F.col("id").alias("actor")).distinct()
    cells = tensor.marginal(p.cells.where(F.col("tick") >= N_TRAIN), ["actor", "tick"]).join(known, "actor", "left_semi")
    chat = p.chat
    est = fc.estimate_marginal("actor", p.objects, p.actors, chat, p.gain)
    return cells, est, measures.rmse_marginal(cells, est, p.objects, p.actors, chat, p.gain, K)


@each("rmse_user_tick", MASS, MARGIN, then="SELECT tick, round(sqrt(sse / cells), 6) AS rmse FROM er", known="a_rmse_user_tick")
def _(p):
    return _marginal(p)[2].select("tick", *r6("rmse"))


@each("rmse_user_all", MASS, MARGIN, then="SELECT round(sqrt(sum(sse) / sum(cells)), 6) AS rmse FROM er", known="a_rmse_user_all")
def _(p):
    return _marginal(p)[2].agg(F.round(F.sqrt(F.avg(F.col("rmse") * F.col("rmse"))), 6).alias("rmse"))


@each("mae_bias", MASS, MARGIN, then="SELECT round(sum(ad) / sum(cells), 6) AS mae, round(sum(sd) / sum(cells), 6) AS bias, round(sum(ad) / sum(sx), 6) AS relative FROM er", known="a_mae_bias")
def _(p):
    cells, est, _ = _marginal(p)
    return measures.mae_bias(cells, est, ("actor", "tick")).select(*r6("mae", "bias", "relative"))


TRUE_C = f"""tz AS (SELECT z AS topic, tick, count(*) AS n FROM planted WHERE tick >= {N_TRAIN} GROUP BY ALL), tn AS (SELECT topic, sum(n) AS total FROM tz GROUP BY topic),
truth AS (SELECT chat.topic, chat.tick, coalesce(tz.n, 0) / tn.total AS weight, chat.weight AS hat FROM chat JOIN tn USING (topic) LEFT JOIN tz USING (topic, tick))"""


def true_activity(p):
    """Each topic's shares of its test events by tick, zeros included."""
    test = p.all.where(F.col("tick") >= N_TRAIN)
    n = test.groupBy(F.col("z").alias("topic"), "tick").agg(F.count(F.lit(1)).alias("n"))
    total = test.groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("total"))
    return p.chat.select("topic", "tick").join(total, "topic").join(n, ["topic", "tick"], "left").select("topic", "tick", (F.coalesce("n", F.lit(0)) / F.col("total")).alias("weight"))


@each("rmse_topic", TRUE_C, then="SELECT topic, round(sqrt(avg((weight - hat) * (weight - hat))), 8) AS rmse FROM truth GROUP BY topic", known="a_rmse_topic")
def _(p):
    return measures.rmse_topic(true_activity(p), p.chat).withColumn("rmse", F.round("rmse", 8))


@query("a_work_labels", with_(PL, then="SELECT count(*) AS shared, count(*) * 8 AS per_level, 8::BIGINT AS levels FROM planted"))
def _(spark, d):
    return measures.work_labels(Planted(spark, d).cells, windows_geometric(N_TRAIN))


SWEPT = (PL, gibbs_sql(EV3, n_sweeps=2), "lab AS (SELECT s.z AS found, p.z AS truth FROM s2 s JOIN planted p USING (event_id)), ct AS (SELECT found, truth, count(*) AS n FROM lab GROUP BY ALL)")


def _labels(spark, d):
    events = planted_table(spark, d)
    cfg = sized(events)
    state = gibbs.sweeps(settle(gibbs.init_topics(events.select("event_id", *MODES), cfg), "state"), cfg, 1, 2)
    return state.select("event_id", F.col("z").alias("found")).join(events.select("event_id", F.col("z").alias("truth")), "event_id")


@query("a_purity", with_(*SWEPT, then="SELECT round(sum(best) / sum(n), 6) AS purity FROM (SELECT max(n) AS best, sum(n) AS n FROM ct GROUP BY found)"))
def _(spark, d):
    return measures.purity(_labels(spark, d)).select(*r6("purity"))


@query("a_nmi", with_(*SWEPT, """tt AS (SELECT sum(n)::DOUBLE AS total FROM ct), hf AS (SELECT -sum(n / total * ln(n / total)) AS h FROM (SELECT sum(n) AS n FROM ct GROUP BY found), tt), ht AS (SELECT -sum(n / total * ln(n / total)) AS h FROM (SELECT sum(n) AS n FROM ct GROUP BY truth), tt)""",
    then="SELECT round(mi / sqrt(hf.h * ht.h), 6) AS nmi FROM (SELECT sum(ct.n / total * ln(ct.n * total / (f.n * t.n))) AS mi FROM ct JOIN (SELECT found, sum(n)::DOUBLE AS n FROM ct GROUP BY found) f USING (found) JOIN (SELECT truth, sum(n)::DOUBLE AS n FROM ct GROUP BY truth) t USING (truth), tt), hf, ht"))
def _(spark, d):
    return measures.nmi(_labels(spark, d)).select(*r6("nmi"))


@each("flatness", f"fl AS (SELECT topic, var_pop(weight) FILTER (WHERE tick < {N_TRAIN + PERIOD}) AS v1, var_pop(weight) FILTER (WHERE tick >= {N_TICKS - PERIOD}) AS v2 FROM chat GROUP BY topic)", then="SELECT topic, round(v2 / v1, 6) AS ratio FROM fl", known="a_flatness")
def _(p):
    return measures.flatness(p.chat, PERIOD).select("topic", *r6("ratio"))


@query("a_state_rows", with_(PL, then="SELECT count(DISTINCT object) AS objects, count(DISTINCT actor) AS actors, count(DISTINCT tick) AS ticks, count(DISTINCT object) * count(DISTINCT actor) AS pairs FROM planted"))
def _(spark, d):
    n = planted_table(spark, d).agg(*(F.count_distinct(m).alias(f"{m}s") for m in MODES))
    return n.withColumn("pairs", F.col("objects") * F.col("actors"))


@query("a_fit_rmse", with_(PL, model_sql(), "cells AS (SELECT object, actor, tick, count(*) AS x FROM planted GROUP BY ALL), oc AS (SELECT object, count(*) AS n FROM planted GROUP BY object), e AS (SELECT c.object, c.actor, c.tick, c.x, any_value(oc.n) * sum(o.weight * a.weight * t.weight) AS xhat FROM cells c JOIN oc USING (object) JOIN om o ON o.id = c.object JOIN am a ON a.id = c.actor AND a.topic = o.topic JOIN cg t ON t.tick = c.tick AND t.topic = o.topic GROUP BY c.object, c.actor, c.tick, c.x)",
    then="SELECT round(sqrt(avg((x - xhat) * (x - xhat))), 6) AS rmse FROM e"))
def _(spark, d):
    p = Planted(spark, d, N_TICKS)
    gain = p.state.groupBy("object").agg(F.count(F.lit(1)).alias("g"))
    est = fc.estimate_counts(p.cells.drop("x"), p.objects, p.actors, p.times, gain, K)
    return p.cells.join(est, MODES).agg(F.round(F.sqrt(F.avg((F.col("x") - F.col("xhat")) * (F.col("x") - F.col("xhat")))), 6).alias("rmse"))


# -- workloads ---------------------------------------------------------------------------------------------------------

_TERN = "SELECT id, round(max(CASE WHEN topic = 0 THEN weight END), 6) AS w0, round(max(CASE WHEN topic = 1 THEN weight END), 6) AS w1, round(max(CASE WHEN topic = 2 THEN weight END), 6) AS w2 FROM {} GROUP BY id"
_MEM = "mem AS (SELECT a.id, a.topic, (a.n + 0.5::DOUBLE) / (sum(a.n) OVER (PARTITION BY a.id) + 1.5::DOUBLE) AS weight FROM am a)"


def _wide(m, k=K):
    return m.groupBy("id").agg(*(F.round(F.max(F.when(F.col("topic") == r, F.col("weight"))), 6).alias(f"w{r}") for r in range(k)))


@query("w_facetplot_objects", with_(PL, model_sql(), then=_TERN.format("om")))
def _(spark, d):
    return _wide(Planted(spark, d, N_TICKS).objects)


@query("w_facetplot_actors", with_(PL, model_sql(), _MEM, then=_TERN.format("mem")))
def _(spark, d):
    rows = planted_table(spark, d)
    return _wide(gibbs.membership(rows, "actor", sized(rows)))


@query("w_facetplot_time", with_(PL, model_sql(), then="SELECT topic, floor(tick / 12)::BIGINT AS day, round(sum(weight), 8) AS weight FROM cg GROUP BY ALL"))
def _(spark, d):
    return Planted(spark, d, N_TICKS).times.groupBy("topic", F.expr("tick div 12").alias("day")).agg(F.round(F.sum("weight"), 8).alias("weight"))


@query("w_daily_peaks", with_(PL, "h AS (SELECT z AS topic, tick % 12 AS slot, count(*) AS n FROM planted GROUP BY ALL)", then="SELECT topic, slot, n FROM h QUALIFY row_number() OVER (PARTITION BY topic ORDER BY n DESC, slot) <= 3"))
def _(spark, d):
    h = planted_table(spark, d).groupBy(F.col("z").alias("topic"), (F.col("tick") % 12).alias("id")).agg(F.count(F.lit(1)).alias("n"))
    return views.top_members(h, 3).select("topic", F.col("id").alias("slot"), "n")


@query("e_facetplot_objects")
def _(spark, d):
    """The facet plot of the topics that inference finds in all events."""
    return _wide(Inferred(spark, d, N_TICKS).objects)


@query("e_facetplot_actors")
def _(spark, d):
    p = Inferred(spark, d, N_TICKS)
    return _wide(gibbs.membership(p.state, "actor", p.cfg))


@query("e_facetplot_time")
def _(spark, d):
    return Inferred(spark, d, N_TICKS).times.groupBy("topic", F.expr("tick div 12").alias("day")).agg(F.round(F.sum("weight"), 8).alias("weight"))


@query("e_daily_peaks")
def _(spark, d):
    h = Inferred(spark, d, N_TICKS).state.groupBy(F.col("z").alias("topic"), (F.col("tick") % 12).alias("id")).agg(F.count(F.lit(1)).alias("n"))
    return views.top_members(h, 3).select("topic", F.col("id").alias("slot"), "n")


@query("e_weekend_share")
def _(spark, d):
    return Inferred(spark, d, N_TICKS).state.groupBy(F.col("z").alias("topic")).agg(F.round(F.avg((F.expr("tick div 12 % 7") >= 5).cast("int")), 6).alias("share"))


@query("e_outlier")
def _(spark, d):
    rows = views.membership_outliers(Inferred(spark, d, N_TICKS).objects, K, 30)
    return rows.orderBy(F.round("entropy", 6).desc(), "id").limit(5).select("id", "n", *r6("entropy"))


@query("e_agreement")
def _(spark, d):
    """How well the inferred labels agree with the planted ones."""
    p = Inferred(spark, d, N_TICKS)
    labels = p.state.select("event_id", F.col("z").alias("found")).join(p.all.select("event_id", F.col("z").alias("truth")), "event_id")
    return measures.purity(labels).crossJoin(measures.nmi(labels)).select(*r6("purity", "nmi"))


@query("w_weekend_share", with_(PL, then="SELECT z AS topic, round(avg(CASE WHEN floor(tick / 12)::BIGINT % 7 >= 5 THEN 1 ELSE 0 END), 6) AS share FROM planted GROUP BY z"))
def _(spark, d):
    return planted_table(spark, d).groupBy(F.col("z").alias("topic")).agg(F.round(F.avg((F.expr("tick div 12 % 7") >= 5).cast("int")), 6).alias("share"))


@query("w_viewing_tensor", with_(VIEWING_SQL, then="SELECT object, actor, week, count(*) AS x FROM viewing GROUP BY object, actor, week"))
def _(spark, d):
    return tensor.event_tensor(viewing(spark, d), ["object", "actor", "week"])


@query("w_select_100", with_(VIEWING_SQL, "top AS (SELECT part FROM viewing GROUP BY part ORDER BY count(*) DESC, part LIMIT 100)", then="SELECT part, actor, count(*) AS x FROM viewing WHERE part IN (SELECT part FROM top) GROUP BY part, actor"))
def _(spark, d):
    v = viewing(spark, d)
    top = v.groupBy("part").count().orderBy(F.col("count").desc(), "part").limit(100).select("part")
    return v.join(F.broadcast(top), "part", "left_semi").groupBy("part", "actor").agg(F.count(F.lit(1)).alias("x"))


@query("w_heavy_users", with_(clicks_sql(), then="SELECT actor, count(*) AS x FROM clicks GROUP BY actor ORDER BY x DESC, actor LIMIT 50"))
def _(spark, d):
    return clicks(spark, d).groupBy("actor").agg(F.count(F.lit(1)).alias("x")).orderBy(F.col("x").desc(), "actor").limit(50)


@query("w_outlier", with_(PL, model_sql(), outlier_sql("om", 30), then="SELECT id, n, round(entropy, 6) AS entropy FROM outliers ORDER BY round(entropy, 6) DESC, id LIMIT 5"))
def _(spark, d):
    rows = views.membership_outliers(Planted(spark, d, N_TICKS).objects, K, 30)
    return rows.orderBy(F.round("entropy", 6).desc(), "id").limit(5).select("id", "n", *r6("entropy"))


@each("user_tomorrow", MASS, then=f"SELECT tick, round(sum(q * a.weight * c.weight), 6) AS xhat FROM am a JOIN mass USING (topic) JOIN chat c USING (topic) WHERE id = 7 AND tick < {N_TRAIN + 12} GROUP BY tick", known="w_user_tomorrow_known")
def _(p):
    return fc.estimate_marginal("actor", p.objects, p.actors.where("id = 7"), p.chat.where(F.col("tick") < N_TRAIN + 12), p.gain).select("tick", *r6("xhat"))


@each("object_week", then=f"SELECT floor(tick / 12)::BIGINT AS day, round(sum(g * o.weight * c.weight), 6) AS xhat FROM om o JOIN gain ON gain.object = o.id JOIN chat c USING (topic) WHERE o.id = 99 AND tick < {N_TRAIN + PERIOD} GROUP BY 1", known="w_object_week_known")
def _(p):
    rows = fc.estimate_marginal("object", p.objects.where("id = 99"), p.actors, p.chat.where(F.col("tick") < N_TRAIN + PERIOD), p.gain)
    return rows.groupBy(F.expr("tick div 12").alias("day")).agg(F.round(F.sum("xhat"), 6).alias("xhat"))


@each("next_sunday", generate_sql(), then=f"SELECT object, actor, tick, count(*) AS x FROM gen WHERE tick >= {N_TRAIN + 72} AND tick < {N_TRAIN + 84} GROUP BY object, actor, tick", known="w_next_sunday_known")
def _(p):
    """Events generated for the first Sunday of the horizon."""
    rows = fc.generate_events(p.state, p.chat, N_TRAIN, HORIZON, 11)
    return rows.where((F.col("tick") >= N_TRAIN + 72) & (F.col("tick") < N_TRAIN + 84)).groupBy(*MODES).agg(F.count(F.lit(1)).alias("x"))


# Comparisons of fitted methods; what comes out is reported, whoever wins. Topic methods infer their labels from the training
# events, as the other methods must; the forms named "known" start from the true labels and are controls.


def _forecasts(p):
    y = settle(p.series, "series")  # several fits read it
    yield "multi-scale", fc.multi_scale(p.n).forecast(y, p.horizon)
    yield "multi-scale, literal", fc.Forecaster((fc.Design(tuple(windows_geometric(p.n)), 5),)).forecast(y, p.horizon)
    yield "single-scale", fc.single_scale(40).forecast(y, p.horizon)
    yield "tracker", track(tick_shares(p.state), p.n, p.horizon)
    yield "constant", y.groupBy("topic").agg(F.avg("weight").alias("weight")).crossJoin(p.spark.range(p.n, p.n + p.horizon).withColumnRenamed("id", "tick")).select("topic", "tick", "weight")
    yield "seasonal", fc.seasonal_profile(y, p.period, p.n, p.horizon)


def _major_forecast(p):
    """RMSE of the two major topics' activity over the test weeks, and whether a forecast went flat."""
    major = views.major_topics(p.state, 2).select("topic")
    out = None
    for name, chat in _forecasts(p):
        chat = fc.rescale_horizon(chat)
        rows = measures.rmse_topic(true_activity(p), chat).join(measures.flatness(chat, PERIOD), "topic").join(major, "topic", "left_semi").select(F.lit(name).alias("method"), "topic", *r6("rmse", "ratio"))
        out = rows if out is None else out.unionByName(rows)
    return out


def _perplexity_compare(p):
    out = None
    for name, chat in _forecasts(p):
        chat = fc.rescale_horizon(chat.withColumn("weight", F.greatest("weight", F.lit(1e-6))))
        rows = measures.perplexity(measures.cell_probability(p.test, p.objects, p.actors, chat, "given_object", p.k)).select(F.lit(name).alias("method"), F.round("perplexity", 3).alias("perplexity"))
        out = rows if out is None else out.unionByName(rows)
    objects, actors, flat = _drifting(p)
    return _of(out, "drifting topics", measures.perplexity(measures.cell_probability(p.test, objects, actors, flat, "given_object", p.k)).select(F.round("perplexity", 3).alias("perplexity")))


def _drifting(p):
    """objects, actors and a constant forecast of topics that drift with recent events, frozen at the last training tick."""
    decay = 0.95
    objects, actors = (drifting_weights(p.state, m, p.n, decay, p.cfg.prior(m), p.k) for m in ("object", "actor"))
    flat = p.spark.range(p.k * p.horizon).select(F.expr(f"cast(id div {p.horizon} as int)").alias("topic"), (F.col("id") % p.horizon + p.n).alias("tick"), F.lit(1.0 / p.horizon).alias("weight"))
    return objects, actors, flat


def _of(out, name, rows):
    rows = rows.select(F.lit(name).alias("method"), *rows.columns)
    return rows if out is None else out.unionByName(rows)


def _overall(rows, by):
    """rmse of rows of tick, sse and cells: by tick, or over all."""
    return rows.groupBy(*by).agg(F.sqrt(F.sum("sse") / F.sum("cells")).alias("rmse")).select(*by, *r6("rmse"))


def _rmse_compare(p, by=()):
    """RMSE over actor by tick of the test weeks: topic forecasts, autoregression and state space by actor, and controls."""
    spark = p.spark
    known = p.actors.select(F.col("id").alias("actor")).distinct()
    users = tensor.marginal(p.cells, ["actor", "tick"]).join(known, "actor", "left_semi")
    train, test = tensor.split(users, p.n)
    grid = known.crossJoin(F.broadcast(spark.range(p.n, p.n + p.horizon).withColumnRenamed("id", "tick")))
    estimates = [(name, fc.estimate_marginal("actor", p.objects, p.actors, fc.rescale_horizon(chat), p.gain)) for name, chat in _forecasts(p)]
    objects, actors, flat = _drifting(p)
    estimates += [
        ("drifting topics", fc.estimate_marginal("actor", objects, actors, flat, p.gain)),
        ("autoregression", forecast_sparse_ar(train, fit_long_ar(train, ("actor",), 40, p.n), ("actor",), p.n, p.horizon)),
        ("autoregression, 12 lags", forecast_sparse_ar(train, fit_sparse_ar(train, ("actor",), 12, p.n, 8, 1e-3), ("actor",), p.n, p.horizon)),
        ("state space", forecast_state_space(users, "actor", p.n, p.horizon, 5)),
        ("state space, not centred", forecast_state_space(users, "actor", p.n, p.horizon, 5, centre=False)),
        ("mean by actor", grid.join(control_mean(users, ("actor",), p.n), "actor")),
        ("last week by actor", control_seasonal(users, ("actor",), p.n, p.horizon, p.period)),
    ]
    out = None
    for name, est in estimates:
        off = F.coalesce("xhat", F.lit(0.0)) - F.coalesce("x", F.lit(0))
        rows = grid.join(est, ["actor", "tick"], "left").join(test, ["actor", "tick"], "left").groupBy("tick").agg(F.sum(off * off).alias("sse"), F.count(F.lit(1)).alias("cells"))
        out = _of(out, name, _overall(rows, by))
    return out


def _rmse_individual(p, by=()):
    """RMSE over object by actor by tick of the test weeks, every cell of known objects and actors: topic forecasts, autoregression and state space by pair, and nothing at all."""
    keys, test = ["object", "actor"], p.test
    train = p.cells.where(F.col("tick") < p.n)
    cells = p.objects.select("id").distinct().count() * p.actors.select("id").distinct().count()
    out = None
    chats = [(name, p.objects, p.actors, fc.rescale_horizon(chat)) for name, chat in _forecasts(p)] + [("drifting topics", *_drifting(p))]
    for name, objects, actors, chat in chats:
        est = fc.estimate_counts(test.drop("x"), objects, actors, chat, p.gain, p.k)
        rows = measures.rmse_individual(test, est, objects, actors, chat, p.gain, p.k).select("tick", "sse", F.lit(cells).alias("cells"))
        out = _of(out, name, _overall(rows, by))
    paired = train.select(F.struct(*keys).alias("pair"), "tick", "x")
    space = forecast_state_space(paired, "pair", p.n, p.horizon, 5).select("pair.object", "pair.actor", "tick", "xhat")
    ticks = p.spark.range(p.n, p.n + p.horizon).withColumnRenamed("id", "tick")
    pairs = [("autoregression", forecast_sparse_ar(train, fit_long_ar(train, keys, 40, p.n), keys, p.n, p.horizon)), ("state space", space), ("nothing", space.limit(0))]
    for name, est in pairs:  # pairs that never occurred in training forecast 0
        off = F.coalesce("xhat", F.lit(0.0)) - F.coalesce("x", F.lit(0))
        rows = est.join(test, [*keys, "tick"], "full").groupBy("tick").agg(F.sum(off * off).alias("sse"))
        rows = ticks.join(rows, "tick", "left").select("tick", F.coalesce("sse", F.lit(0.0)).alias("sse"), F.lit(cells).alias("cells"))
        out = _of(out, name, _overall(rows, by))
    return out


def _perplexity_ticks(p):
    """Perplexity of each test tick, of the forecaster, its ablation, and topics that drift and stop."""
    out = None
    chats = [(name, p.objects, p.actors, fc.rescale_horizon(chat.withColumn("weight", F.greatest("weight", F.lit(1e-6))))) for name, chat in _forecasts(p) if name in ("multi-scale", "single-scale", "tracker")]
    for name, objects, actors, chat in [*chats, ("drifting topics", *_drifting(p))]:
        rows = measures.perplexity(measures.cell_probability(p.test, objects, actors, chat, "given_object", p.k), ("tick",)).select("tick", F.round("perplexity", 3).alias("perplexity"))
        out = _of(out, name, rows)
    return out


for _name, _compare in (("w_major_forecast", _major_forecast), ("w_perplexity_compare", _perplexity_compare), ("w_rmse_compare", _rmse_compare), ("w_rmse_individual", _rmse_individual), ("w_perplexity_tick", _perplexity_ticks),
                        ("w_rmse_compare_tick", lambda p: _rmse_compare(p, ("tick",))), ("w_rmse_individual_tick", lambda p: _rmse_individual(p, ("tick",)))):
    query(_name)(lambda spark, d, compare=_compare: compare(Inferred(spark, d)))
    query(f"{_name}_known")(lambda spark, d, compare=_compare: compare(Planted(spark, d)))


#: The experiments' other settings: thirty topics, and the second log.
for _name, _model in (("k30", InferredThirty), ("viewing", InferredViewing)):
    query(f"w_rmse_compare_{_name}")(lambda spark, d, model=_model: _rmse_compare(model(spark, d)))
    query(f"w_perplexity_tick_{_name}")(lambda spark, d, model=_model: _perplexity_ticks(model(spark, d)))


@query("m_planted_six", with_(PL, planted_six_sql(), then="SELECT event_id, actor, z, object, tick FROM six"))
def _(spark, d):
    return planted_six(spark, d)


def _all(model, spark, d):
    """A model of all ticks, for views."""
    return model(spark, d, model.total)


for _name, _model in (("six", InferredSix), ("viewing", InferredViewing)):
    query(f"e_facetplot_objects_{_name}")(lambda spark, d, model=_model: _wide(_all(model, spark, d).objects, model.k))
    query(f"e_facetplot_time_{_name}")(lambda spark, d, model=_model: views.profile(_all(model, spark, d).times, model.period).withColumn("weight", F.round("weight", 8)))


@query("e_daily_shape_six")
def _(spark, d):
    """The share of each topic's events by slot of the day, of six inferred topics."""
    return views.profile(_all(InferredSix, spark, d).times, 12).withColumn("weight", F.round("weight", 8))


@query("e_agreement_six")
def _(spark, d):
    p = _all(InferredSix, spark, d)
    labels = p.state.select("event_id", F.col("z").alias("found")).join(p.all.select("event_id", F.col("z").alias("truth")), "event_id")
    return measures.purity(labels).crossJoin(measures.nmi(labels)).select(*r6("purity", "nmi"))


@query("e_outlier_viewing")
def _(spark, d):
    """The parts of the second log whose membership lies farthest from any one topic."""
    rows = views.membership_outliers(_all(InferredViewing, spark, d).objects, K, 10)
    return rows.orderBy(F.round("entropy", 6).desc(), "id").limit(5).select("id", "n", *r6("entropy"))
