"""Tensors, topic inference, multi-scale matrices and views."""

from __future__ import annotations

from pyspark.sql import functions as F

from eventfacets.plans import gibbs, multiscale, tensor, views
from eventfacets.registry import query
from eventfacets.registry.common import CFG, EV3, PL, Planted, gibbs_sql, model_sql, planted_table, r6, sized, with_
from eventfacets.scratch import settle
from eventfacets.sources.events import HOUR, K, N_TICKS, VIEWING_SQL, clicks, clicks_sql, load, viewing

CL = clicks_sql()
MODES = ["object", "actor", "tick"]


@query("m_tick_hour", "SELECT event_id, floor(epoch(ts - TIMESTAMP '2024-01-01') / 3600)::BIGINT AS tick FROM events")
def _(spark, d):
    return tensor.with_tick(load(spark, d, "events"), length_s=HOUR).select("event_id", "tick")


@query("m_tick_2h", with_(CL, then="SELECT event_id, tick FROM clicks"))
def _(spark, d):
    return clicks(spark, d).select("event_id", "tick")


@query("m_tensor_3way", with_(CL, then="SELECT object, actor, tick, count(*) AS x FROM clicks GROUP BY ALL"))
def _(spark, d):
    return tensor.event_tensor(clicks(spark, d), MODES)


@query("m_tensor_4way", with_(CL, then="SELECT object, actor, extra, tick, count(*) AS x FROM clicks GROUP BY ALL"))
def _(spark, d):
    return tensor.event_tensor(clicks(spark, d), ["object", "actor", "extra", "tick"])


@query("m_tensor_weighted", with_(VIEWING_SQL, then="SELECT object, actor, month, sum(weight)::BIGINT AS x FROM viewing GROUP BY object, actor, month"))
def _(spark, d):
    return tensor.event_tensor(viewing(spark, d), ["object", "actor", "month"], "weight")


@query("m_dict_objects", with_(CL, then="SELECT object, row_number() OVER (ORDER BY object) - 1 AS id FROM (SELECT DISTINCT object FROM clicks)"))
def _(spark, d):
    return tensor.encode_mode(clicks(spark, d), "object")


@query("m_tensor_profile", with_(CL, "c AS (SELECT object, actor, tick, count(*) AS x FROM clicks GROUP BY ALL)", then="""
SELECT count(DISTINCT object) AS n_object, count(DISTINCT actor) AS n_actor, count(DISTINCT tick) AS n_tick, sum(x)::BIGINT AS n_events, count(*) AS n_cells, max(x) AS max_x,
  round(count(*) / (count(DISTINCT object)::DOUBLE * count(DISTINCT actor) * count(DISTINCT tick)), 9) AS density FROM c"""))
def _(spark, d):
    return tensor.tensor_profile(tensor.event_tensor(clicks(spark, d), MODES), MODES).withColumn("density", F.round("density", 9))


@query("m_marginal_user", with_(CL, then="SELECT actor, tick, count(*) AS x FROM clicks GROUP BY ALL"))
def _(spark, d):
    return tensor.marginal(tensor.event_tensor(clicks(spark, d), MODES), ["actor", "tick"])


@query("m_marginal_cube", with_(CL, then="SELECT object, extra, count(*) AS x, grouping_id(object, extra)::BIGINT AS gid FROM clicks GROUP BY CUBE (object, extra)"))
def _(spark, d):
    return tensor.marginal_cube(tensor.event_tensor(clicks(spark, d), ["object", "extra"]), ["object", "extra"])


@query("m_object_rate", with_(CL, then="SELECT object, count(*) AS total, round(count(*) / 360.0::DOUBLE, 6) AS xbar FROM clicks GROUP BY object"))
def _(spark, d):
    return tensor.object_rates(tensor.event_tensor(clicks(spark, d), MODES), N_TICKS).select("object", "total", *r6("xbar"))


# -- sweeps ------------------------------------------------------------------------------------------------------------


def _start(spark, d):
    events = planted_table(spark, d).select("event_id", *MODES)
    cfg = sized(events)
    return settle(gibbs.spread(gibbs.init_topics(events, cfg), "event_id"), "state"), cfg


@query("m_planted", with_(PL, then="SELECT event_id, actor, z, object, tick FROM planted"))
def _(spark, d):
    return planted_table(spark, d)


@query("m_gibbs_init", with_(PL, gibbs_sql(EV3, n_sweeps=0), then="SELECT event_id, z FROM s0"))
def _(spark, d):
    return _start(spark, d)[0].select("event_id", "z")


for _mode in MODES:
    query(f"m_counts_{'time' if _mode == 'tick' else _mode}", with_(PL, then=f"SELECT {_mode} AS id, z AS topic, count(*) AS n FROM planted GROUP BY ALL"))(lambda spark, d, m=_mode: gibbs.counts_long(planted_table(spark, d), m))


@query("m_gibbs_conditional", with_(PL, gibbs_sql(EV3, n_sweeps=0), then="SELECT event_id, round(w0 / (w0 + w1 + w2), 6) AS p0, round(w1 / (w0 + w1 + w2), 6) AS p1, round(w2 / (w0 + w1 + w2), 6) AS p2 FROM w0"))
def _(spark, d):
    return gibbs.topic_conditional(*_start(spark, d)).select("event_id", *r6("p0", "p1", "p2"))


@query("m_gibbs_sweep1", with_(PL, gibbs_sql(EV3, n_sweeps=1), then="SELECT event_id, z FROM s1"))
def _(spark, d):
    state, cfg = _start(spark, d)
    return gibbs.sweep_synchronous(state, cfg, 1).select("event_id", "z")


@query("m_gibbs_sweep2", with_(PL, gibbs_sql(EV3, n_sweeps=2), then="SELECT event_id, z FROM s2"))
def _(spark, d):
    state, cfg = _start(spark, d)
    return gibbs.sweeps(state, cfg, 1, 2).select("event_id", "z")


_MODES4 = ("object", "actor", "extra", "tick")


@query("m_gibbs4_sweep1", with_(CL, gibbs_sql("SELECT event_id, object, actor, extra, tick FROM clicks", _MODES4, 1), then="SELECT event_id, z FROM s1"))
def _(spark, d):
    events = clicks(spark, d).select("event_id", *_MODES4)
    cfg = gibbs.with_sizes(events, gibbs.FacetConfig(k=K, actor_modes=("actor", "extra"), n_ticks=N_TICKS))
    return gibbs.sweep_synchronous(settle(gibbs.spread(gibbs.init_topics(events, cfg), "event_id"), "state"), cfg, 1).select("event_id", "z")


@query("m_loglik", with_(PL, gibbs_sql(EV3, n_sweeps=0), f"""v AS (SELECT count(DISTINCT actor) AS v FROM ev)""", then="""
SELECT count(*) AS n_events, round(sum(ln((""" + " + ".join(f"(o.n{r} + 0.5::DOUBLE) * ((a.n{r} + 0.1::DOUBLE) / (t.n{r} + 0.1::DOUBLE * v)) * ((c.n{r} + 0.1::DOUBLE) / (t.n{r} + 36.0::DOUBLE))" for r in range(K)) + """)
  / (o.n0 + o.n1 + o.n2 + 1.5::DOUBLE))), 3) AS loglik
FROM s0 s JOIN c0_object o USING (object) JOIN c0_actor a USING (actor) JOIN c0_tick c USING (tick) CROSS JOIN t0 t CROSS JOIN v"""))
def _(spark, d):
    return gibbs.log_likelihood(*_start(spark, d)).select("n_events", F.round("loglik", 3).alias("loglik"))


@query("m_fit_synchronous")
def _(spark, d):
    """Groups of the objects after ten synchronous sweeps."""
    return gibbs.fit_facets(planted_table(spark, d).select("event_id", *MODES), CFG, sweeps=10).groups("object")


@query("m_fit_partitioned")
def _(spark, d):
    return gibbs.fit_facets(planted_table(spark, d).select("event_id", *MODES), CFG, sweeps=3, kind="partitioned").groups("object")


@query("m_fit_cells")
def _(spark, d):
    cells = tensor.event_tensor(planted_table(spark, d), MODES)
    return gibbs.fit_cells(cells, sized(planted_table(spark, d)), 2).groupBy("object").agg(*(F.sum(F.get("zc", F.lit(r))).alias(f"n{r}") for r in range(K)))


# -- estimates and levels ----------------------------------------------------------------------------------------------

MODEL = model_sql()
for _name, _mode, _cte in (("object", "object", "om"), ("actor", "actor", "am"), ("time", "tick", "cm")):

    def _est(spark, d, m=_mode):
        rows = planted_table(spark, d)
        return gibbs.estimate(rows, m, sized(rows)).select("id", "topic", "n", F.round("weight", 9).alias("weight"))

    query(f"m_est_{_name}", with_(PL, MODEL, then=f"SELECT id, topic, n, round(weight, 9) AS weight FROM {_cte}"))(_est)

_RUN = "ps AS (SELECT topic, tick, sum(weight) OVER (PARTITION BY topic ORDER BY tick) AS upto FROM cg)"


def level_sql(windows: list[int], pad: str = "available") -> str:
    values = ", ".join(f"({h}, {w})" for h, w in enumerate(windows))
    over = "least(l.length, p.tick + 1)" if pad == "available" else "l.length"
    return f"""{_RUN}, lv(level, length) AS (VALUES {values}),
    levels AS (SELECT l.level, p.topic, p.tick, (p.upto - coalesce(q.upto, 0)) / {over} AS weight FROM ps p CROSS JOIN lv l LEFT JOIN ps q ON q.topic = p.topic AND q.tick = p.tick - l.length)"""


GEOMETRIC, CALENDAR = multiscale.windows_geometric(168), multiscale.windows_calendar(2)


@query("m_scale_geometric", with_(PL, MODEL, level_sql(GEOMETRIC), then="SELECT level, topic, tick, round(weight, 9) AS weight FROM levels"))
def _(spark, d):
    return multiscale.scale_up(Planted(spark, d, N_TICKS).times, GEOMETRIC).withColumn("weight", F.round("weight", 9))


@query("m_scale_calendar", with_(PL, MODEL, level_sql(CALENDAR, "zero"), then="SELECT level, topic, tick, round(weight, 9) AS weight FROM levels"))
def _(spark, d):
    return multiscale.scale_up(Planted(spark, d, N_TICKS).times, CALENDAR, "zero").withColumn("weight", F.round("weight", 9))


@query("m_scale_any", with_(PL, MODEL, _RUN, then="SELECT p.topic, p.tick, round(p.upto - coalesce(q.upto, 0), 9) AS weight FROM ps p LEFT JOIN ps q ON q.topic = p.topic AND q.tick = p.tick - 30"))
def _(spark, d):
    return multiscale.scale_at(Planted(spark, d, N_TICKS).times, 30).withColumn("weight", F.round("weight", 9))


_WINDOWS = ("w AS (SELECT level, length, floor(tick / length) AS place, sum(x) AS x FROM tk CROSS JOIN lv GROUP BY ALL)",)
_TOTALS = "SELECT level::BIGINT AS level, length::BIGINT AS length, count(*) AS windows, max(x)::BIGINT AS busiest FROM w GROUP BY level, length"


@query("m_windows_geometric", with_(CL, "tk AS (SELECT tick, count(*) AS x FROM clicks GROUP BY tick)", "lv AS (SELECT h AS level, (2 ** h)::BIGINT AS length FROM (SELECT unnest(range(0, 62)) AS h) WHERE 2 ** h <= (SELECT max(tick) + 1 FROM tk))", *_WINDOWS, then=_TOTALS))
def _(spark, d):
    """Lengths up to that of the log, and what its windows of each length hold."""
    ticks = settle(tensor.event_tensor(clicks(spark, d), ["tick"]), "ticks")
    n = (ticks.agg(F.max("tick")).first()[0] or 0) + 1
    return multiscale.window_totals(ticks, multiscale.windows_geometric(n) if n > 0 else [])


@query("m_windows_calendar", with_(clicks_sql(HOUR), "tk AS (SELECT tick, count(*) AS x FROM clicks GROUP BY tick)", "lv(level, length) AS (VALUES (0, 1), (1, 24), (2, 168), (3, 720))", *_WINDOWS, then=_TOTALS))
def _(spark, d):
    """Hours, days, weeks and months of the log, and what its windows of each length hold."""
    return multiscale.window_totals(tensor.event_tensor(clicks(spark, d, HOUR), ["tick"]), multiscale.windows_calendar(1))


@query("m_coarse_tensor", with_(PL, then="SELECT object, actor, floor(tick / 12)::BIGINT AS tick, count(*) AS x FROM planted GROUP BY ALL"))
def _(spark, d):
    return tensor.event_tensor(planted_table(spark, d).withColumn("tick", F.expr("tick div 12")), MODES)


@query("m_tumbled_levels", with_(PL, MODEL, then="SELECT topic, floor(tick / 12)::BIGINT AS tick, round(sum(weight), 9) AS weight FROM cg GROUP BY ALL"))
def _(spark, d):
    return multiscale.tumble(Planted(spark, d, N_TICKS).times, 12).withColumn("weight", F.round("weight", 9))


# -- views -------------------------------------------------------------------------------------------------------------


@query("m_groups_object", with_(PL, MODEL, then="SELECT id, topic FROM om QUALIFY row_number() OVER (PARTITION BY id ORDER BY weight DESC, topic) = 1"))
def _(spark, d):
    return views.groups(Planted(spark, d, N_TICKS).objects)


_MEMBER = "mem AS (SELECT a.id, a.topic, (a.n + 0.5::DOUBLE) / (sum(a.n) OVER (PARTITION BY a.id) + 1.5::DOUBLE) AS weight FROM am a)"


@query("m_groups_actor", with_(PL, MODEL, _MEMBER, then="SELECT id, topic FROM mem QUALIFY row_number() OVER (PARTITION BY id ORDER BY weight DESC, topic) = 1"))
def _(spark, d):
    rows = planted_table(spark, d)
    return views.groups(gibbs.membership(rows, "actor", sized(rows)))


@query("m_actor_membership", with_(PL, MODEL, _MEMBER, then="SELECT id, topic, round(weight, 9) AS weight FROM mem"))
def _(spark, d):
    rows = planted_table(spark, d)
    return gibbs.membership(rows, "actor", sized(rows)).withColumn("weight", F.round("weight", 9))


@query("m_top_objects", with_(PL, MODEL, then="SELECT topic, rank, id, n FROM (SELECT topic, id, n, row_number() OVER (PARTITION BY topic ORDER BY n DESC, id) AS rank FROM om) WHERE rank <= 10"))
def _(spark, d):
    return views.top_members(Planted(spark, d, N_TICKS).objects, 10).select("topic", "rank", "id", "n")


def ternary_sql(cte: str) -> str:
    return f"""SELECT id, round(w1 * -sqrt(3::DOUBLE) / 2 + w2 * sqrt(3::DOUBLE) / 2, 6) + 0 AS px, round(w0 - 0.5::DOUBLE * w1 - 0.5::DOUBLE * w2, 6) + 0 AS py
    FROM (SELECT id, max(CASE WHEN topic = 0 THEN weight END) AS w0, max(CASE WHEN topic = 1 THEN weight END) AS w1, max(CASE WHEN topic = 2 THEN weight END) AS w2 FROM {cte} GROUP BY id)"""


def _point(df):
    return df.select("id", *((F.round(c, 6) + 0).alias(c) for c in ("px", "py")))


@query("m_ternary_object", with_(PL, MODEL, then=ternary_sql("om")))
def _(spark, d):
    return _point(views.ternary(Planted(spark, d, N_TICKS).objects))


@query("m_ternary_actor", with_(PL, MODEL, _MEMBER, then=ternary_sql("mem")))
def _(spark, d):
    rows = planted_table(spark, d)
    return _point(views.ternary(gibbs.membership(rows, "actor", sized(rows))))


@query("m_timeline", with_(PL, MODEL, then="SELECT topic, tick, round(weight, 9) AS weight FROM cg"))
def _(spark, d):
    return Planted(spark, d, N_TICKS).times.withColumn("weight", F.round("weight", 9))


@query("m_major_topics", with_(PL, then="SELECT z AS topic, count(*) AS n FROM planted GROUP BY z ORDER BY n DESC, topic LIMIT 2"))
def _(spark, d):
    return views.major_topics(planted_table(spark, d), 2)


@query("m_profile_hour", with_(PL, MODEL, then="SELECT topic, tick % 12 AS slot, round(sum(weight), 9) AS weight FROM cg GROUP BY ALL"))
def _(spark, d):
    return views.profile(Planted(spark, d, N_TICKS).times, 12).withColumn("weight", F.round("weight", 9))


@query("m_profile_dow", with_(PL, MODEL, then="SELECT topic, floor(tick / 12)::BIGINT % 7 AS slot, round(sum(weight), 9) AS weight FROM cg GROUP BY ALL"))
def _(spark, d):
    return views.profile(Planted(spark, d, N_TICKS).times, 7, 12).withColumn("weight", F.round("weight", 9))


@query("m_raw_series", with_(PL, f"""own AS (SELECT actor, tick FROM planted WHERE object = 0),
pick AS (SELECT actor FROM (SELECT DISTINCT actor FROM own) ORDER BY ('0x' || substr(md5(concat_ws('|', '7', actor, 'raw')), 1, 12))::BIGINT, actor LIMIT 100)""",
    then="SELECT actor, tick, count(*) AS x FROM own WHERE actor IN (SELECT actor FROM pick) GROUP BY ALL"))
def _(spark, d):
    return views.raw_series(tensor.event_tensor(planted_table(spark, d), MODES), 0, 100, 7)


_S3 = "(sqrt(3::DOUBLE) / 2)"


def outlier_sql(cte: str, least: int) -> str:
    dist = []
    for vx, vy in (("0::DOUBLE", "1::DOUBLE"), (f"(-{_S3})", "(-0.5::DOUBLE)"), (_S3, "(-0.5::DOUBLE)")):
        along = f"greatest(0::DOUBLE, least(1::DOUBLE, px * {vx} + py * {vy}))"
        dist.append(f"sqrt((px - {along} * {vx}) * (px - {along} * {vx}) + (py - {along} * {vy}) * (py - {along} * {vy}))")
    return f"""ow AS (SELECT id, sum(n)::BIGINT AS n, max(CASE WHEN topic = 0 THEN weight END) AS w0, max(CASE WHEN topic = 1 THEN weight END) AS w1, max(CASE WHEN topic = 2 THEN weight END) AS w2 FROM {cte} GROUP BY id HAVING sum(n) >= {least}),
    op AS (SELECT *, (w2 - w1) * {_S3} AS px, w0 - 0.5::DOUBLE * (w1 + w2) AS py FROM ow),
    outliers AS (SELECT id, n, -(w0 * ln(w0) + w1 * ln(w1) + w2 * ln(w2)) AS entropy, least({', '.join(dist)}) AS spoke FROM op)"""


@query("m_outlier_object", with_(PL, MODEL, outlier_sql("om", 30), then="SELECT id, n, round(entropy, 6) AS entropy, round(spoke, 6) AS spoke FROM outliers"))
def _(spark, d):
    return views.membership_outliers(Planted(spark, d, N_TICKS).objects, K, 30).select("id", "n", *r6("entropy", "spoke"))


_UT = "ut AS (SELECT actor, tick, count(*) AS x FROM planted GROUP BY ALL), ex AS (SELECT a.id AS actor, c.tick, sum(nz.n_topic * a.weight * c.weight) AS xhat FROM am a JOIN cg c USING (topic) JOIN nz USING (topic) GROUP BY a.id, c.tick)"


@query("m_residual_top", with_(PL, MODEL, _UT, then="""SELECT actor, tick, coalesce(x, 0) AS x, round(xhat, 6) AS xhat, round((coalesce(x, 0) - xhat) / sqrt(xhat + 0.5::DOUBLE), 6) AS score
FROM ex LEFT JOIN ut USING (actor, tick) ORDER BY round(abs((coalesce(x, 0) - xhat) / sqrt(xhat + 0.5::DOUBLE)), 6) DESC, actor, tick LIMIT 20"""))
def _(spark, d):
    p = Planted(spark, d, N_TICKS)
    total = p.state.groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n_topic"))
    c = p.times.select("topic", "tick", F.col("weight").alias("c"))
    expected = p.actors.join(F.broadcast(total), "topic").join(F.broadcast(c), "topic").groupBy(F.col("id").alias("actor"), "tick").agg(F.sum(F.col("n_topic") * F.col("weight") * F.col("c")).alias("xhat"))
    rows = views.residuals(tensor.marginal(p.cells, ["actor", "tick"]), expected, ["actor", "tick"])
    return rows.orderBy(F.round(F.abs("score"), 6).desc(), "actor", "tick").limit(20).select("actor", "tick", "x", *r6("xhat", "score"))


@query("m_reconstruct", with_(PL, MODEL, "cells AS (SELECT object, actor, tick, count(*) AS x FROM planted GROUP BY ALL), oc AS (SELECT object, count(*) AS n FROM planted GROUP BY object)", then="""
SELECT c.object, c.actor, c.tick, round(any_value(oc.n) * sum(o.weight * a.weight * t.weight), 6) AS xhat
FROM cells c JOIN oc USING (object) JOIN om o ON o.id = c.object JOIN am a ON a.id = c.actor AND a.topic = o.topic JOIN cg t ON t.tick = c.tick AND t.topic = o.topic GROUP BY c.object, c.actor, c.tick"""))
def _(spark, d):
    from eventfacets.plans.forecast import estimate_counts

    p = Planted(spark, d, N_TICKS)
    gain = p.state.groupBy("object").agg(F.count(F.lit(1)).alias("g"))
    return estimate_counts(p.cells.drop("x"), p.objects, p.actors, p.times, gain, K).select("object", "actor", "tick", *r6("xhat"))


# -- the generative model, functions for SQL, and streams ---------------------------------------------------------------


@query("m_prior_events")
def _(spark, d):
    """Events drawn from the generative model with the log's objects, their numbers of events, and its actors and ticks."""
    from eventfacets.sources.prior import prior_log

    return prior_log(clicks(spark, d), N_TICKS, K)


@query("m_prior_source")
def _(spark, d):
    """The same draws through the data source."""
    from eventfacets.sources.prior import prior_source_log

    return prior_source_log(clicks(spark, d), N_TICKS, K)


@query("u_sql_functions", "SELECT event_id, floor(epoch(ts - TIMESTAMP '2024-01-01') / 3600)::BIGINT AS tick, ('0x' || substr(md5(concat_ws('|', '5', event_id)), 1, 12))::BIGINT / 281474976710656::DOUBLE AS u FROM events")
def _(spark, d):
    from eventfacets.functions.udfs import register

    register(spark)
    load(spark, d, "events").createOrReplaceTempView("events")
    return spark.sql("SELECT event_id, facet_tick(ts, 3600) AS tick, facet_uniform(5, CAST(event_id AS STRING)) AS u FROM events")


@query("u_windows_udtf", "SELECT h::INTEGER AS level, (2 ** h)::INTEGER AS length FROM (SELECT unnest(range(0, 8)) AS h)")
def _(spark, d):
    from eventfacets.functions.udfs import register

    register(spark)
    return spark.sql("SELECT * FROM windows_geometric(168, 2)")


@query("s_fold_in")
def _(spark, d):
    """Objects of the test weeks folded into the actor and time matrices of the first two."""
    from eventfacets.streaming.ingest import fold_in

    p = Planted(spark, d)
    return fold_in(p.test, p.actors, p.chat, K)


@query("s_stream_tensor", with_(CL, then="SELECT object, actor, tick, count(*) AS x FROM clicks GROUP BY ALL"))
def _(spark, d):
    """The tensor from the events read as a stream, which equals the batch."""
    from eventfacets.scratch import shared_path
    from eventfacets.streaming import ingest

    chunks, out, mark = shared_path(spark, "chunks"), shared_path(spark, "increments"), shared_path(spark, "stream")
    load(spark, d, "events").repartitionByRange(4, "event_id").write.parquet(chunks)
    stream = ingest.event_stream(spark, chunks, 4, "40 days").select("event_id", "ts", "object", "actor")
    ingest.write_increments(stream, out, mark).awaitTermination()
    rows = spark.read.parquet(out).withColumn("tick", F.floor(F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp"), "ts") / 7200).cast("long"))
    return tensor.event_tensor(rows, MODES)
