"""Baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from eventfacets.plans import baselines as bl
from eventfacets.plans import gibbs, tensor
from eventfacets.registry import query
from eventfacets.registry.common import HORIZON, PERIOD, PL, Planted, gibbs_sql, model_sql, planted_table, r6, with_
from eventfacets.scratch import settle
from eventfacets.sources.events import K, N_TICKS, N_TRAIN

TR = f"tr AS (SELECT object, actor, tick, count(*) AS x FROM planted WHERE tick < {N_TRAIN} GROUP BY ALL)"


def _train(spark, d, keys):
    return tensor.event_tensor(planted_table(spark, d).where(F.col("tick") < N_TRAIN), [*keys, "tick"])


def ar_sql(keys: str, lags: int, source: str) -> str:
    """Least squares on the dense grid of the series that occur: sums for one or two lags."""
    lag = ", ".join(f"lag(x, {i}) OVER w AS x{i}" for i in range(1, lags + 1))
    return f"""sr AS (SELECT {keys}, tick, sum(x) AS x FROM {source} GROUP BY ALL),
    grid AS (SELECT DISTINCT {keys}, t.tick FROM sr CROSS JOIN (SELECT unnest(range({N_TRAIN})) AS tick) t),
    dn AS (SELECT {keys}, grid.tick, coalesce(sr.x, 0)::DOUBLE AS x FROM grid LEFT JOIN sr USING ({keys}, tick)),
    lg AS (SELECT {keys}, tick, x AS y, {lag} FROM dn WINDOW w AS (PARTITION BY {keys} ORDER BY tick))"""


_AR1 = """SELECT {keys}, round((sy - b * s1) / m, 6) AS a, round(b, 6) AS b1 FROM (SELECT *, coalesce((m * s1y - s1 * sy) / nullif(m * s11 - s1 * s1, 0), 0) AS b FROM (
SELECT {keys}, count(*) AS m, sum(x1) AS s1, sum(y) AS sy, sum(x1 * x1) AS s11, sum(x1 * y) AS s1y FROM lg WHERE x1 IS NOT NULL GROUP BY {keys}))"""


#: The lagged sums of every pair that occurs, from its cells alone: what a dense grid of pairs and ticks would give.
PAIR1 = f"""one AS (SELECT object, actor, {N_TRAIN - 1} AS m, coalesce(sum(x) FILTER (WHERE tick >= 1), 0) AS sy, coalesce(sum(x) FILTER (WHERE tick < {N_TRAIN - 1}), 0) AS s1, coalesce(sum(x * x) FILTER (WHERE tick < {N_TRAIN - 1}), 0) AS s11 FROM tr GROUP BY object, actor),
pr AS (SELECT a.object, a.actor, sum(a.x * b.x) AS s1y FROM tr a JOIN tr b ON a.object = b.object AND a.actor = b.actor AND b.tick = a.tick + 1 GROUP BY a.object, a.actor),
sm AS (SELECT one.*, coalesce(s1y, 0) AS s1y FROM one LEFT JOIN pr USING (object, actor))"""


@query("b_ar1_pair", with_(PL, TR, PAIR1, then="SELECT object, actor, round((sy - b * s1) / m, 6) AS a, round(b, 6) AS b1 FROM (SELECT *, coalesce((m * s1y - s1 * sy)::DOUBLE / nullif(m * s11 - s1 * s1, 0), 0) AS b FROM sm)"))
def _(spark, d):
    """Every pair that occurs in training, at every tick."""
    fit = bl.fit_sparse_ar(_train(spark, d, ["object", "actor"]), ("object", "actor"), 1, N_TRAIN)
    return fit.select("object", "actor", F.round("a", 6).alias("a"), F.round(F.get("b", F.lit(0)), 6).alias("b1"))


_AR2 = """SELECT {keys}, round((sy - b1 * s1 - b2 * s2) / m, 6) AS a, round(b1, 6) AS b1, round(b2, 6) AS b2 FROM (
SELECT *, (c1y * c22 - c2y * c12) / (c11 * c22 - c12 * c12) AS b1, (c2y * c11 - c1y * c12) / (c11 * c22 - c12 * c12) AS b2 FROM (
SELECT {keys}, count(*) AS m, sum(x1) AS s1, sum(x2) AS s2, sum(y) AS sy, sum(x1 * x1) - sum(x1) * sum(x1) / count(*) AS c11, sum(x1 * x2) - sum(x1) * sum(x2) / count(*) AS c12, sum(x2 * x2) - sum(x2) * sum(x2) / count(*) AS c22,
  sum(x1 * y) - sum(x1) * sum(y) / count(*) AS c1y, sum(x2 * y) - sum(x2) * sum(y) / count(*) AS c2y FROM lg WHERE x2 IS NOT NULL GROUP BY {keys}))"""
_IN = lambda what, lo, hi: f"coalesce(sum({what}) FILTER (WHERE tick >= {lo} AND tick < {hi}), 0)"
PAIR2 = f"""one AS (SELECT object, actor, {N_TRAIN - 2}::BIGINT AS m, {_IN('x', 2, N_TRAIN)} AS sy, {_IN('x', 1, N_TRAIN - 1)} AS s1, {_IN('x', 0, N_TRAIN - 2)} AS s2, {_IN('x * x', 1, N_TRAIN - 1)} AS q1, {_IN('x * x', 0, N_TRAIN - 2)} AS q2 FROM tr GROUP BY object, actor),
pr AS (SELECT a.object, a.actor, coalesce(sum(a.x * b.x) FILTER (WHERE b.tick = a.tick + 1 AND b.tick >= 2), 0) AS p1, coalesce(sum(a.x * b.x) FILTER (WHERE b.tick = a.tick + 2), 0) AS p2, coalesce(sum(a.x * b.x) FILTER (WHERE b.tick = a.tick + 1 AND b.tick < {N_TRAIN - 1}), 0) AS p12
  FROM tr a JOIN tr b ON a.object = b.object AND a.actor = b.actor AND b.tick > a.tick AND b.tick <= a.tick + 2 GROUP BY a.object, a.actor),
sm AS (SELECT one.*, m * q1 - s1 * s1 AS g11, m * q2 - s2 * s2 AS g22, m * coalesce(p12, 0) - s1 * s2 AS g12, m * coalesce(p1, 0) - s1 * sy AS r1, m * coalesce(p2, 0) - s2 * sy AS r2 FROM one LEFT JOIN pr USING (object, actor)),
co AS (SELECT *, CASE WHEN g11 * g22 <> g12 * g12 THEN (r1 * g22 - r2 * g12)::DOUBLE / (g11 * g22 - g12 * g12) WHEN g11 + g22 > 0 THEN (g11 * r1 + g12 * r2)::DOUBLE / ((g11 + g22) * (g11 + g22)) ELSE 0 END AS b1,
  CASE WHEN g11 * g22 <> g12 * g12 THEN (r2 * g11 - r1 * g12)::DOUBLE / (g11 * g22 - g12 * g12) WHEN g11 + g22 > 0 THEN (g12 * r1 + g22 * r2)::DOUBLE / ((g11 + g22) * (g11 + g22)) ELSE 0 END AS b2 FROM sm)"""


@query("b_ar2_pair", with_(PL, TR, PAIR2, then="SELECT object, actor, round((sy - b1 * s1 - b2 * s2) / m, 6) AS a, round(b1, 6) AS b1, round(b2, 6) AS b2 FROM co"))
def _(spark, d):
    """Every pair that occurs in training, at every tick; collinear lags get the solution of the least norm."""
    fit = bl.fit_sparse_ar(_train(spark, d, ["object", "actor"]), ("object", "actor"), 2, N_TRAIN)
    return fit.select("object", "actor", F.round("a", 6).alias("a"), *(F.round(F.get("b", F.lit(i)), 6).alias(f"b{i + 1}") for i in range(2)))


@query("b_ar2_user", with_(PL, TR, ar_sql("actor", 2, "tr"), then=_AR2.format(keys="actor")))
def _(spark, d):
    fit = bl.fit_sparse_ar(_train(spark, d, ["actor"]), ("actor",), 2, N_TRAIN)
    return fit.select("actor", F.round("a", 6).alias("a"), *(F.round(F.get("b", F.lit(i)), 6).alias(f"b{i + 1}") for i in range(2)))


@query("b_ar1_user", with_(PL, TR, ar_sql("actor", 1, "tr"), then=_AR1.format(keys="actor")))
def _(spark, d):
    fit = bl.fit_sparse_ar(_train(spark, d, ["actor"]), ("actor",), 1, N_TRAIN)
    return fit.select("actor", F.round("a", 6).alias("a"), F.round(F.get("b", F.lit(0)), 6).alias("b1"))


@query("b_ar40_pair_forecast")
def _(spark, d):
    """Forty coefficients for every pair that occurs in training, then totals by actor of the free-running forecasts."""
    cells = _train(spark, d, ["object", "actor"])
    coefs = bl.fit_long_ar(cells, ("object", "actor"), 40, N_TRAIN)
    return bl.forecast_sparse_ar(cells, coefs, ("object", "actor"), N_TRAIN, HORIZON).groupBy("actor").agg(F.sum("xhat").alias("xhat"))


@query("b_lds_gram", with_(PL, TR, "u AS (SELECT actor, tick, ln(1 + sum(x))::DOUBLE AS v FROM tr GROUP BY ALL)", then="SELECT a.tick AS t, b.tick AS s, round(sum(a.v * b.v), 4) AS g FROM u a JOIN u b ON a.actor = b.actor AND a.tick <= b.tick GROUP BY ALL"))
def _(spark, d):
    return bl.tick_gram(_train(spark, d, ["actor"]), ("actor",)).select("t", "s", F.round("g", 4).alias("g"))


@query("b_lds_gram_centred", with_(PL, TR, "u AS (SELECT actor, tick, ln(1 + sum(x))::DOUBLE AS v FROM tr GROUP BY ALL)", f"mu AS (SELECT actor, sum(v) / {N_TRAIN} AS mu FROM u GROUP BY actor)",
    f"g AS (SELECT actor, t.tick, coalesce(v, 0) - mu AS c FROM mu CROSS JOIN (SELECT unnest(range({N_TRAIN})) AS tick) t LEFT JOIN u USING (actor, tick))", then="SELECT a.tick AS t, b.tick AS s, round(sum(a.c * b.c), 4) AS g FROM g a JOIN g b ON a.actor = b.actor AND a.tick <= b.tick GROUP BY ALL"))
def _(spark, d):
    return bl.centred_gram(_train(spark, d, ["actor"]), ("actor",), N_TRAIN).select("t", "s", F.round("g", 4).alias("g"))


@query("b_lds_forecast")
def _(spark, d):
    return bl.forecast_state_space(_train(spark, d, ["actor"]), "actor", N_TRAIN, HORIZON, 5)


@query("b_lds_forecast_no_log")
def _(spark, d):
    return bl.forecast_state_space(_train(spark, d, ["actor"]), "actor", N_TRAIN, HORIZON, 5, log=False)


@query("b_tracker_ewma", with_(PL, f"sh AS (SELECT z AS topic, tick, count(*) / sum(count(*)) OVER (PARTITION BY tick) AS w FROM planted WHERE tick < {N_TRAIN} GROUP BY z, tick)",
    "seq AS (SELECT topic, w, row_number() OVER (PARTITION BY topic ORDER BY tick) AS k, count(*) OVER (PARTITION BY topic) AS n FROM sh)",
    "ew AS (SELECT topic, k, n, w::DOUBLE AS level FROM seq WHERE k = 1 UNION ALL SELECT s.topic, s.k, s.n, e.level + 0.2::DOUBLE * (s.w - e.level) FROM ew e JOIN seq s ON s.topic = e.topic AND s.k = e.k + 1)",
    then=f"SELECT topic, t.tick::BIGINT AS tick, round(level, 6) AS weight FROM ew CROSS JOIN (SELECT unnest(range({N_TRAIN}, {N_TICKS})) AS tick) t WHERE k = n"))
def _(spark, d):
    p = planted_table(spark, d).where(F.col("tick") < N_TRAIN)
    return bl.track(bl.tick_shares(p), N_TRAIN, HORIZON, gain=0.2).withColumn("weight", F.round("weight", 6))


@query("b_tracker_kalman")
def _(spark, d):
    return bl.track(bl.tick_shares(planted_table(spark, d).where(F.col("tick") < N_TRAIN)), N_TRAIN, HORIZON)


@query("b_tracker_topics", with_(PL, f"w AS (SELECT actor AS id, z AS topic, sum(pow(0.95::DOUBLE, {N_TRAIN - 1} - tick)) AS n FROM planted WHERE tick < {N_TRAIN} GROUP BY ALL)",
    "g AS (SELECT i.id, t.topic, coalesce(w.n, 0) + 0.1::DOUBLE AS n FROM (SELECT DISTINCT id FROM w) i CROSS JOIN (SELECT unnest(range(3))::INTEGER AS topic) t LEFT JOIN w USING (id, topic))", then="SELECT id, topic, round(n / sum(n) OVER (PARTITION BY topic), 9) AS weight FROM g"))
def _(spark, d):
    """Actors of topics that drift: recent events weigh more, as of the last training tick."""
    return bl.drifting_weights(planted_table(spark, d), "actor", N_TRAIN, 0.95, 0.1, K).withColumn("weight", F.round("weight", 9))


@query("b_lda_sweep1", with_(PL, gibbs_sql("SELECT event_id, object, actor FROM planted", ("object", "actor"), 1), then="SELECT event_id, z FROM s1"))
def _(spark, d):
    events = planted_table(spark, d).select("event_id", "object", "actor")
    cfg = gibbs.with_sizes(events, gibbs.FacetConfig(k=K, time_mode=None))
    return gibbs.sweep_synchronous(settle(gibbs.init_topics(events, cfg), "state"), cfg, 1).select("event_id", "z")


@query("b_lda_mllib")
def _(spark, d):
    from pyspark.ml.functions import vector_to_array

    model, docs = bl.fit_lda(Planted(spark, d, N_TICKS).cells, K)
    return model.transform(docs).select("id", vector_to_array("topicDistribution").alias("weights"))


@query("b_als_mllib")
def _(spark, d):
    return bl.fit_matrix_als(Planted(spark, d, N_TICKS).cells, K).itemFactors


HAAR_SRC = "hs AS (SELECT actor AS id, tick, count(*) AS weight FROM planted GROUP BY ALL)"


def _series(spark, d):
    return planted_table(spark, d).groupBy(F.col("actor").alias("id"), "tick").agg(F.count(F.lit(1)).alias("weight"))


for _level in (1, 3):

    def _haar(spark, d, level=_level):
        return bl.haar(_series(spark, d), level).select("id", "pos", *r6("smooth", "detail"))

    _b, _h = 2**_level, 2 ** (_level - 1)
    query(f"b_haar_l{_level}", with_(PL, HAAR_SRC, then=f"SELECT id, floor(tick / {_b})::BIGINT AS pos, round(sum(weight) / {2 ** (_level / 2)!r}::DOUBLE, 6) AS smooth, round(sum(CASE WHEN tick % {_b} < {_h} THEN weight ELSE -weight END) / {2 ** (_level / 2)!r}::DOUBLE, 6) AS detail FROM hs GROUP BY ALL"))(_haar)


@query("b_haar_energy", with_(PL, HAAR_SRC, then="SELECT id, round(sum(weight * weight), 4) AS energy FROM hs GROUP BY id"))
def _(spark, d):
    """Energy by the coefficients of one level, which the oracle gets from the series."""
    c = bl.haar(_series(spark, d), 1)
    return c.groupBy("id").agg(F.round(F.sum(F.col("smooth") * F.col("smooth") + F.col("detail") * F.col("detail")), 4).alias("energy"))


_P = lambda h: f"p{h} AS (SELECT id, floor(pos / 2)::BIGINT AS pos, sum(smooth) / sqrt(2::DOUBLE) AS smooth, sum(CASE WHEN pos % 2 = 0 THEN smooth ELSE -smooth END) / sqrt(2::DOUBLE) AS detail FROM p{h - 1} GROUP BY id, floor(pos / 2))"


@query("b_haar_top", with_(PL, HAAR_SRC, "p0 AS (SELECT id, tick AS pos, weight::DOUBLE AS smooth, 0 AS detail FROM hs)", *(_P(h) for h in range(1, 10)),
    "cf AS (" + " UNION ALL ".join(f"SELECT id, {h} AS level, pos, detail AS coef FROM p{h}" for h in range(1, 10)) + " UNION ALL SELECT id, 10 AS level, pos, smooth AS coef FROM p9)",
    then="SELECT id, level, pos, round(coef, 6) + 0 AS coef FROM cf WHERE abs(coef) > 1e-9 QUALIFY row_number() OVER (PARTITION BY id ORDER BY round(abs(coef), 9) DESC, level, pos) <= 12"))
def _(spark, d):
    """The twelve greatest coefficients of each actor's series, over all nine levels."""
    return bl.haar_top(_series(spark, d), 9, 12).select("id", "level", "pos", (F.round("coef", 6) + 0).alias("coef"))


CELLS = "cells AS (SELECT object, actor, tick, count(*) AS x FROM planted GROUP BY ALL)"


@query("b_gram_mode_object", with_(PL, CELLS, then="SELECT a.object AS i, b.object AS j, sum(a.x * b.x)::BIGINT AS g FROM cells a JOIN cells b ON a.actor = b.actor AND a.tick = b.tick AND a.object <= b.object GROUP BY ALL"))
def _(spark, d):
    return bl.mode_gram(Planted(spark, d, N_TICKS).cells, "object", ("actor", "tick"))


@query("b_hosvd_objects")
def _(spark, d):
    ids, basis = bl.hosvd_basis(Planted(spark, d, N_TICKS).cells, "object", ("actor", "tick"), 3)
    return spark.createDataFrame([(int(i), [float(x) for x in row]) for i, row in zip(ids, basis)], "id long, v array<double>")


@query("b_hosvd_core")
def _(spark, d):
    """The core of the higher-order decomposition by object, actor and tick."""
    core = bl.hosvd(Planted(spark, d, N_TICKS).cells, {"object": 4, "actor": 4, "tick": 4})[1]
    return core.select(*(f"p_{m}" for m in ("object", "actor", "tick")), F.round("value", 6).alias("value"))


@query("b_mttkrp", with_(PL, model_sql(), CELLS, then="SELECT c.object, a.topic, round(sum(c.x * a.weight * t.weight), 9) AS weight FROM cells c JOIN am a ON a.id = c.actor JOIN cg t ON t.tick = c.tick AND t.topic = a.topic GROUP BY c.object, a.topic"))
def _(spark, d):
    p = Planted(spark, d, N_TICKS)
    times = p.times.select(F.col("tick").alias("id"), "topic", "weight")
    return bl.mttkrp(p.cells, "object", ("actor", p.actors), ("tick", times), K).withColumn("weight", F.round("weight", 9))


@query("b_cp_als")
def _(spark, d):
    return bl.cp_als(Planted(spark, d, N_TICKS).cells, ("object", "actor", "tick"), K, 2)["object"]


@query("b_ctrl_mean", with_(PL, TR, then=f"SELECT actor, round(sum(x) / {N_TRAIN}::DOUBLE, 6) AS xhat FROM tr GROUP BY actor"))
def _(spark, d):
    return bl.control_mean(_train(spark, d, ["actor"]), ("actor",), N_TRAIN).select("actor", *r6("xhat"))


@query("b_ctrl_last", with_(PL, TR, then=f"SELECT actor, coalesce(sum(x) FILTER (WHERE tick = {N_TRAIN - 1}), 0)::BIGINT AS xhat FROM tr GROUP BY actor"))
def _(spark, d):
    return bl.control_last(_train(spark, d, ["actor"]), ("actor",), N_TRAIN)


@query("b_ctrl_seasonal", with_(PL, TR, then=f"SELECT actor, t.tick::BIGINT AS tick, sum(x)::BIGINT AS xhat FROM tr JOIN (SELECT unnest(range({N_TRAIN}, {N_TICKS})) AS tick) t ON tr.tick = {N_TRAIN - PERIOD} + (t.tick - {N_TRAIN}) % {PERIOD} GROUP BY actor, t.tick"))
def _(spark, d):
    return bl.control_seasonal(_train(spark, d, ["actor"]), ("actor",), N_TRAIN, HORIZON, PERIOD)


@query("b_per_level_forecast")
def _(spark, d):
    """Topic forecasts from an inference of its own for ticks, days and weeks."""
    from eventfacets.plans.forecast import forecast_per_level

    events = planted_table(spark, d).where(F.col("tick") < N_TRAIN).select("event_id", "object", "actor", "tick")
    return forecast_per_level(events, gibbs.FacetConfig(k=K, n_ticks=N_TRAIN), [1, 12, 84], 4, HORIZON)


@query("b_levels_compared")
def _(spark, d):
    """Time shares of two window lengths from one inference against an inference for each."""
    events = planted_table(spark, d).select("event_id", "object", "actor", "tick")
    cfg = gibbs.FacetConfig(k=K, n_ticks=N_TICKS)
    shared = gibbs.fit_facets(events, cfg, sweeps=6)
    return gibbs.compare_levels(shared, gibbs.fit_levels_naive(events, cfg, [12, 84], sweeps=6))
