"""Hand cases, invariants, recovery of planted topics, the sampler against enumeration, and edge cases."""

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from eventfacets.functions.columns import pick
from eventfacets.plans import baselines, forecast, gibbs, measures, multiscale, tensor, views
from eventfacets.registry import QUERIES
from eventfacets.registry.common import Inferred, Planted
from eventfacets.sources.events import planted

MODES = ["object", "actor", "tick"]
#: Two objects, two actors, three ticks, six labelled events.
HAND = [(0, 0, 0, 0, 0), (1, 0, 0, 1, 0), (2, 0, 1, 2, 1), (3, 1, 1, 2, 1), (4, 1, 1, 1, 1), (5, 1, 0, 0, 0)]


@pytest.fixture(scope="module")
def hand(spark):
    return spark.createDataFrame(HAND, "event_id long, object long, actor long, tick long, z int"), gibbs.FacetConfig(k=2, n_ticks=3, sizes={"actor": 2})


def weights(events, e, k, cfg):
    """The conditional of event e by counting the others."""
    _, o, a, t, _ = events[e]
    rest = [x for i, x in enumerate(events) if i != e]
    n = lambda r, at=None, v=None: sum(x[4] == r and (at is None or x[at] == v) for x in rest)
    return [(n(r, 1, o) + cfg.alpha) * (n(r, 2, a) + cfg.beta) / (n(r) + cfg.beta * 2) * (n(r, 3, t) + cfg.gamma) / (n(r) + cfg.gamma * 3) for r in range(k)]


def test_conditional_by_hand(hand):
    state, cfg = hand
    got = {r.event_id: (r.p0, r.p1) for r in gibbs.topic_conditional(state, cfg).collect()}
    for e in range(6):
        w = weights(HAND, e, 2, cfg)
        assert got[e] == pytest.approx([x / sum(w) for x in w])


def test_estimates_by_hand(hand):
    state, cfg = hand
    o = {(r.id, r.topic): r.weight for r in gibbs.estimate(state, "object", cfg).collect()}
    assert o[0, 0] == pytest.approx(2.5 / 4) and o[1, 1] == pytest.approx(2.5 / 4)
    a = {(r.id, r.topic): r.weight for r in gibbs.estimate(state, "actor", cfg).collect()}
    assert a[0, 0] == pytest.approx(3.1 / 3.2) and a[1, 0] == pytest.approx(0.1 / 3.2)


def test_partitioned_sweep_equals_plain_chain(hand, spark):
    state, cfg = hand
    draws = {r.event_id: r.u for r in state.select("event_id", gibbs.uniform(cfg.seed, F.col("event_id"), "sweep1").alias("u")).collect()}
    chain = [list(x) for x in HAND]
    for e in range(6):
        w = np.cumsum(weights(chain, e, 2, cfg))
        chain[e][4] = int(np.searchsorted(w, draws[e] * w[-1], side="right"))
    got = {r.event_id: r.z for r in gibbs.sweep_partitioned(state, cfg, 1, 1).collect()}
    assert got == {x[0]: x[4] for x in chain}


def test_synchronous_sweeps_do_not_depend_on_partitions(spark, sf_dir):
    events = planted(spark, sf_dir).select("event_id", *MODES)
    cfg = gibbs.with_sizes(events, gibbs.FacetConfig())
    runs = [sorted(map(tuple, gibbs.sweep_synchronous(gibbs.init_topics(events.repartition(n), cfg), cfg, 1).select("event_id", "z").collect())) for n in (1, 7)]
    assert runs[0] == runs[1]


def test_sampler_against_enumeration(spark):
    """Long chains of four events visit labelings as often as their joint probability says."""
    events = [(0, 0, 0, 0), (1, 0, 0, 1), (2, 1, 1, 1), (3, 1, 1, 0)]
    cfg = gibbs.FacetConfig(k=2, n_ticks=2, sizes={"actor": 2})

    def logp(z):
        out = 0.0
        for mode, prior, by in ((1, cfg.alpha, "object"), (2, cfg.beta, "topic"), (3, cfg.gamma, "topic")):
            for group in (0, 1):
                if by == "object":
                    n = [sum(zz == r for x, zz in zip(events, z) if x[1] == group) for r in (0, 1)]
                else:
                    n = [sum(zz == group and x[mode] == v for x, zz in zip(events, z)) for v in (0, 1)]
                out += sum(math.lgamma(c + prior) for c in n) - math.lgamma(sum(n) + 2 * prior)
        return out

    all_z = list(itertools.product((0, 1), repeat=4))
    p = np.exp([logp(z) for z in all_z])
    p /= p.sum()
    rng, seen = np.random.default_rng(0), dict.fromkeys(all_z, 0)
    chain = [[*x, 0] for x in events]
    for it in range(20000):
        for e in range(4):
            w = np.cumsum(weights(chain, e, 2, cfg))
            chain[e][4] = int(np.searchsorted(w, rng.random() * w[-1], side="right"))
        seen[tuple(x[4] for x in chain)] += 1
    assert np.abs(np.array([seen[z] / 20000 for z in all_z]) - p).max() < 0.03


def test_counts_after_sweeps(spark, sf_dir):
    events = planted(spark, sf_dir).select("event_id", *MODES)
    model = gibbs.fit_facets(events, gibbs.FacetConfig(), sweeps=2)
    n = events.count()
    for m in MODES:
        assert gibbs.counts_long(model.state, m).agg(F.sum("n")).first()[0] == n
    assert all(abs(r[1] - 1) < 1e-9 for r in model.objects().groupBy("id").agg(F.sum("weight")).collect())


def test_cell_sweep_keeps_counts(spark):
    """A cell of count 23 draws 23 labels."""
    cells = spark.createDataFrame([("smith", "site", 3, 23), ("jones", "site", 4, 1), ("jones", "other", 3, 2)], "actor string, object string, tick long, x long")
    cfg = gibbs.FacetConfig(k=3, n_ticks=24, sizes={"actor": 2})
    state = gibbs.init_cells(cells, cfg)
    assert all(sum(r.zc) == r.x for r in state.collect())
    once = sorted(map(str, gibbs.sweep_cells(state, cfg, 1).collect()))
    assert all(sum(r.zc) == r.x for r in gibbs.sweep_cells(state, cfg, 1).collect()) and once == sorted(map(str, gibbs.sweep_cells(state.repartition(3), cfg, 1).collect()))


def test_planted_topics_are_found(spark):
    events = planted(spark, "/root/testdata/sf0.01")
    model = gibbs.fit_facets(events.select("event_id", *MODES), gibbs.FacetConfig(), sweeps=20)
    labels = model.state.select("event_id", F.col("z").alias("found")).join(events.select("event_id", F.col("z").alias("truth")), "event_id")
    assert measures.nmi(labels).first()[0] > 0.5 and measures.purity(labels).first()[0] > 0.8
    top = views.membership_outliers(model.objects(), 3, 30).orderBy(F.col("entropy").desc()).first()
    assert top.id == 99  # the object that two topics share


# -- levels, regressions, counts ---------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def ramp(spark):
    return spark.createDataFrame([(0, t, float(t + 1)) for t in range(5)], "topic int, tick long, weight double")


@pytest.mark.parametrize("pad, want", [("available", [1, 1.5, 2.5, 3.5, 4.5]), ("zero", [0.5, 1.5, 2.5, 3.5, 4.5]), ("drop", [1.5, 2.5, 3.5, 4.5])])
def test_levels_by_hand(ramp, pad, want):
    got = multiscale.scale_up(ramp, [1, 2], pad).where("level = 1").orderBy("tick")
    assert [r.weight for r in got.collect()] == want
    assert [r.weight for r in multiscale.scale_up(ramp, [1], pad).orderBy("tick").collect()] == [1, 2, 3, 4, 5]


def test_window_sets():
    assert multiscale.windows_geometric(168) == [1, 2, 4, 8, 16, 32, 64, 128] and len(multiscale.windows_geometric(168, cap=False)) == 9
    assert multiscale.windows_calendar(1) == [1, 24, 168, 720] and multiscale.windows_arithmetic(7, 3) == [1, 4, 7]
    with pytest.raises(ValueError):
        multiscale.windows_geometric(0)


def test_ar1_by_hand(ramp):
    r = forecast.fit_ar1(ramp).first()
    assert (r.a, r.b) == pytest.approx((1.0, 1.0))
    assert [x.weight for x in forecast.forecast_ar(ramp, forecast.fit_ar1(ramp), 3).orderBy("tick").collect()] == pytest.approx([6, 7, 8])


def test_features_agree_with_sql(ramp, spark):
    y = np.array([3.0, 1.0, 4.0, 1.0, 5.0, 9.0, 2.0, 6.0])
    df = spark.createDataFrame([(0, t, float(v)) for t, v in enumerate(y)], "topic int, tick long, weight double")
    for mode in ("sliding", "strided"):
        got = {(r.tick, r.level, r.lag): r.x for r in forecast.lag_design_ms(df, [1, 3], 2, mode).collect()}
        for t in range(8):
            x = forecast._features(y, [1, 3], 2, mode, t)
            for h, i in itertools.product((0, 1), (1, 2)):
                if (t, h, i) in got:
                    assert got[t, h, i] == pytest.approx(x[h * 2 + i - 1])


def test_multi_scale_forecast_follows_a_cycle():
    t = np.arange(240)
    y = 2 + np.sin(2 * np.pi * t / 12) + 0.5 * np.sin(2 * np.pi * t / 84)
    for f in (forecast.multi_scale(168), forecast.single_scale(40)):
        got = f.series(y[:168], 72)
        assert np.isfinite(got).all() and ((got - y[168:]) ** 2).mean() < ((y[:168].mean() - y[168:]) ** 2).mean()


def test_factored_sums_equal_dense(spark, sf_dir):
    p = Planted(spark, sf_dir)
    o, a, c = ({(r[0], r.topic): r.weight for r in d.collect()} for d in (p.objects, p.actors, p.chat.select("tick", "topic", "weight")))
    g = {r.object: r.g for r in p.gain.collect()}
    x = {(r.object, r.actor, r.tick): r.x for r in p.test.collect()}
    want = {}
    ids = [sorted({k[0] for k in d}) for d in (o, a)]
    for t in (168, 200, 359):
        sse = sum((x.get((i, j, t), 0) - g[i] * sum(o[i, r] * a[j, r] * c[t, r] for r in range(3))) ** 2 for i in ids[0] for j in ids[1])
        want[t] = math.sqrt(sse / len(ids[0]) / len(ids[1]))
    est = forecast.estimate_counts(p.test.drop("x"), p.objects, p.actors, p.chat, p.gain, 3)
    got = {r.tick: r.rmse for r in measures.rmse_individual(p.test, est, p.objects, p.actors, p.chat, p.gain, 3).collect()}
    assert {t: got[t] for t in want} == pytest.approx(want)


def test_generated_sets_keep_budgets(spark, sf_dir):
    p = Planted(spark, sf_dir)
    state = p.state
    rows = forecast.generate_events(state, p.chat, 168, 192, 5)
    budget = {r[0]: math.floor(r[1] * 192 / 168 + 0.5) for r in state.groupBy("object").count().collect()}
    assert {r[0]: r[1] for r in rows.groupBy("object").count().collect()} == {o: n for o, n in budget.items() if n}
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, forecast.generate_events(state.repartition(3), p.chat.repartition(2), 168, 192, 5).collect()))


def test_generated_ticks_follow_the_forecast(spark, sf_dir):
    p = Planted(spark, sf_dir)
    one = p.chat.withColumn("weight", F.when(F.col("tick") == 200 + F.col("topic"), 1.0).otherwise(0.0))
    assert {(r.z, r.tick) for r in forecast.generate_events(p.state, one, 168, 192, 5).select("z", "tick").distinct().collect()} == {(z, 200 + z) for z in range(3)}


def test_slots_in_blocks_equal_slots_in_one_window(spark):
    rows = spark.createDataFrame([(z, v * 7 % 101, v % 5) for z in range(2) for v in range(101)], "z int, v long, n long")
    plain = sorted(map(tuple, forecast.integer_cdf(rows, "z", "v", "n").collect()))
    assert plain == sorted(map(tuple, forecast.integer_cdf(rows, "z", "v", "n", 6).collect()))


def test_sparse_lag_sums_equal_dense(spark):
    """The sparse series 0 0 0 1 0 0 2 0 0 0 1 and one with neighbours."""
    series = {0: [0, 0, 0, 1, 0, 0, 2, 0, 0, 0, 1], 1: [3, 1, 4, 1, 5, 9, 2, 6, 5, 3, 5]}
    cells = spark.createDataFrame([(k, t, x) for k, v in series.items() for t, x in enumerate(v) if x], "actor long, tick long, x long")
    for lags in (1, 3):
        got = {r.actor: (r.a, r.b) for r in baselines.fit_sparse_ar(cells, ("actor",), lags, 11, ridge=1e-6).collect()}
        for k, v in series.items():
            v = np.array(v, float)
            b = forecast.ridge_fit(np.array([v[t - lags : t][::-1] for t in range(lags, 11)]), v[lags:], 1e-6)
            assert [got[k][0], *got[k][1]] == pytest.approx([b[-1], *b[:-1]], abs=1e-4)
        dense = {r.actor: (r.a, r.b) for r in baselines.fit_dense_ar(cells, cells.select("actor").distinct(), ("actor",), lags, 11, 1e-6).collect()}
        for k in series:
            assert [dense[k][0], *dense[k][1]] == pytest.approx([got[k][0], *got[k][1]], abs=1e-4)


def test_long_ar_equals_dense_for_every_pair(spark, sf_dir):
    """Forty coefficients of every series, those of one cell included."""
    rng = np.random.default_rng(4)
    series = {0: rng.poisson(2.0, 90), 1: rng.poisson(0.1, 90), 2: np.eye(90, dtype=int)[60], 3: np.eye(90, dtype=int)[2]}
    cells = spark.createDataFrame([(k, t, int(x)) for k, v in series.items() for t, x in enumerate(v) if x], "actor long, tick long, x long")
    got = {r.actor: (r.a, r.b) for r in baselines.fit_long_ar(cells, ("actor",), 40, 90).collect()}
    assert set(got) == set(series)
    for k, v in series.items():
        v = np.array(v, float)
        b = forecast.ridge_fit(np.array([v[t - 40 : t][::-1] for t in range(40, 90)]), v[40:], 1e-3)
        assert len(got[k][1]) == 40 and [got[k][0], *got[k][1]] == pytest.approx([b[-1], *b[:-1]], abs=1e-4)


def test_pairwise_queries_skip_no_pair(spark, sf_dir):
    train = planted(spark, sf_dir).where("tick < 168")
    pairs = train.select("object", "actor").distinct().count()
    for name in ("b_ar1_pair", "b_ar2_pair"):
        assert QUERIES[name](spark, sf_dir).count() == pairs
    # A constant series: its lags say nothing, exactly.
    flat = spark.createDataFrame([(0, t, 3) for t in range(9)], "actor long, tick long, x long")
    row = baselines.fit_sparse_ar(flat, ("actor",), 2, 9).first()
    assert (row.a, row.b) == (pytest.approx(3.0), [0.0, 0.0])


def test_top_cell_outside_every_topics_first_lists(spark):
    """A hundred objects and actors lead each topic; the best cell is of an object and an actor that lead none."""
    of = lambda lead: [(i, i // 100, lead) for i in range(200)] + [(i, 1 - i // 100, 0.0) for i in range(200)] + [(200, 0, 0.9), (200, 1, 0.9)]
    rows = spark.createDataFrame(of(1.0), "id long, topic int, weight double")
    chat = spark.createDataFrame([(0, 5, 1.0), (1, 5, 1.0)], "topic int, tick long, weight double")
    gain = spark.range(201).select(F.col("id").alias("object"), F.lit(1.0).alias("g"))
    got = forecast.top_forecasts(rows, rows, chat, gain, 5, 1, 2).collect()
    assert [(r.object, r.actor, round(r.xhat, 6)) for r in got] == [(200, 200, 1.62)]


def test_comparisons_infer_their_topics(spark, sf_dir, monkeypatch):
    """Labels come from the sampler, on training events alone; known labels are a control of another name."""
    from eventfacets.registry import measures as registered

    p = Inferred(spark, sf_dir)
    both = p.state.join(p.all.select("event_id", F.col("z").alias("truth")), "event_id")
    assert both.count() == p.all.where("tick < 168").count() and both.where("z != truth").count() > 0
    assert p.state.agg(F.max("tick")).first()[0] < 168
    used = []
    for kind in ("Inferred", "Planted"):
        monkeypatch.setattr(registered, kind, lambda *_, kind=kind: used.append(kind) or Planted(spark, sf_dir))
    for name in ("w_rmse_compare", "w_perplexity_compare", "w_major_forecast", "w_rmse_individual"):
        QUERIES[name](spark, sf_dir), QUERIES[f"{name}_known"](spark, sf_dir)
    assert used == ["Inferred", "Planted"] * 4


def test_individual_errors_equal_the_dense_sum(spark, sf_dir):
    p = Planted(spark, sf_dir)
    got = {r.method: r.rmse for r in QUERIES["w_rmse_individual_known"](spark, sf_dir).collect()}
    x = p.test.agg(F.sum(F.col("x") * F.col("x"))).first()[0]
    size = p.state.select("object").distinct().count() * p.state.select("actor").distinct().count() * 192
    assert got["nothing"] == pytest.approx(math.sqrt(x / size), abs=1e-6) and {"multi-scale", "tracker", "autoregression", "state space"} < set(got)


def test_core_of_full_rank_has_the_tensor_s_energy(spark):
    cells = spark.createDataFrame([(o, a, t, 1 + (o * a + t) % 3) for o in range(4) for a in range(3) for t in range(5) if (o + 2 * a + t) % 2], "object long, actor long, tick long, x long")
    bases, core = baselines.hosvd(cells, {"object": 4, "actor": 3, "tick": 5})
    energy = cells.agg(F.sum(F.col("x") * F.col("x"))).first()[0]
    assert core.agg(F.sum(F.col("value") * F.col("value"))).first()[0] == pytest.approx(energy) and bases["tick"].count() == 5
    one = baselines.hosvd(cells, {"object": 1, "actor": 1, "tick": 1})[1]
    assert one.count() == 1 and 0.5 * energy < one.first().value ** 2 <= energy


def test_top_wavelets_keep_most_energy(spark):
    s = spark.createDataFrame([(0, t, float(t % 8 < 4)) for t in range(64)], "id long, tick long, weight double")
    top = baselines.haar_top(s, 6, 64)
    assert top.agg(F.sum(F.col("coef") * F.col("coef"))).first()[0] == pytest.approx(32.0)
    assert baselines.haar_top(s, 6, 9).agg(F.sum(F.col("coef") * F.col("coef"))).first()[0] == pytest.approx(32.0)  # the mean and eight steps


def test_many_topics_are_drawn_like_few(spark, sf_dir, monkeypatch):
    events = planted(spark, sf_dir).select("event_id", *MODES)
    cfg = gibbs.with_sizes(events, gibbs.FacetConfig(k=5))
    state = gibbs.init_topics(events, cfg)
    run = lambda: (sorted(map(tuple, gibbs.sweep_synchronous(state, cfg, 1).collect())), gibbs.log_likelihood(state, cfg).first()["loglik"])
    few = run()
    monkeypatch.setattr(gibbs, "FEW_TOPICS", 2)
    assert run() == (few[0], pytest.approx(few[1]))


def test_haar_round_trip(spark):
    s = spark.createDataFrame([(0, t, float(x)) for t, x in enumerate([4, 6, 10, 12, 8, 6, 5, 5])], "id long, tick long, weight double")
    back = {r.pos: r.smooth for r in baselines.haar_inverse(baselines.haar(s, 1)).collect()}
    assert [back[t] for t in range(8)] == pytest.approx([4, 6, 10, 12, 8, 6, 5, 5])


def test_kalman_refinement_follows_a_rotation():
    rng, t = np.random.default_rng(3), np.arange(60)
    clean = np.array([np.cos(0.3 * t), np.sin(0.3 * t)])
    load = rng.standard_normal((8, 2))
    y = load @ clean + 0.05 * rng.standard_normal((8, 60))
    turn = np.array([[0.9, -0.1], [0.1, 0.9]])
    c, a, x = baselines.refine_em(y, 2, 30, (clean + 0.3 * rng.standard_normal(clean.shape), turn))
    want = load @ np.array([np.cos(0.3 * 60), np.sin(0.3 * 60)])
    assert np.abs(c @ a @ x - want).max() < 0.3


def test_levels_match_and_average(spark, sf_dir):
    events = planted(spark, sf_dir).select("event_id", *MODES)
    model = gibbs.fit_facets(events, gibbs.FacetConfig(), sweeps=4, plateau=0.5)
    assert len(model.trace) == 2 and model.trace[1] > model.trace[0]
    swapped = model.objects().withColumn("topic", (F.col("topic") + 1) % 3)
    assert gibbs.match_topics(model.objects(), swapped, 3) == {0: 2, 1: 0, 2: 1}
    d = gibbs.compare_levels(model, {1: model})
    assert d.agg(F.max("distance")).first()[0] < 0.06  # only ticks that a topic lacks differ from itself by priors
    avg = gibbs.estimate_averaged(model, "object", 2, 1)
    assert all(abs(r[1] - 1) < 1e-9 for r in avg.groupBy("id").agg(F.sum("weight")).collect())
    levels = {w: multiscale.tumble(multiscale.dense_grid(model.times().select("topic", F.col("id").alias("tick"), "weight"), spark, 3, 360), w) for w in (1, 12)}
    got = forecast.forecast_naive_levels(levels, 24)
    assert got.count() == 72 and got.where("weight < 0").count() == 0
    assert gibbs.choose_layout({"object": 10, "actor": 10**9, "tick": 100}, 30) == "one-big" and gibbs.choose_layout({"object": 10**8, "actor": 10**9}, 30) == "two-big"


def test_cp_als_improves(spark, sf_dir):
    cells = Planted(spark, sf_dir).cells
    norm = lambda f: f["object"].agg(F.sum(F.col("weight") * F.col("weight"))).first()[0]
    f = baselines.cp_als(cells, ("object", "actor", "tick"), 2, 2)
    assert set(f) == set(MODES) and math.isfinite(norm(f))


# -- edges -------------------------------------------------------------------------------------------------------------


def test_edges(spark, ramp):
    empty = spark.createDataFrame([], "event_id long, object long, actor long, tick long")
    assert tensor.event_tensor(empty, MODES).count() == 0
    with pytest.raises(ValueError):
        gibbs.fit_facets(empty, gibbs.FacetConfig())
    with pytest.raises(ValueError):
        gibbs.FacetConfig(k=0)
    with pytest.raises(ValueError):
        tensor.event_tensor(empty, ["nothing"])
    with pytest.raises(ValueError):
        tensor.with_tick(empty, length_s=0)
    with pytest.raises(ValueError):
        forecast.multi_scale(5).forecast(ramp, 0)
    with pytest.raises(ValueError):
        multiscale.scale_up(ramp, [0])
    one = spark.createDataFrame([(1, 5, 6, 0)], "event_id long, object long, actor long, tick long")
    assert gibbs.fit_facets(one, gibbs.FacetConfig(k=2, n_ticks=1), sweeps=1).state.count() == 1
    assert multiscale.scale_up(ramp, [99]).count() == 5
    odd = spark.createDataFrame([("2023-12-31 23:59:59",), ("2024-01-01 00:00:00",), (None,)], "s string").select(F.col("s").cast("timestamp_ntz").alias("ts"))
    assert [r.tick for r in tensor.with_tick(odd, length_s=3600).collect()] == [-1, 0, None]


def test_dictionary_is_dense_and_ordered(spark):
    df = spark.createDataFrame([(f"k{i % 37:02d}",) for i in range(200)] + [(None,)], "k string")
    got = {r.k: r.id for r in tensor.encode_mode(df, "k", 5).collect()}
    assert got == {f"k{i:02d}": i for i in range(37)}


def test_pick_takes_the_least_topic(spark):
    rows = spark.createDataFrame([(u,) for u in (0.0, 0.24, 0.25, 0.5, 0.999)], "u double").select(pick([F.lit(1.0), F.lit(0.0), F.lit(3.0)], F.col("u")).alias("r"))
    assert [r.r for r in rows.collect()] == [0, 0, 2, 2, 2]


def test_pairwise_forecast_stays_in_the_range_of_the_series(spark):
    """A coefficient above one would grow without end."""
    cells = spark.createDataFrame([(0, t, t + 1) for t in range(6)], "actor long, tick long, x long")
    coefs = spark.createDataFrame([(0, 0.0, [2.0])], "actor long, a double, b array<double>")
    assert [r.xhat for r in baselines.forecast_sparse_ar(cells, coefs, ("actor",), 6, 3).orderBy("tick").collect()] == [12.0, 18.0, 18.0]


def test_topic_forecast_to_be_silent_keeps_its_mass(spark):
    """A forecast of zeros (or below) is spread alike over the horizon; other topics are as before."""
    chat = spark.createDataFrame([(0, 5, 0.0), (0, 6, 0.0), (0, 7, -2.0), (0, 8, 0.0), (1, 5, 1.0), (1, 6, -1.0), (1, 7, 3.0), (1, 8, 0.0)], "topic int, tick long, weight double")
    got = {(r.topic, r.tick): r.weight for r in forecast.rescale_horizon(chat).collect()}
    assert [got[0, t] for t in range(5, 9)] == [0.25] * 4 and [got[1, t] for t in range(5, 9)] == [0.25, 0.0, 0.75, 0.0]


def test_passes_find_the_dense_gram_s_vectors(spark, monkeypatch):
    """Either side shorter, blocks of few cells, more vectors than the rank, and a mode of strings."""
    from eventfacets.plans import lanczos

    monkeypatch.setattr(lanczos, "BLOCK", 40)
    monkeypatch.setattr(lanczos, "CHUNK", 7)
    rng = np.random.default_rng(5)
    for u, v, t in ((60, 6, 4), (20, 7, 5)):
        x = rng.poisson(0.4 + 3 * np.outer(rng.random(u), rng.random(v * t)))
        cells = spark.createDataFrame([(f"v{i}", int(j % v), int(j // v), int(x[i, j])) for i, j in zip(*x.nonzero())], "object string, actor long, tick long, x long")
        got = {r.id: r.v for r in lanczos.left_vectors(cells, "object", ("actor", "tick"), 3).collect()}
        ids, want = baselines.hosvd_basis(cells, "object", ("actor", "tick"), 3)
        assert np.abs(np.array([got[i] for i in ids]) - want).max() < 1e-8
    one = spark.createDataFrame([(i, j, 0, (1 + i) * (1 + j)) for i in range(30) for j in range(25)], "object long, actor long, tick long, x long")
    got = np.array([r.v for r in lanczos.left_vectors(one, "object", ("actor", "tick"), 4).orderBy("id").collect()])
    assert np.allclose(got[:, 0], np.arange(1, 31) / np.linalg.norm(np.arange(1, 31)))


def test_block_lanczos_goes_on_through_restarts(monkeypatch):
    from eventfacets.plans import lanczos

    monkeypatch.setattr(lanczos, "BASIS_BYTES", 1)  # 6 blocks, then a restart
    rng = np.random.default_rng(1)
    q = np.linalg.qr(rng.standard_normal((700, 700)))[0]
    known = np.sort(np.concatenate([[9.0, 8.0, 5.0], np.linspace(0, 4, 697)]))[::-1]  # the fourth stands in a dense crowd
    m = (q * known) @ q.T
    values, v = lanczos.leading(lambda b: m @ b, 700, 4)
    assert np.allclose(values, known[:4], atol=1e-9) and np.abs(m @ v - v * values).max() < 1e-8


def test_core_of_a_long_mode_equals_the_dense_one(spark, monkeypatch):
    cells = spark.createDataFrame([(o, a, t, 1 + (o * a + t) % 3) for o in range(4) for a in range(9) for t in range(5) if (o + 2 * a + t) % 2], "object long, actor long, tick long, x long")
    ranks = {"object": 2, "actor": 3, "tick": 2}
    want = sorted(map(tuple, baselines.hosvd(cells, ranks)[1].collect()))
    monkeypatch.setattr(baselines, "DENSE", 4)
    got = sorted(map(tuple, baselines.hosvd(cells, ranks)[1].collect()))
    assert np.allclose(got, want, atol=1e-7)


def test_window_totals_by_hand(spark):
    """Windows without events are not counted, windows before the first tick are, and no length gives no row."""
    ticks = spark.createDataFrame([(-1, 5), (0, 1), (1, 2), (5, 4)], "tick long, x long")
    assert sorted(map(tuple, multiscale.window_totals(ticks, [1, 4]).collect())) == [(0, 1, 4, 5), (1, 4, 3, 5)]
    assert not multiscale.window_totals(ticks, []).collect()


@pytest.mark.parametrize("name", ["m_windows_geometric", "m_windows_calendar"])
def test_window_lengths_follow_the_table(spark, sf_dir, tmp_path, name):
    """Half of the log has other windows than all of it."""
    spark.read.parquet(f"{sf_dir}/events.parquet").where("ts < TIMESTAMP_NTZ '2024-01-11 00:00:00'").write.parquet(f"{tmp_path}/events.parquet")
    few, whole = ({r.length: r.windows for r in QUERIES[name](spark, d).collect()} for d in (str(tmp_path), sf_dir))
    assert few[1] < whole[1] and (name == "m_windows_calendar" or (max(few), max(whole)) == (64, 256))
