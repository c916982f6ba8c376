"""Shared pieces of the oracles' SQL, and the planted model that most queries look at."""

from __future__ import annotations

from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.functions.rng import uniform_sql
from eventfacets.plans.forecast import fit_ar2, forecast_ar, multi_scale, rescale_horizon, seasonal_profile
from eventfacets.plans.gibbs import FacetConfig, estimate, fit_facets, init_topics, match_topics, sweeps
from eventfacets.plans.multiscale import dense_grid
from eventfacets.plans.tensor import event_tensor
from eventfacets.scratch import settle, settle_once
from eventfacets.sources.events import K, N_TICKS, N_TRAIN, planted, planted_six, planted_sql, viewing_top

PL = planted_sql()
PERIOD = 84  # two-hour ticks of a week
HORIZON = N_TICKS - N_TRAIN
CFG = FacetConfig(k=K, n_ticks=N_TICKS)


def with_(*ctes: str, then: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(c.strip() for c in ctes) + "\n" + then.strip()


def r6(*names: str) -> list:
    return [F.round(n, 6).alias(n) for n in names]


def sized(events: DataFrame) -> FacetConfig:
    return FacetConfig(**{**CFG.__dict__, "sizes": {"actor": events.select("actor").distinct().count()}})


# -- the chain of sweeps as SQL ----------------------------------------------------------------------------------------


@cache
def gibbs_sql(ev: str, modes: tuple[str, ...] = ("object", "actor", "tick"), n_sweeps: int = 1, k: int = K, n_ticks: int = N_TICKS, sizes: str = "ev") -> str:
    """CTEs ev, s0, w0, s1, ...: labels before each sweep and the weights of each topic. ev selects event_id and the modes; the table sizes has all values of the actor modes."""
    prior = {"object": "0.5::DOUBLE", "tick": "0.1::DOUBLE"}
    size = lambda m: str(n_ticks) if m == "tick" else f"(SELECT count(DISTINCT {m}) FROM {sizes})"
    cols = ", ".join(["event_id", *modes])
    counts = ", ".join(f"count(*) FILTER (WHERE z = {r}) AS n{r}" for r in range(k))
    out = [f"ev AS ({ev})", f"s0 AS (SELECT {cols}, floor({uniform_sql(42, 'event_id', repr('init'))} * {k})::INTEGER AS z FROM ev)"]
    for i in range(n_sweeps + 1):
        for m in modes:
            out.append(f"c{i}_{m} AS (SELECT {m}, {counts} FROM s{i} GROUP BY {m})")
        out.append(f"t{i} AS (SELECT {counts} FROM s{i})")
        weights = []
        for r in range(k):
            own = f"(s.z = {r})::INTEGER"
            w = f"(cobject.n{r} - {own} + 0.5::DOUBLE)"
            for m in modes[1:]:
                p = prior.get(m, "0.1::DOUBLE")
                w += f" * ((c{m}.n{r} - {own} + {p}) / ((t.n{r} - {own}) + {p} * {size(m)}))"
            weights.append(f"{w} AS w{r}")
        joins = " ".join(f"JOIN c{i}_{m} c{m} ON s.{m} = c{m}.{m}" for m in modes)
        out.append(f"w{i} AS (SELECT s.*, {', '.join(weights)} FROM s{i} s {joins} CROSS JOIN t{i} t)")
        if i < n_sweeps:
            u = uniform_sql(42, "event_id", repr(f"sweep{i + 1}"))
            total = " + ".join(f"w{r}" for r in range(k))
            upto = lambda r: " + ".join(f"w{q}" for q in range(r + 1))
            case = " ".join(f"WHEN {u} * ({total}) < {upto(r)} THEN {r}" for r in range(k - 1))
            out.append(f"s{i + 1} AS (SELECT {cols}, (CASE {case} ELSE {k - 1} END)::INTEGER AS z FROM w{i})")
    return ",\n".join(out)


EV3 = "SELECT event_id, object, actor, tick FROM planted"

# -- the planted model: estimates from the true labels -----------------------------------------------------------------


@cache
def model_sql(where: str = "TRUE", n: int = N_TICKS, source: str = "planted") -> str:
    """CTEs st, nz, om, am, cm, cg (cm over all n ticks): id, topic, n, weight. source has the labelled events."""
    v = "(SELECT count(DISTINCT actor) FROM planted)"
    return f"""st AS MATERIALIZED (SELECT * FROM {source} WHERE {where}),
    topics AS (SELECT unnest(range({K}))::INTEGER AS topic),
    nz AS (SELECT z AS topic, count(*) AS n_topic FROM st GROUP BY z),
    om AS (SELECT o.object AS id, t.topic, coalesce(c.n, 0) AS n, (coalesce(c.n, 0) + 0.5::DOUBLE) / (o.n_id + 1.5::DOUBLE) AS weight
      FROM (SELECT object, count(*) AS n_id FROM st GROUP BY object) o CROSS JOIN topics t LEFT JOIN (SELECT object, z, count(*) AS n FROM st GROUP BY object, z) c ON c.object = o.object AND c.z = t.topic),
    am AS (SELECT o.actor AS id, t.topic, coalesce(c.n, 0) AS n, (coalesce(c.n, 0) + 0.1::DOUBLE) / (nz.n_topic + 0.1::DOUBLE * {v}) AS weight
      FROM (SELECT DISTINCT actor FROM st) o CROSS JOIN topics t JOIN nz USING (topic) LEFT JOIN (SELECT actor, z, count(*) AS n FROM st GROUP BY actor, z) c ON c.actor = o.actor AND c.z = t.topic),
    cg AS (SELECT t.topic, k.tick::BIGINT AS tick, coalesce(c.n, 0) AS n, (coalesce(c.n, 0) + 0.1::DOUBLE) / (nz.n_topic + 0.1::DOUBLE * {n}) AS weight
      FROM topics t CROSS JOIN (SELECT unnest(range({n})) AS tick) k JOIN nz USING (topic) LEFT JOIN (SELECT tick, z, count(*) AS n FROM st GROUP BY tick, z) c ON c.tick = k.tick AND c.z = t.topic),
    cm AS (SELECT tick AS id, topic, n, weight FROM cg WHERE tick IN (SELECT tick FROM st))"""


TRAIN_SQL = model_sql(f"tick < {N_TRAIN}", N_TRAIN)
GAIN_SQL = f"gain AS (SELECT object, {HORIZON} * (count(*) / {N_TRAIN}::DOUBLE) AS g FROM st GROUP BY object)"
#: Forecast of the seasonal profile, and each object's expected events of the horizon.
CHAT_SQL = f"""prof AS (SELECT topic, tick % {PERIOD} AS slot, avg(weight) AS weight FROM cg GROUP BY topic, tick % {PERIOD}),
    raw AS (SELECT topic, t.tick::BIGINT AS tick, weight FROM prof JOIN (SELECT unnest(range({N_TRAIN}, {N_TICKS})) AS tick) t ON t.tick % {PERIOD} = slot),
    chat AS (SELECT topic, tick, weight / sum(weight) OVER (PARTITION BY topic) AS weight FROM raw),
    {GAIN_SQL}"""
#: Regressions work on the weights times the number of ticks, so that their mean is 1.
Y = f"y AS (SELECT topic, tick, weight * {N_TRAIN} AS weight FROM cg)"
LAG = "lg AS (SELECT topic, tick, weight AS y, lag(weight, 1) OVER w AS x1, lag(weight, 2) OVER w AS x2 FROM y WINDOW w AS (PARTITION BY topic ORDER BY tick))"
AR2 = """s2c AS (SELECT topic, count(*) AS m, sum(x1) AS s1, sum(x2) AS s2, sum(y) AS sy, sum(x1 * x1) - sum(x1) * sum(x1) / count(*) AS c11, sum(x1 * x2) - sum(x1) * sum(x2) / count(*) AS c12,
  sum(x2 * x2) - sum(x2) * sum(x2) / count(*) AS c22, sum(x1 * y) - sum(x1) * sum(y) / count(*) AS c1y, sum(x2 * y) - sum(x2) * sum(y) / count(*) AS c2y FROM lg WHERE x2 IS NOT NULL GROUP BY topic),
b2 AS (SELECT *, (c1y * c22 - c2y * c12) / (c11 * c22 - c12 * c12) AS b1, (c2y * c11 - c1y * c12) / (c11 * c22 - c12 * c12) AS b2 FROM s2c),
coef AS (SELECT topic, (sy - b1 * s1 - b2 * s2) / m AS a, b1, b2 FROM b2)"""
#: Free-running forecast of two lags: fw has topic, tick (from the last training tick on) and weight.
RUN2 = f"""fw AS (SELECT topic, {N_TRAIN - 1}::BIGINT AS tick, weight, (SELECT weight FROM y q WHERE q.topic = y.topic AND q.tick = {N_TRAIN - 2}) AS prev FROM y WHERE tick = {N_TRAIN - 1}
  UNION ALL SELECT fw.topic, fw.tick + 1, coef.a + coef.b1 * fw.weight + coef.b2 * fw.prev, fw.weight FROM fw JOIN coef USING (topic) WHERE fw.tick < {N_TICKS - 1})"""
#: The whole chain without true labels: two sweeps over the training events, estimates, regression on two lags, forecast.
CHAIN_SWEEPS = 2
CHAIN = (
    PL, gibbs_sql(f"{EV3} WHERE tick < {N_TRAIN}", n_sweeps=CHAIN_SWEEPS, n_ticks=N_TRAIN, sizes="planted"), model_sql("TRUE", N_TRAIN, f"s{CHAIN_SWEEPS}"), Y, LAG, AR2, RUN2,
    f"raw AS (SELECT topic, tick, greatest(weight, 0) AS weight FROM fw WHERE tick >= {N_TRAIN}), chat AS MATERIALIZED (SELECT topic, tick, weight / sum(weight) OVER (PARTITION BY topic) AS weight FROM raw)", GAIN_SQL,
)
CELLS_SQL = f"cells AS (SELECT object, actor, tick, count(*) AS x FROM planted GROUP BY object, actor, tick), test AS (SELECT * FROM cells WHERE tick >= {N_TRAIN} AND object IN (SELECT id FROM om) AND actor IN (SELECT id FROM am))"


def planted_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The planted view written out, as its columns are drawn from hashes."""
    return settle_once(spark, ("planted", sf_dir), lambda: planted(spark, sf_dir), "planted")


class Planted:
    """The model of the true labels of the first two weeks, and the topics' weekly profile as the forecast of the rest.

    The method's own steps from tensor to counts are checked on it, apart from what inference finds; `Chain` and `Inferred` find their labels.
    """

    k, train, total, period = K, N_TRAIN, N_TICKS, PERIOD

    def __init__(self, spark: SparkSession, sf_dir: str, n: int | None = None):
        n = n or self.train
        self.spark, self.sf_dir, self.n, self.horizon = spark, sf_dir, n, self.total - self.train
        self.all = self.events()
        self.cfg = FacetConfig(**{**sized(self.all).__dict__, "n_ticks": n, "k": self.k})
        self.state = self.labelled(self.all.where(F.col("tick") < n) if n < self.total else self.all)
        self.objects, self.actors = estimate(self.state, "object", self.cfg), estimate(self.state, "actor", self.cfg)
        times = estimate(self.state, "tick", self.cfg).select("topic", F.col("id").alias("tick"), "weight")
        totals = {r["z"]: r["count"] for r in self.state.groupBy("z").count().collect()}
        fill = F.element_at(F.create_map(*(x for z in range(self.cfg.k) for x in (F.lit(z), F.lit(self.cfg.gamma / (totals.get(z, 0) + self.cfg.gamma * n))))), F.col("topic"))
        grid = dense_grid(times, spark, self.cfg.k, n, fill=-1.0)
        self.times = grid.withColumn("weight", F.when(F.col("weight") < 0, fill).otherwise(F.col("weight")))
        self.gain = self.state.groupBy("object").agg((self.horizon * (F.count(F.lit(1)) / float(n))).alias("g"))

    def events(self) -> DataFrame:
        return planted_table(self.spark, self.sf_dir)

    def labelled(self, events: DataFrame) -> DataFrame:
        return events

    @property
    def series(self) -> DataFrame:
        """Topic activity with mean 1, for regressions."""
        return self.times.withColumn("weight", F.col("weight") * self.n)

    def forecast(self) -> DataFrame:
        return seasonal_profile(self.times, self.period, self.train, self.horizon)

    @property
    def chat(self) -> DataFrame:
        return rescale_horizon(self.forecast())

    @property
    def cells(self) -> DataFrame:
        return event_tensor(self.all, ["object", "actor", "tick"])

    @property
    def test(self) -> DataFrame:
        """Test cells of known objects and actors."""
        known = lambda m, d: d.select(F.col("id").alias(m)).distinct()
        return self.cells.where(F.col("tick") >= self.train).join(known("object", self.objects), "object", "left_semi").join(known("actor", self.actors), "actor", "left_semi")


class Chain(Planted):
    """No true labels: two sweeps over the training events, and a regression on two lags run forward. SQL can follow each step."""

    def labelled(self, events: DataFrame) -> DataFrame:
        rows = events.select("event_id", "object", "actor", "tick")
        return settle_once(self.spark, ("chain", self.sf_dir, self.n), lambda: sweeps(settle(init_topics(rows, self.cfg), "state"), self.cfg, 1, CHAIN_SWEEPS), "chain")

    def forecast(self) -> DataFrame:
        return settle_once(self.spark, ("chain forecast", self.sf_dir, self.n), lambda: forecast_ar(self.series, fit_ar2(self.series), self.horizon), "forecast")


class Inferred(Planted):
    """The method end to end (forecasts of 0 are raised to a millionth of the mean, so that perplexities are finite): labels that the sampler finds in the training events, of several restarts those of the best likelihood,
    and the multi-scale forecast of their topics.

    True labels only give the found topics their names, by matching objects, so that measures by topic can be compared; a log
    without them keeps the sampler's numbers.
    """

    #: Sweeps and restarts, and whether there are true labels to name the topics after.
    sweeps, restarts, named = 20, 3, True

    def labelled(self, events: DataFrame) -> DataFrame:
        def fit() -> DataFrame:
            model = fit_facets(events.select("event_id", "object", "actor", "tick"), self.cfg, sweeps=self.sweeps, restarts=self.restarts)
            if not self.named:
                return model.state
            names = match_topics(estimate(events, "object", self.cfg), model.objects(), self.k)
            named = F.element_at(F.create_map(*(F.lit(v) for pair in names.items() for v in pair)), F.col("z"))
            return model.state.withColumn("z", named.cast("int"))

        return settle_once(self.spark, (type(self).__name__, self.sf_dir, self.n), fit, "inferred")

    def forecast(self) -> DataFrame:
        return settle_once(self.spark, (type(self).__name__, "forecast", self.sf_dir, self.n), lambda: multi_scale(self.n).forecast(self.series, self.horizon).withColumn("weight", F.greatest("weight", F.lit(1e-6))), "forecast")


class InferredSix(Inferred):
    """Six topics: the planted three, and three more with objects of their own and the day turned by half, as in the second facet plot."""

    k, sweeps, restarts = 6, 15, 2

    def events(self) -> DataFrame:
        return settle_once(self.spark, ("planted six", self.sf_dir), lambda: planted_six(self.spark, self.sf_dir), "planted")


class InferredThirty(Inferred):
    """Thirty topics, as many as the reference has in its forecasts, from one chain of twelve sweeps."""

    k, sweeps, restarts, named = 30, 12, 1, False


class InferredViewing(Inferred):
    """The second log: purchases of the hundred most bought parts by customers, in weeks; two thirds train."""

    train, total, period = 230, 345, 52
    sweeps, restarts, named = 15, 2, False

    def events(self) -> DataFrame:
        return settle_once(self.spark, ("viewing", self.sf_dir), lambda: viewing_top(self.spark, self.sf_dir, 100), "viewing")
