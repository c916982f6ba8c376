"""Forecasts of topic activity by regression on lags of several window lengths, and what they say of cells.

Regression works on k series; counts of cells, of wildcard sums and whole event sets follow from the factors.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from eventfacets.functions.rng import uniform
from eventfacets.plans.gibbs import FacetConfig, fit_levels_naive, match_topics
from eventfacets.plans.multiscale import dense_grid, scale_up, windows_geometric
from eventfacets.scratch import settle
from eventfacets.ship import ship_package


def lag_design(c0: DataFrame, lags: int) -> DataFrame:
    """topic, tick, y, x1, x2, ...: rows whose lags all exist."""
    rows = c0.select("topic", "tick", F.col("weight").alias("y"), *(F.lag("weight", i).over(Window.partitionBy("topic").orderBy("tick")).alias(f"x{i}") for i in range(1, lags + 1)))
    return rows.where(F.col(f"x{lags}").isNotNull())


def lag_design_ms(c0: DataFrame, windows: Sequence[int], lags: int, mode: str = "sliding", pad: str = "available") -> DataFrame:
    """topic, tick, level, lag, x. Sliding lags step by ticks; strided lags step by the level's own window."""
    levels = scale_up(c0, windows, pad)
    by = Window.partitionBy("level", "topic").orderBy("tick")
    length = {h: w for h, w in enumerate(windows)}
    out = []
    for i in range(1, lags + 1):
        for h in length:
            shift = i if mode == "sliding" else 1 + (i - 1) * length[h]
            out.append(F.when(F.col("level") == h, F.lag("weight", shift).over(by)))
    picked = [F.coalesce(*out[(i - 1) * len(windows) : i * len(windows)]) for i in range(1, lags + 1)]
    rows = levels.withColumn("lags", F.array(*picked)).select("topic", "tick", "level", F.posexplode("lags").alias("at", "x"))
    return rows.where(F.col("x").isNotNull()).select("topic", "tick", "level", (F.col("at") + 1).alias("lag"), "x")


def fit_ar1(c0: DataFrame) -> DataFrame:
    """topic, a, b of y = a + b * (last y), by least squares."""
    m, x, y, xx, xy = F.count(F.lit(1)), F.sum("x1"), F.sum("y"), F.sum(F.col("x1") * F.col("x1")), F.sum(F.col("x1") * F.col("y"))
    sums = lag_design(c0, 1).groupBy("topic").agg(m.alias("m"), x.alias("x"), y.alias("y"), xx.alias("xx"), xy.alias("xy"))
    b = F.try_divide(F.expr("m * xy - x * y"), F.expr("m * xx - x * x"))
    return sums.withColumn("b", F.coalesce(b, F.lit(0.0))).select("topic", ((F.col("y") - F.col("b") * F.col("x")) / F.col("m")).alias("a"), "b")


def fit_ar2(c0: DataFrame) -> DataFrame:
    """topic, a, b1, b2 by the normal equations of centred sums."""
    d = lag_design(c0, 2)
    pairs = {"s11": "x1*x1", "s12": "x1*x2", "s22": "x2*x2", "s1y": "x1*y", "s2y": "x2*y", "s1": "x1", "s2": "x2", "sy": "y"}
    s = d.groupBy("topic").agg(F.count(F.lit(1)).alias("m"), *(F.sum(F.expr(v)).alias(k) for k, v in pairs.items()))
    for k, (u, v) in {"s11": ("s1", "s1"), "s12": ("s1", "s2"), "s22": ("s2", "s2"), "s1y": ("s1", "sy"), "s2y": ("s2", "sy")}.items():
        s = s.withColumn(f"c{k[1:]}", F.col(k) - F.col(u) * F.col(v) / F.col("m"))
    s = s.withColumns({"det": F.expr("c11 * c22 - c12 * c12")})
    s = s.withColumns({"b1": F.expr("(c1y * c22 - c2y * c12) / det"), "b2": F.expr("(c2y * c11 - c1y * c12) / det")})
    return s.select("topic", F.expr("(sy - b1 * s1 - b2 * s2) / m").alias("a"), "b1", "b2")


# -- many lags and levels: one task a topic ----------------------------------------------------------------------------


def _offsets(windows: Sequence[int], lags: int, mode: str) -> tuple[np.ndarray, np.ndarray]:
    """Of each regressor: how far before the target its window ends, and the window's length."""
    pairs = [(i if mode == "sliding" else 1 + (i - 1) * w, w) for w in windows for i in range(1, lags + 1)]
    return np.array([p[0] for p in pairs]), np.array([p[1] for p in pairs])


def _rows(sums: np.ndarray, offsets: tuple[np.ndarray, np.ndarray], at: np.ndarray) -> np.ndarray:
    """Regressors of the positions `at` from prefix sums: means over the part of each window that exists, 0 where none does."""
    end = at[:, None] - offsets[0] + 1
    begin = np.maximum(end - offsets[1], 0)
    return np.where(end > 0, (sums[np.maximum(end, 0)] - sums[begin]) / np.maximum(end - begin, 1), 0.0)


def _prefix(y: np.ndarray) -> np.ndarray:
    return np.concatenate([[0.0], np.cumsum(y)])


def _features(y: np.ndarray, windows: Sequence[int], lags: int, mode: str, at: int) -> np.ndarray:
    """The regressors of position `at` (which need not exist yet) from the ticks before it."""
    return _rows(_prefix(y[:at]), _offsets(windows, lags, mode), np.array([at]))[0]


def ridge_fit(x: np.ndarray, y: np.ndarray, ridge: float) -> np.ndarray:
    """Coefficients and, last, the intercept, which has no ridge."""
    x = np.column_stack([x, np.ones(len(x))])
    penalty = np.diag([ridge] * (x.shape[1] - 1) + [0.0])
    return np.linalg.lstsq(x.T @ x + penalty, x.T @ y, rcond=None)[0]


def roll(y: np.ndarray, b: np.ndarray, windows: Sequence[int], lags: int, mode: str, horizon: int) -> np.ndarray:
    """Free-running forecast: each step sees the ones before; clipped to 0 and three times the training maximum."""
    cap, n, offsets = 3 * max(y.max(initial=0.0), 1e-12), len(y), _offsets(windows, lags, mode)
    sums, out = np.concatenate([_prefix(y), np.zeros(horizon)]), np.zeros(horizon)
    for t in range(n, n + horizon):
        out[t - n] = min(max(_rows(sums, offsets, np.array([t]))[0] @ b[:-1] + b[-1], 0.0), cap)
        sums[t + 1] = sums[t] + out[t - n]
    return out


@dataclass(frozen=True)
class Design:
    """Window lengths, lags of each, and how lags step."""

    windows: tuple[int, ...]
    lags: int
    mode: str = "sliding"

    def reach(self) -> int:
        """Ticks before the first row whose lags are all whole windows."""
        longest = max(self.windows)
        return longest + self.lags if self.mode == "sliding" else longest * self.lags


@dataclass(frozen=True)
class Forecaster:
    """Ridge, and one of the designs if there are several, are chosen by free-running over the last fifth of the training ticks.

    A design of window length 1 alone with as many coefficients is the single-scale form.
    """

    designs: tuple[Design, ...]
    ridges: tuple[float, ...] = (0.01, 0.1, 1.0, 10.0)

    def _fit(self, y: np.ndarray, d: Design, ridge: float) -> np.ndarray:
        first = min(d.reach(), len(y) // 2)
        return ridge_fit(_rows(_prefix(y), _offsets(d.windows, d.lags, d.mode), np.arange(first, len(y))), y[first:], ridge)

    def series(self, y: np.ndarray, horizon: int) -> np.ndarray:
        scale = y.mean() or 1.0
        y, n = y / scale, len(y)
        cut = n - max(1, n // 5)
        tried = []
        for i, d in enumerate(self.designs):
            for ridge in self.ridges:
                got = roll(y[:cut], self._fit(y[:cut], d, ridge), d.windows, d.lags, d.mode, n - cut)
                tried.append((float(((got - y[cut:]) ** 2).mean()), i, ridge))
        _, i, ridge = min(tried)
        d = self.designs[i]
        return roll(y, self._fit(y, d, ridge), d.windows, d.lags, d.mode, horizon) * scale

    def forecast(self, c0: DataFrame, horizon: int) -> DataFrame:
        """topic, tick, weight for the horizon after the last tick; one task a topic of n + horizon numbers."""
        if horizon < 1:
            raise ValueError("the horizon is at least one tick")
        ship_package(c0.sparkSession)

        def one(rows: pd.DataFrame) -> pd.DataFrame:
            rows = rows.sort_values("tick")
            got = self.series(rows["weight"].to_numpy(float), horizon)
            return pd.DataFrame({"topic": rows["topic"].iloc[0], "tick": rows["tick"].max() + 1 + np.arange(horizon), "weight": got})

        return c0.groupBy("topic").applyInPandas(one, "topic int, tick long, weight double")


def forecast_naive_levels(series: dict[int, DataFrame], horizon: int, lags: int = 5, ridge: float = 0.1) -> DataFrame:
    """topic, tick, weight from levels that have an inference each: series by window length, on that level's own ticks, topics
    already named alike. A level's regressors are its last whole windows; those of the finest level roll with the forecast."""
    if horizon < 1 or 1 not in series:
        raise ValueError("the horizon is at least one tick, and the level of single ticks is needed")
    ship_package(series[1].sparkSession)
    lengths = sorted(series)
    rows = None
    for w in lengths:
        one = series[w].select("topic", "tick", F.lit(w).alias("length"), "weight")
        rows = one if rows is None else rows.unionByName(one)

    def one(part: pd.DataFrame) -> pd.DataFrame:
        y = {}
        for w in lengths:
            own = part[part["length"] == w].set_index("tick")["weight"]
            y[w] = own.reindex(range(int(own.index.max()) + 1), fill_value=0.0).to_numpy(float)
            y[w] = y[w] / (y[w].mean() or 1.0)
        n, level = len(y[1]), part[part["length"] == 1]["weight"].mean()

        def features(y1: np.ndarray, t: int) -> np.ndarray:
            out = [y1[t - i] if t >= i else 0.0 for i in range(1, lags + 1)]
            for w in lengths[1:]:
                last = min(t // w, len(y[w])) - 1
                out += [y[w][last - i] if last >= i else 0.0 for i in range(lags)]
            return np.array(out)

        b = ridge_fit(np.array([features(y[1], t) for t in range(lags, n)]), y[1][lags:], ridge)
        y1 = np.concatenate([y[1], np.zeros(horizon)])
        for t in range(n, n + horizon):
            y1[t] = min(max(features(y1, t) @ b[:-1] + b[-1], 0.0), 3 * y[1].max())
        return pd.DataFrame({"topic": part["topic"].iloc[0], "tick": n + np.arange(horizon), "weight": y1[n:] * level})

    return rows.groupBy("topic").applyInPandas(one, "topic int, tick long, weight double")


def forecast_per_level(events: DataFrame, cfg: FacetConfig, windows: Sequence[int], sweeps: int, horizon: int, lags: int = 5) -> DataFrame:
    """topic, tick, weight: an inference for each window length, its topics named after those of single ticks, and one regression
    on the lags of all levels. What sharing one inference saves."""
    models = fit_levels_naive(events, cfg, windows, sweeps)
    series = {}
    for w, model in models.items():
        rows = model.times().select("topic", F.col("id").alias("tick"), "weight")
        if w != 1:
            names = match_topics(models[1].objects(), model.objects(), cfg.k)
            rows = rows.withColumn("topic", F.element_at(F.create_map(*(F.lit(v).cast("int") for pair in names.items() for v in pair)), F.col("topic")))
        series[w] = dense_grid(rows, events.sparkSession, cfg.k, -(-cfg.n_ticks // w))
    return forecast_naive_levels(series, horizon, lags)


def single_scale(coefficients: int = 40) -> Forecaster:
    return Forecaster((Design((1,), coefficients),))


def multi_scale(n: int, coefficients: int = 40, base: int = 2) -> Forecaster:
    """The shorter half of the geometric window lengths, lags stepping by each level's own window, so that the longest level
    looks back over half of the training range. Which form is the default was settled on synthetic cycles, not by data set."""
    windows = tuple(windows_geometric(n, base))
    few = windows[: max(2, len(windows) // 2)]
    return Forecaster((Design(few, max(1, coefficients // len(few)), "strided"),))


def forecast_ar(c0: DataFrame, coefs: DataFrame, horizon: int) -> DataFrame:
    """topic, tick, weight from coefficients a, b (or a, b1, b2), each step on the ones before; no clipping."""
    names = [c for c in coefs.columns if c.startswith("b")]
    ship_package(c0.sparkSession)

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("tick")
        y, first = rows["weight"].tolist(), rows.iloc[0]
        for _ in range(horizon):
            y.append(first["a"] + sum(first[b] * y[-1 - i] for i, b in enumerate(names)))
        return pd.DataFrame({"topic": first["topic"], "tick": rows["tick"].max() + 1 + np.arange(horizon), "weight": y[len(rows) :]}).astype({"topic": "int32", "tick": "int64"})

    return c0.join(F.broadcast(coefs), "topic").groupBy("topic").applyInPandas(one, "topic int, tick long, weight double")


def one_step(c0: DataFrame, coefs: DataFrame) -> DataFrame:
    """topic, tick, weight: y predicted from the true last tick."""
    return lag_design(c0, 1).join(F.broadcast(coefs), "topic").select("topic", "tick", (F.col("a") + F.col("b") * F.col("x1")).alias("weight"))


def seasonal_profile(c0: DataFrame, period: int, first: int, horizon: int) -> DataFrame:
    """topic, tick, weight: the mean of the training ticks at the same place of the period."""
    slot = c0.groupBy("topic", (F.col("tick") % period).alias("slot")).agg(F.avg("weight").alias("weight"))
    ahead = c0.sparkSession.range(first, first + horizon).withColumnRenamed("id", "tick")
    return ahead.join(slot, F.col("tick") % period == F.col("slot")).select("topic", "tick", "weight")


def rescale_horizon(chat: DataFrame) -> DataFrame:
    """Weights clipped at 0 that sum to one by topic over the horizon; a topic without any says nothing of when, so its ticks are alike."""
    clipped = chat.withColumn("weight", F.greatest("weight", F.lit(0.0)))
    by = Window.partitionBy("topic")
    share = F.try_divide(F.col("weight"), F.sum("weight").over(by))
    return clipped.withColumn("weight", F.coalesce(share, 1.0 / F.count(F.lit(1)).over(by)))


# -- from topics back to counts ----------------------------------------------------------------------------------------


def vectors(matrix: DataFrame, k: int, fill: Column | None = None) -> DataFrame:
    """id, v: the long rows of a matrix as one array a value."""
    parts = [F.coalesce(F.max(F.when(F.col("topic") == r, F.col("weight"))), F.lit(0.0)) for r in range(k)]
    return matrix.groupBy("id").agg(F.array(*parts).alias("v"))


def by_tick(chat: DataFrame, k: int) -> DataFrame:
    return vectors(chat.withColumnRenamed("tick", "id"), k).withColumnRenamed("id", "tick")


def estimate_counts(wanted: DataFrame, objects: DataFrame, actors: DataFrame, chat: DataFrame, gain: DataFrame, k: int) -> DataFrame:
    """wanted (object, actor, tick) with xhat = gain * sum over topics of the three weights; gain: object, g."""
    o, a, c = vectors(objects, k), vectors(actors, k), by_tick(chat, k)
    rows = (
        wanted.join(o.select(F.col("id").alias("object"), F.col("v").alias("o")), "object").join(gain, "object")
        .join(a.select(F.col("id").alias("actor"), F.col("v").alias("a")), "actor").join(F.broadcast(c.withColumnRenamed("v", "c")), "tick")
    )
    terms = [F.get("o", F.lit(r)) * F.get("a", F.lit(r)) * F.get("c", F.lit(r)) for r in range(k)]
    return rows.select("object", "actor", "tick", (F.col("g") * sum(terms[1:], terms[0])).alias("xhat"))


def topic_mass(objects: DataFrame, gain: DataFrame) -> DataFrame:
    """topic, q: expected events of each topic, the sum of gain * weight over objects; a wildcard object costs k numbers."""
    return objects.join(gain, objects["id"] == gain["object"]).groupBy("topic").agg(F.sum(F.col("g") * F.col("weight")).alias("q"))


def estimate_marginal(keep: str, objects: DataFrame, actors: DataFrame, chat: DataFrame, gain: DataFrame) -> DataFrame:
    """Expected counts of actor by tick, object by tick, or tick, by summing factors first."""
    c = F.broadcast(chat.select("topic", "tick", F.col("weight").alias("c")))
    if keep == "object":
        rows = objects.join(gain, objects["id"] == gain["object"]).join(c, "topic")
        return rows.groupBy("object", "tick").agg(F.sum(F.col("g") * F.col("weight") * F.col("c")).alias("xhat"))
    mass = F.broadcast(topic_mass(objects, gain))  # k rows
    if keep == "actor":
        return actors.join(mass, "topic").join(c, "topic").groupBy(F.col("id").alias("actor"), "tick").agg(F.sum(F.col("q") * F.col("weight") * F.col("c")).alias("xhat"))
    return chat.join(mass, "topic").groupBy("tick").agg(F.sum(F.col("q") * F.col("weight")).alias("xhat"))


def top_forecasts(objects: DataFrame, actors: DataFrame, chat: DataFrame, gain: DataFrame, tick: int, m: int, k: int) -> DataFrame:
    """The m cells of a tick with the greatest estimate.

    A cell is a sum over topics, so one of the m best is, in some topic, among the best by object and by actor only in the
    sense of a bound: for each object, actors are ranked by the same topic's order. Candidates are pairs of the best
    objects and actors of each topic; more are taken until the bound of what is left out is below the m-th estimate. Where
    long lists don't reach that, all cells are estimated whose object with any actor, and whose actor with any object, could
    reach the m-th estimate so far; no other cell can be among the best.
    """
    c = chat.where(F.col("tick") == tick)
    size = m
    while True:
        rank = lambda d, w: d.withColumn("rank", F.row_number().over(Window.partitionBy("topic").orderBy(w.desc(), "id")))
        og = rank(objects.join(gain, objects["id"] == gain["object"]).select("topic", "id", (F.col("g") * F.col("weight")).alias("w")), F.col("w"))
        ac = rank(actors.select("topic", "id", F.col("weight").alias("w")), F.col("w"))
        pairs = (
            og.where(F.col("rank") <= size).select("topic", F.col("id").alias("object"))
            .join(ac.where(F.col("rank") <= size).select("topic", F.col("id").alias("actor")), "topic").select("object", "actor").distinct().withColumn("tick", F.lit(tick).cast("long"))
        )
        best = estimate_counts(pairs, objects, actors, chat, gain, k).orderBy(F.col("xhat").desc(), "object", "actor").limit(m)
        edge = lambda d, name: d.groupBy("topic").agg(F.max("w").alias(f"{name}_top"), F.coalesce(F.max(F.when(F.col("rank") == size + 1, F.col("w"))), F.lit(0.0)).alias(f"{name}_next"))
        left = edge(og, "o").join(edge(ac, "a"), "topic").join(c, "topic").agg(F.sum(F.greatest(F.expr("o_top * a_next"), F.expr("o_next * a_top")) * F.col("weight"))).first()[0] or 0.0
        least = best.agg(F.min("xhat"), F.count(F.lit(1))).first()
        if left == 0 or (least[1] == m and least[0] >= left):
            return best
        if size >= 64 * m:
            floor = least[0] * (1 - 1e-9) if least[1] == m else 0.0
            could = lambda d, other: d.join(F.broadcast(other.groupBy("topic").agg(F.max("w").alias("top"))), "topic").join(F.broadcast(c), "topic").groupBy("id").agg(F.sum(F.col("w") * F.col("top") * F.col("weight")).alias("most")).where(F.col("most") >= floor)
            pairs = could(og, ac).select(F.col("id").alias("object")).crossJoin(could(ac, og).select(F.col("id").alias("actor"))).withColumn("tick", F.lit(tick).cast("long"))
            return estimate_counts(pairs, objects, actors, chat, gain, k).orderBy(F.col("xhat").desc(), "object", "actor").limit(m)
        size *= 4


# -- event sets --------------------------------------------------------------------------------------------------------


def integer_cdf(counts: DataFrame, by: str, value: str, n: str, blocks: int = 0) -> DataFrame:
    """by, value, lo, hi: slots of integers from 0, in the order of value.

    With blocks, for many values: values are cut into ranges, summed by range, and each range is numbered from where the ranges
    before it end, so that no task has all values of a key.
    """
    counts = counts.where(F.col(n) > 0).select(by, value, n)
    before = F.lit(0)
    part = [by]
    if blocks:
        counts = settle(counts.repartitionByRange(blocks, value).withColumn("block", F.spark_partition_id()), "slots")
        earlier = F.sum(n).over(Window.partitionBy(by).orderBy("block").rowsBetween(Window.unboundedPreceding, -1))
        offsets = counts.groupBy(by, "block").agg(F.sum(n).alias(n)).select(by, "block", F.coalesce(earlier, F.lit(0)).alias("before"))
        counts, before, part = counts.join(offsets, [by, "block"]), F.col("before"), [by, "block"]
    upto = F.sum(n).over(Window.partitionBy(*part).orderBy(value)) + before
    return counts.withColumn("hi", upto).select(by, value, (F.col("hi") - F.col(n)).alias("lo"), "hi")


def draw_from(rows: DataFrame, cdf: DataFrame, by: str, value: str, u: Column, width: int = 256) -> DataFrame:
    """Adds the value whose slot holds u times the total. Slots and draws meet by bucket of integers, an equi-join that needs no scan of slots."""
    total = cdf.groupBy(by).agg(F.max("hi").alias("slots"))
    drawn = rows.join(total, by).withColumn("x", F.floor(u * F.col("slots")).cast("long")).withColumn("bucket", F.expr(f"x div {width}"))
    buckets = cdf.withColumn("bucket", F.explode(F.sequence(F.expr(f"lo div {width}"), F.expr(f"(hi - 1) div {width}"))))
    return drawn.join(buckets, [by, "bucket"]).where("x >= lo AND x < hi").drop("slots", "x", "bucket", "lo", "hi")


#: Forecast weights, which sum to one by topic, become whole numbers in these units, so that draws are exact on any engine.
TICK_UNITS = 1_000_000


def generate_events(state: DataFrame, chat: DataFrame, n_train: int, horizon: int, seed: int, replicate: int = 0) -> DataFrame:
    """object, entry, z, actor, tick: events of the horizon drawn from the counts of labelled training events and a forecast.

    Each object has round(horizon * its mean events a tick) entries; topic by the object's counts, actor by the topic's
    counts, tick by the topic's forecast activity. Draws are keyed by object and entry.
    """
    budget = state.groupBy("object").agg(F.floor(F.count(F.lit(1)) * horizon / n_train + 0.5).cast("long").alias("m")).where("m > 0")
    entries = budget.select("object", F.explode(F.sequence(F.lit(1).cast("long"), F.col("m"))).alias("entry"))
    u = lambda salt: uniform(seed, F.lit(replicate), F.col("object"), F.col("entry"), salt)
    topics = integer_cdf(state.groupBy("object", "z").agg(F.count(F.lit(1)).alias("n")), "object", "z", "n")
    actors = integer_cdf(state.groupBy("z", "actor").agg(F.count(F.lit(1)).alias("n")), "z", "actor", "n", 64)
    ticks = integer_cdf(chat.select(F.col("topic").alias("z"), "tick", F.round(F.col("weight") * TICK_UNITS).cast("long").alias("n")), "z", "tick", "n")
    out = draw_from(entries, topics, "object", "z", u("topic"))
    out = draw_from(out, actors, "z", "actor", u("actor"))
    return draw_from(out, ticks, "z", "tick", u("tick"), 1 + TICK_UNITS // 1000).select("object", "entry", "z", "actor", "tick")
