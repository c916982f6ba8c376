"""Baselines: pairwise and marginal autoregression, state space, drifting topics, LDA, wavelets, tensor factors, controls."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from eventfacets.plans.forecast import vectors
from eventfacets.plans.lanczos import left_vectors
from eventfacets.scratch import settle
from eventfacets.ship import ship_package


# -- autoregression of single series -----------------------------------------------------------------------------------


def sparse_lag_sums(cells: DataFrame, keys: tuple[str, ...], lags: int, n: int) -> DataFrame:
    """keys, m, s0, q0, and for each lag s_i, q_i, c_i: sums over the ticks t = lags..n-1 of x_t, x_t**2, x_(t-i), x_(t-i)**2 and x_t * x_(t-i).

    Only cells that occur are read: products come from joining a series' cells at tick and tick + i, so that the cost is cells
    times lags, not pairs times ticks.
    """
    own = cells.select(*keys, "tick", "x")
    sums = [F.sum(F.when(F.col("tick") >= lags, F.col("x"))).alias("s0"), F.sum(F.when(F.col("tick") >= lags, F.col("x") * F.col("x"))).alias("q0")]
    for i in range(1, lags + 1):
        inside = (F.col("tick") >= lags - i) & (F.col("tick") < n - i)
        sums += [F.sum(F.when(inside, F.col("x"))).alias(f"s{i}"), F.sum(F.when(inside, F.col("x") * F.col("x"))).alias(f"q{i}")]
    base = own.groupBy(*keys).agg(F.lit(n - lags).cast("long").alias("m"), *sums)
    shift = F.explode(F.sequence(F.lit(0), F.lit(lags)))
    moved = own.select(*keys, F.col("x").alias("past"), F.col("tick").alias("t0"), shift.alias("i"))
    moved = moved.withColumn("tick", F.col("t0") + F.col("i"))
    # Products of x_(t-i) and x_(t-j) for j <= i, at targets t inside the training range.
    pair = moved.alias("a").join(moved.alias("b"), [F.col(f"a.{k}") == F.col(f"b.{k}") for k in (*keys, "tick")]).where((F.col("a.i") > F.col("b.i")) & (F.col("a.tick") >= lags) & (F.col("a.tick") < n))
    prods = pair.groupBy(*(F.col(f"a.{k}").alias(k) for k in keys)).agg(
        *(F.sum(F.when((F.col("a.i") == i) & (F.col("b.i") == j), F.col("a.past") * F.col("b.past"))).alias(f"c{i}_{j}") for i in range(1, lags + 1) for j in range(i))
    )
    out = base.join(prods, list(keys), "left")
    return out.fillna(0)


def fit_sparse_ar(cells: DataFrame, keys: tuple[str, ...], lags: int, n: int, least: int = 1, ridge: float = 0.0) -> DataFrame:
    """keys, a, b (array): least squares of each series on its lags; series of fewer than `least` cells predict their mean.

    Collinear lags, which have no unique solution, get the one of the least norm.
    """
    sums = sparse_lag_sums(cells, keys, lags, n).join(cells.groupBy(*keys).agg(F.count(F.lit(1)).alias("support")), list(keys))
    ship_package(cells.sparkSession)
    names = [c for c in sums.columns if c not in keys]

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            v = {c: np.array(batch.column(c).to_pylist(), float) for c in names}
            size, m = batch.num_rows, v["m"]
            gram, rhs = np.zeros((size, lags, lags)), np.zeros((size, lags))
            for i in range(1, lags + 1):
                rhs[:, i - 1] = v[f"c{i}_0"] * m - v[f"s{i}"] * v["s0"]  # times m: whole numbers, so that collinear lags are exactly so
                for j in range(1, i + 1):
                    raw = v[f"q{i}"] if i == j else v[f"c{i}_{j}"]
                    gram[:, i - 1, j - 1] = gram[:, j - 1, i - 1] = raw * m - v[f"s{i}"] * v[f"s{j}"]
            gram += ridge * m[:, None, None] * np.eye(lags)
            b = np.einsum("nij,nj->ni", np.linalg.pinv(gram, rcond=1e-12), rhs)
            b[v["support"] < least] = 0
            a = (v["s0"] - (b * np.stack([v[f"s{i}"] for i in range(1, lags + 1)], 1)).sum(1)) / m
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keys), pa.array(a), pa.array(b.tolist(), pa.list_(pa.float64()))], names=[*keys, "a", "b"])

    kinds = dict(cells.dtypes)
    return sums.mapInArrow(solve, ", ".join(f"{k} {kinds[k]}" for k in keys) + ", a double, b array<double>")


def fit_long_ar(cells: DataFrame, keys: tuple[str, ...], lags: int, n: int, ridge: float = 1e-3) -> DataFrame:
    """keys, a, b: the fit of `fit_sparse_ar` for many lags, of every series that occurs, however few its cells.

    A series' cells meet in one task. Its Gram matrix follows from one row of lagged products, as the next entry of a diagonal
    gains one product and loses another: ticks times lags a series, not ticks times lags squared.
    """
    if not 0 < lags < n:
        raise ValueError(f"{lags} lags of {n} ticks")
    ship_package(cells.sparkSession)
    past = cells.where(F.col("tick") < n).groupBy(*keys).agg(F.collect_list(F.struct("tick", "x")).alias("past"))
    kinds, m = dict(cells.dtypes), n - lags

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                batch = whole.slice(at, 512)
                y = np.zeros((batch.num_rows, n))
                for r, cs in enumerate(batch.column("past").to_pylist()):
                    for c in cs:
                        y[r, c["tick"]] = c["x"]
                raw = np.zeros((batch.num_rows, lags + 1, lags + 1))
                raw[:, 0] = raw[:, :, 0] = np.stack([(y[:, lags:] * y[:, lags - j : n - j]).sum(1) for j in range(lags + 1)], 1)
                enters, leaves = y[:, :lags][:, ::-1], y[:, m:][:, ::-1]
                for i in range(lags):
                    raw[:, i + 1, 1:] = raw[:, i, :-1] + enters[:, i, None] * enters - leaves[:, i, None] * leaves
                upto = np.pad(y.cumsum(1), ((0, 0), (1, 0)))
                s = np.stack([upto[:, n - i] - upto[:, lags - i] for i in range(lags + 1)], 1)
                gram = raw * m - s[:, :, None] * s[:, None]
                b = np.linalg.solve(gram[:, 1:, 1:] + ridge * m * np.eye(lags), gram[:, 1:, :1])[..., 0]
                a = (s[:, 0] - (b * s[:, 1:]).sum(1)) / m
                yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keys), pa.array(a), pa.array(b.tolist(), pa.list_(pa.float64()))], names=[*keys, "a", "b"])

    return past.mapInArrow(solve, ", ".join(f"{k} {kinds[k]}" for k in keys) + ", a double, b array<double>")


def fit_dense_ar(cells: DataFrame, pairs: DataFrame, keys: tuple[str, ...], lags: int, n: int, ridge: float = 1e-3) -> DataFrame:
    """keys, a, b: the same fit with every series written out, empty ones included: pairs times ticks times lags squared."""
    ship_package(cells.sparkSession)
    past = cells.where(F.col("tick") < n).groupBy(*keys).agg(F.collect_list(F.struct("tick", "x")).alias("past"))
    kinds = dict(cells.dtypes)

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                y = np.zeros((batch.num_rows, n))
                for r, cs in enumerate(batch.column("past").to_pylist()):
                    for c in cs or ():
                        y[r, c["tick"]] = c["x"]
                x = np.stack([y[:, lags - i : n - i] for i in range(1, lags + 1)] + [np.ones((batch.num_rows, n - lags))], 2)
                gram = np.einsum("nti,ntj->nij", x, x) + ridge * np.diag([1.0] * lags + [1e-9])
                b = np.linalg.solve(gram, np.einsum("nti,nt->ni", x, y[:, lags:])[..., None])[..., 0]
                yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keys), pa.array(b[:, -1]), pa.array(b[:, :-1].tolist(), pa.list_(pa.float64()))], names=[*keys, "a", "b"])

    return pairs.join(past, list(keys), "left").mapInArrow(solve, ", ".join(f"{k} {kinds[k]}" for k in keys) + ", a double, b array<double>")


def forecast_sparse_ar(cells: DataFrame, coefs: DataFrame, keys: tuple[str, ...], n: int, horizon: int) -> DataFrame:
    """keys, tick, xhat: free-running, from each series' last ticks; clipped to 0 and three times the training maximum, as topic forecasts are."""
    ship_package(cells.sparkSession)
    lags = cells.where(F.col("tick") < n).groupBy(*keys).agg(F.collect_list(F.struct("tick", "x")).alias("past"))
    rows = coefs.join(lags, list(keys))
    kinds = dict(cells.dtypes)

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = np.array(batch.column("a").to_pylist()), np.array(batch.column("b").to_pylist())
            w = b.shape[1]
            y, cap = np.zeros((batch.num_rows, w + horizon)), np.zeros(batch.num_rows)
            for r, past in enumerate(batch.column("past").to_pylist()):
                for p in past:
                    cap[r] = max(cap[r], 3 * p["x"])
                    if p["tick"] >= n - w:
                        y[r, p["tick"] - (n - w)] = p["x"]
            for t in range(w, w + horizon):
                y[:, t] = np.clip(a + (y[:, t - w : t][:, ::-1] * b).sum(1), 0, cap)
            at = pa.array(np.repeat(np.arange(batch.num_rows), horizon))
            yield pa.RecordBatch.from_arrays([*(batch.column(k).take(at) for k in keys), pa.array(np.tile(np.arange(n, n + horizon), batch.num_rows)), pa.array(y[:, w:].ravel())], names=[*keys, "tick", "xhat"])

    return rows.mapInArrow(go, ", ".join(f"{k} {kinds[k]}" for k in keys) + ", tick long, xhat double")


# -- state space -------------------------------------------------------------------------------------------------------


def tick_gram(cells: DataFrame, keys: tuple[str, ...], log: bool = True) -> DataFrame:
    """t, s, g: inner products of ticks over all series, of log1p counts or plain counts, from cells that occur (t <= s)."""
    own = cells.select(*keys, "tick", (F.log1p("x") if log else F.col("x").cast("double")).alias("v"))
    a, b = own.select(*keys, F.col("tick").alias("t"), F.col("v").alias("va")), own.select(*keys, F.col("tick").alias("s"), F.col("v").alias("vb"))
    return a.join(b, list(keys)).where("t <= s").groupBy("t", "s").agg(F.sum(F.col("va") * F.col("vb")).alias("g"))


def series_means(cells: DataFrame, keys: tuple[str, ...], n: int, log: bool = True) -> DataFrame:
    """keys, mu: the mean over all n ticks of each series, ticks without a cell included."""
    v = F.log1p("x") if log else F.col("x").cast("double")
    return cells.groupBy(*keys).agg((F.sum(v) / n).alias("mu"))


def centred_gram(cells: DataFrame, keys: tuple[str, ...], n: int, log: bool = True) -> DataFrame:
    """t, s, g for all t <= s: inner products of ticks over series less their means.

    Only cells that occur are read: the product of two centred ticks is the plain product, less what means times each tick's
    values sum to, plus the sum of squared means.
    """
    spark = cells.sparkSession
    v = F.log1p("x") if log else F.col("x").cast("double")
    means = series_means(cells, keys, n, log)
    by_tick_ = cells.join(means, list(keys)).groupBy("tick").agg(F.sum(v * F.col("mu")).alias("a"))
    square = means.agg(F.coalesce(F.sum(F.col("mu") * F.col("mu")), F.lit(0.0)).alias("m"))
    ticks = spark.range(n).withColumnRenamed("id", "t").join(by_tick_.withColumnRenamed("tick", "t"), "t", "left").select("t", F.coalesce("a", F.lit(0.0)).alias("a"))
    grid = ticks.join(F.broadcast(ticks.select(F.col("t").alias("s"), F.col("a").alias("b"))), F.col("t") <= F.col("s"))  # n by n ticks
    rows = grid.join(tick_gram(cells, keys, log), ["t", "s"], "left").crossJoin(F.broadcast(square))
    return rows.select("t", "s", (F.coalesce("g", F.lit(0.0)) - F.col("a") - F.col("b") + F.col("m")).alias("g"))


def fit_state_space(cells: DataFrame, key: str, n: int, dim: int, log: bool = True, ridge: float = 1e-3, centre: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """states (dim x n), transition, and eigenvalues: the leading subspace of the n x n Gram of ticks, which is small whatever the number of series."""
    gram, train = np.zeros((n, n)), cells.where(F.col("tick") < n)
    for r in (centred_gram(train, (key,), n, log) if centre else tick_gram(train, (key,), log)).toLocalIterator():
        gram[r.t, r.s] = gram[r.s, r.t] = r.g
    values, vectors_ = np.linalg.eigh(gram)
    top = np.argsort(-values)[:dim]
    states = vectors_[:, top].T * np.sqrt(np.maximum(values[top], 1e-12))[:, None]
    past, future = states[:, :-1], states[:, 1:]
    transition = future @ past.T @ np.linalg.inv(past @ past.T + ridge * np.eye(dim))
    radius = np.abs(np.linalg.eigvals(transition)).max()
    return states, transition / max(1.0, radius), values[top]


def forecast_state_space(cells: DataFrame, key: str, n: int, horizon: int, dim: int = 5, log: bool = True, centre: bool = True) -> DataFrame:
    """key, tick, xhat: loadings of each centred series by projection on the states, states run forward, means added again."""
    states, transition, values = fit_state_space(cells, key, n, dim, log, centre=centre)
    ahead, x = [], states[:, -1]
    for _ in range(horizon):
        x = transition @ x
        ahead.append(x)
    rows = [(t, states[:, t].tolist()) for t in range(n)]
    spark, train = cells.sparkSession, cells.where(F.col("tick") < n)
    known = spark.createDataFrame(rows, "tick long, state array<double>")
    v = F.log1p("x") if log else F.col("x").cast("double")
    mu = F.sum(v) / n if centre else F.lit(0.0)
    load = train.join(F.broadcast(known), "tick").groupBy(key).agg(mu.alias("mu"), *(F.sum(v * F.get("state", F.lit(i))).alias(f"p{i}") for i in range(dim)))
    load = load.select(key, "mu", *(((F.col(f"p{i}") - F.col("mu") * float(states[i].sum())) / float(max(values[i], 1e-12))).alias(f"l{i}") for i in range(dim)))
    future = spark.createDataFrame([(n + i, a.tolist()) for i, a in enumerate(ahead)], "tick long, state array<double>")
    y = sum((F.col(f"l{i}") * F.get("state", F.lit(i)) for i in range(dim)), F.col("mu"))
    return load.crossJoin(F.broadcast(future)).select(key, "tick", F.greatest(F.expm1(y) if log else y, F.lit(0.0)).alias("xhat"))


def refine_em(y: np.ndarray, dim: int, passes: int, start: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """loadings (p x dim), transition and last state of a linear dynamical system for a sample of dense series y (p x n).

    Expectation: Kalman filter and smoother; maximisation in closed form, with spherical noise. For samples of series only.
    """
    states, a = start
    n = y.shape[1]
    c = y @ states.T @ np.linalg.pinv(states @ states.T)
    q, r, mu, v0 = np.eye(dim), max(1e-3, float(((y - c @ states) ** 2).mean())), states[:, 0], np.eye(dim)
    for _ in range(passes):
        m, p, mp, pp = np.zeros((n, dim)), np.zeros((n, dim, dim)), np.zeros((n, dim)), np.zeros((n, dim, dim))
        for t in range(n):
            mp[t], pp[t] = (mu, v0) if t == 0 else (a @ m[t - 1], a @ p[t - 1] @ a.T + q)
            gain = np.linalg.inv(np.linalg.inv(pp[t]) + c.T @ c / r) @ c.T / r  # of dim x dim matrices, whatever p is
            m[t] = mp[t] + gain @ (y[:, t] - c @ mp[t])
            p[t] = pp[t] - gain @ c @ pp[t]
        ms, ps, cross = m.copy(), p.copy(), np.zeros((n, dim, dim))
        for t in range(n - 2, -1, -1):
            j = p[t] @ a.T @ np.linalg.inv(pp[t + 1])
            ms[t] = m[t] + j @ (ms[t + 1] - mp[t + 1])
            ps[t] = p[t] + j @ (ps[t + 1] - pp[t + 1]) @ j.T
            cross[t + 1] = ps[t + 1] @ j.T + np.outer(ms[t + 1], ms[t])
        second = ps + np.einsum("ti,tj->tij", ms, ms)
        c = y @ ms @ np.linalg.inv(second.sum(0))
        a = cross[1:].sum(0) @ np.linalg.inv(second[:-1].sum(0))
        q = (second[1:].sum(0) - a @ cross[1:].sum(0).T) / (n - 1) + 1e-9 * np.eye(dim)
        r = max(1e-6, float(((y**2).sum() - (y * (c @ ms.T)).sum()) / y.size))
        mu, v0, m = ms[0], ps[0] + 1e-9 * np.eye(dim), ms
    return c, a, m[-1]


# -- drifting topics ---------------------------------------------------------------------------------------------------


def tick_shares(state: DataFrame) -> DataFrame:
    """topic, tick, weight: each topic's share of the tick's events."""
    n = state.groupBy(F.col("z").alias("topic"), "tick").agg(F.count(F.lit(1)).alias("n"))
    return n.select("topic", "tick", (F.col("n") / F.sum("n").over(Window.partitionBy("tick"))).alias("weight"))


def track(shares: DataFrame, n: int, horizon: int, gain: float | None = None, q: float = 1e-3, r: float = 1e-1) -> DataFrame:
    """topic, tick, weight: a random-walk filter of the shares, frozen at its last level. With a gain it is an exponential average."""
    ship_package(shares.sparkSession)

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        rows, level, p = rows.sort_values("tick"), None, 1.0
        for y in rows["weight"]:
            if level is None:
                level = y
                continue
            p += q
            g = gain if gain is not None else p / (p + r)
            level, p = level + g * (y - level), (1 - g) * p
        return pd.DataFrame({"topic": rows["topic"].iloc[0], "tick": n + np.arange(horizon), "weight": level})

    return shares.groupBy("topic").applyInPandas(one, "topic int, tick long, weight double")


def drifting_counts(state: DataFrame, mode: str, n: int, decay: float) -> DataFrame:
    """id, topic, n: counts of a mode's values in which an event of the tick t weighs decay ** (n - 1 - t): topics that drift with
    what is recent, as of the last training tick."""
    age = F.pow(F.lit(decay), F.lit(n - 1) - F.col("tick"))
    return state.where(F.col("tick") < n).groupBy(F.col(mode).alias("id"), F.col("z").alias("topic")).agg(F.sum(age).alias("n"))


def drifting_weights(state: DataFrame, mode: str, n: int, decay: float, prior: float, k: int) -> DataFrame:
    """id, topic, weight of every value and topic. Objects: shares of topics; other modes: shares of values, by topic."""
    counts, spark = drifting_counts(state, mode, n, decay), state.sparkSession
    topics = F.broadcast(spark.range(k).select(F.col("id").cast("int").alias("topic")))
    grid = counts.select("id").distinct().crossJoin(topics)  # k rows a value
    rows = grid.join(counts, ["id", "topic"], "left").select("id", "topic", (F.coalesce("n", F.lit(0.0)) + prior).alias("n"))
    by = "id" if mode == "object" else "topic"
    total = rows.groupBy(by).agg(F.sum("n").alias("total"))
    return rows.join(total if mode == "object" else F.broadcast(total), by).select("id", "topic", (F.col("n") / F.col("total")).alias("weight"))


# -- wavelets ----------------------------------------------------------------------------------------------------------


def haar(series: DataFrame, level: int) -> DataFrame:
    """id, pos, smooth, detail: the coefficients of a level of the orthonormal Haar pyramid of rows id, tick, weight (missing ticks are 0)."""
    block, half = 2**level, 2 ** (level - 1)
    side = F.when(F.col("tick") % block < half, F.col("weight")).otherwise(-F.col("weight"))
    norm = float(2 ** (level / 2))
    return series.groupBy("id", F.expr(f"tick div {block}").alias("pos")).agg((F.sum("weight") / norm).alias("smooth"), (F.sum(side) / norm).alias("detail"))


def haar_inverse(coefs: DataFrame) -> DataFrame:
    """The level below: two rows for each coefficient pair."""
    root = float(2**0.5)
    return coefs.select("id", F.posexplode(F.array((F.col("smooth") + F.col("detail")) / root, (F.col("smooth") - F.col("detail")) / root)).alias("side", "smooth"), "pos").select("id", (2 * F.col("pos") + F.col("side")).alias("pos"), "smooth")


def haar_pyramid(series: DataFrame, levels: int) -> DataFrame:
    """id, level, pos, coef: the details of all levels and the smooth rest, as level levels + 1; zeros are left out. One pass a
    level over sums that halve each time."""
    level, out = series.select("id", F.col("tick").alias("pos"), F.col("weight").cast("double").alias("smooth")), None
    root = float(2**0.5)
    for h in range(1, levels + 1):
        side = F.when(F.col("pos") % 2 == 0, F.col("smooth")).otherwise(-F.col("smooth"))
        level = level.groupBy("id", F.expr("pos div 2").alias("pos")).agg((F.sum("smooth") / root).alias("smooth"), (F.sum(side) / root).alias("detail"))
        rows = level.select("id", F.lit(h).alias("level"), "pos", F.col("detail").alias("coef"))
        out = rows if out is None else out.unionByName(rows)
    return out.unionByName(level.select("id", F.lit(levels + 1).alias("level"), "pos", F.col("smooth").alias("coef"))).where(F.abs("coef") > 1e-9)


def haar_top(series: DataFrame, levels: int, m: int) -> DataFrame:
    """The m greatest coefficients of each series, of equals the one of the lower level and place."""
    best = F.row_number().over(Window.partitionBy("id").orderBy(F.round(F.abs("coef"), 9).desc(), "level", "pos"))
    return haar_pyramid(series, levels).withColumn("rank", best).where(F.col("rank") <= m)


# -- tensor factors ----------------------------------------------------------------------------------------------------


#: Values of a mode whose Gram goes to the driver, as pairs of values.
DENSE = 500


def mode_gram(cells: DataFrame, mode: str, others: tuple[str, ...]) -> DataFrame:
    """i, j (i <= j), g: inner products of a mode's slices, by joining cells on the other modes."""
    a, b = cells.select(F.col(mode).alias("i"), *others, F.col("x").alias("xa")), cells.select(F.col(mode).alias("j"), *others, F.col("x").alias("xb"))
    return a.join(b, list(others)).where("i <= j").groupBy("i", "j").agg(F.sum(F.col("xa") * F.col("xb")).alias("g"))


def hosvd_basis(cells: DataFrame, mode: str, others: tuple[str, ...], rank: int) -> tuple[list, np.ndarray]:
    """Values of a mode (which must be small, as its Gram goes to the driver) and the leading left singular vectors, signs by their largest entry."""
    if (size := cells.agg(F.count_distinct(mode)).first()[0]) > 5_000:
        raise ValueError(f"{mode} has {size} values; a dense Gram is for at most 5,000")
    rows = mode_gram(cells, mode, others).collect()
    ids = sorted({r.i for r in rows} | {r.j for r in rows})
    at = {v: i for i, v in enumerate(ids)}
    gram = np.zeros((len(ids), len(ids)))
    for r in rows:
        gram[at[r.i], at[r.j]] = gram[at[r.j], at[r.i]] = r.g
    values, vectors_ = np.linalg.eigh(gram)
    basis = vectors_[:, np.argsort(-values)[:rank]]
    return ids, basis * np.sign(basis[np.abs(basis).argmax(0), np.arange(basis.shape[1])])


def hosvd(cells: DataFrame, ranks: dict[str, int]) -> tuple[dict[str, DataFrame], DataFrame]:
    """Bases (id, v) of every mode, and the core: one column of places a mode, and value.

    Modes of at most DENSE values have their Gram on the driver; the vectors of longer ones come from passes over the cells.
    Cells are contracted one mode after the other; each step sums cells with the same rest first, so the core costs cells times ranks.
    """
    spark, modes, kinds = cells.sparkSession, list(ranks), dict(cells.dtypes)
    cells = settle(cells, "cells")  # every mode reads them
    bases, left, core = {}, list(ranks), cells.withColumn("value", F.col("x").cast("double"))
    for m in modes:
        others = tuple(o for o in modes if o != m)
        if cells.agg(F.count_distinct(m)).first()[0] > DENSE:
            bases[m] = left_vectors(cells, m, others, ranks[m])
            continue
        ids, basis = hosvd_basis(cells, m, others, ranks[m])
        bases[m] = spark.createDataFrame([(i, [float(x) for x in row]) for i, row in zip(ids, basis)], f"id {kinds[m]}, v array<double>")
    done: list[str] = []
    for m in modes:
        left.remove(m)
        rows = core.join(bases[m].withColumnRenamed("id", m), m).select(*left, *done, F.posexplode("v").alias(f"p_{m}", "w"), "value")
        done.append(f"p_{m}")
        core = rows.groupBy(*left, *done).agg(F.sum(F.col("value") * F.col("w")).alias("value"))
    return bases, core


def mttkrp(cells: DataFrame, mode: str, first: tuple[str, DataFrame], second: tuple[str, DataFrame], k: int) -> DataFrame:
    """mode, topic, weight: for each value the sum over cells of x * first[r] * second[r]; factors are long matrices."""
    (m1, f1), (m2, f2) = first, second
    a = f1.select(F.col("id").alias(m1), "topic", F.col("weight").alias("wa"))
    b = f2.select(F.col("id").alias(m2), "topic", F.col("weight").alias("wb"))
    return cells.join(a, m1).join(b, [m2, "topic"]).groupBy(mode, "topic").agg(F.sum(F.col("x") * F.col("wa") * F.col("wb")).alias("weight"))


def cp_als(cells: DataFrame, modes: tuple[str, str, str], k: int, iterations: int, seed: int = 7) -> dict[str, DataFrame]:
    """Factors of three modes by alternating least squares; only k x k matrices go to the driver."""
    from eventfacets.functions.rng import uniform

    topics = F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("topic")
    factors = {m: settle(cells.select(F.col(m).alias("id")).distinct().select("id", topics).withColumn("weight", uniform(seed, F.col("id"), F.col("topic"), m)), "factor") for m in modes}

    def inner(f: DataFrame) -> np.ndarray:
        v = vectors(f, k)
        row = v.agg(*(F.sum(F.get("v", F.lit(r)) * F.get("v", F.lit(s))) for r in range(k) for s in range(k))).first()
        return np.array(list(row), float).reshape(k, k)

    for _ in range(iterations):
        for m in modes:
            a, b = (x for x in modes if x != m)
            solve = np.linalg.pinv(inner(factors[a]) * inner(factors[b]))
            right = vectors(mttkrp(cells, m, (a, factors[a]), (b, factors[b]), k).withColumnRenamed(m, "id"), k)
            cols = [sum((F.get("v", F.lit(s)) * float(solve[s, r]) for s in range(1, k)), F.get("v", F.lit(0)) * float(solve[0, r])) for r in range(k)]
            factors[m] = settle(right.select("id", F.posexplode(F.array(*cols)).alias("topic", "weight")), "factor")
    return factors


# -- topics without time, and controls ---------------------------------------------------------------------------------


def fit_lda(cells: DataFrame, k: int, iterations: int = 10, seed: int = 7):
    """MLlib's LDA with objects as documents and actors as words, as sparse vectors; actor ids must be dense from 0."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.linalg import Vectors, VectorUDT

    size = cells.agg(F.max("actor")).first()[0] + 1
    rows = cells.groupBy("object", "actor").agg(F.sum("x").cast("double").alias("x")).groupBy("object").agg(F.sort_array(F.collect_list(F.struct("actor", "x"))).alias("m"))
    sparse = F.udf(lambda m: Vectors.sparse(size, [r[0] for r in m], [r[1] for r in m]), VectorUDT())  # one call an object
    docs = rows.select(F.col("object").alias("id"), sparse("m").alias("features"))
    return LDA(k=k, maxIter=iterations, seed=seed).fit(docs), docs


def fit_matrix_als(cells: DataFrame, k: int, seed: int = 7):
    """MLlib's alternating least squares on object by actor counts."""
    from pyspark.ml.recommendation import ALS

    rows = cells.groupBy("object", "actor").agg(F.sum("x").cast("float").alias("x")).select(F.col("object").cast("int"), F.col("actor").cast("int"), "x")
    return ALS(rank=k, maxIter=5, implicitPrefs=True, userCol="actor", itemCol="object", ratingCol="x", seed=seed).fit(rows)


def control_mean(cells: DataFrame, keys: tuple[str, ...], n: int) -> DataFrame:
    return cells.where(F.col("tick") < n).groupBy(*keys).agg((F.sum("x") / n).alias("xhat"))


def control_last(cells: DataFrame, keys: tuple[str, ...], n: int) -> DataFrame:
    """The count of the last training tick."""
    return cells.where(F.col("tick") < n).groupBy(*keys).agg(F.coalesce(F.sum(F.when(F.col("tick") == n - 1, F.col("x"))), F.lit(0)).alias("xhat"))


def control_seasonal(cells: DataFrame, keys: tuple[str, ...], n: int, horizon: int, period: int) -> DataFrame:
    """keys, tick, xhat: the count at the same place of the last full period; rows of 0 are left out."""
    last = cells.where((F.col("tick") < n) & (F.col("tick") >= n - period)).withColumnRenamed("tick", "was")
    ahead = cells.sparkSession.range(n, n + horizon).select(F.col("id").alias("tick"), (F.lit(n - period) + (F.col("id") - n) % period).alias("was"))
    return last.join(F.broadcast(ahead), "was").groupBy(*keys, "tick").agg(F.sum("x").alias("xhat"))
