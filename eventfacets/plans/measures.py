"""Accuracy and cost measures.

Sums over all cells, zeros included, come from the cells that occur plus k by k sums of factors: with x the counts and xhat
the estimates, the sum of (x - xhat)**2 is the sum over cells that occur of x**2 - 2 x xhat, plus the sum over topic pairs
(r, s) of chat_r chat_s times the objects' and actors' inner products. No dense tensor is built.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from eventfacets.plans.forecast import by_tick, topic_mass, vectors


def _inner(matrix: DataFrame, k: int, gain: DataFrame | None = None) -> DataFrame:
    """One row g: array of the k * k sums over ids of weight_r * weight_s (times the squared gain)."""
    v = vectors(matrix, k)
    if gain is not None:
        v = v.join(gain, v["id"] == gain["object"]).select(F.transform("v", lambda x: x * F.col("g")).alias("v"))
    return v.agg(F.array(*(F.sum(F.get("v", F.lit(r)) * F.get("v", F.lit(s))) for r in range(k) for s in range(k))).alias("g"))


def _quadratic(chat: DataFrame, objects_inner: DataFrame, actors_inner: DataFrame | None, k: int) -> DataFrame:
    """tick, dense: the sum of xhat**2 over all cells of the tick."""
    rows = by_tick(chat, k).crossJoin(F.broadcast(objects_inner.withColumnRenamed("g", "go")))
    if actors_inner is not None:
        rows = rows.crossJoin(F.broadcast(actors_inner.withColumnRenamed("g", "ga")))
    parts = [F.get("v", F.lit(r)) * F.get("v", F.lit(s)) * F.get("go", F.lit(r * k + s)) * (F.get("ga", F.lit(r * k + s)) if actors_inner is not None else F.lit(1.0)) for r in range(k) for s in range(k)]
    return rows.select("tick", reduce(lambda a, b: a + b, parts).alias("dense"))


def rmse_individual(cells: DataFrame, estimates: DataFrame, objects: DataFrame, actors: DataFrame, chat: DataFrame, gain: DataFrame, k: int) -> DataFrame:
    """tick, sse, rmse over all objects and actors of the matrices. estimates has xhat of the cells that occur."""
    size = objects.select("id").distinct().count() * actors.select("id").distinct().count()
    seen = cells.join(estimates, ["object", "actor", "tick"]).groupBy("tick").agg(F.sum(F.col("x") * F.col("x") - 2 * F.col("x") * F.col("xhat")).alias("seen"))
    dense = _quadratic(chat, _inner(objects, k, gain), _inner(actors, k), k)
    rows = dense.join(seen, "tick", "left").select("tick", (F.col("dense") + F.coalesce("seen", F.lit(0.0))).alias("sse"))
    return rows.withColumn("rmse", F.sqrt(F.greatest(F.col("sse") / size, F.lit(0.0))))


def rmse_marginal(cells: DataFrame, estimates: DataFrame, objects: DataFrame, actors: DataFrame, chat: DataFrame, gain: DataFrame, k: int) -> DataFrame:
    """tick, sse, rmse over all actors. cells and estimates by actor and tick."""
    size = actors.select("id").distinct().count()
    mass = topic_mass(objects, gain).select(F.col("topic"), F.col("q").alias("weight"), F.lit(0).alias("id"))
    q = vectors(mass, k).select(F.array(*(F.get("v", F.lit(r)) * F.get("v", F.lit(s)) for r in range(k) for s in range(k))).alias("g"))
    seen = cells.join(estimates, ["actor", "tick"]).groupBy("tick").agg(F.sum(F.col("x") * F.col("x") - 2 * F.col("x") * F.col("xhat")).alias("seen"))
    dense = _quadratic(chat, q, _inner(actors, k), k)
    rows = dense.join(seen, "tick", "left").select("tick", (F.col("dense") + F.coalesce("seen", F.lit(0.0))).alias("sse"))
    return rows.withColumn("rmse", F.sqrt(F.greatest(F.col("sse") / size, F.lit(0.0))))


def cell_probability(cells: DataFrame, objects: DataFrame, actors: DataFrame, chat: DataFrame, kind: str, k: int) -> DataFrame:
    """cells with p: of the actor given object and tick, or of actor and tick given the object (chat sums to one by topic)."""
    o, a = (vectors(d, k).withColumnRenamed("id", m).withColumnRenamed("v", m[0]) for d, m in ((objects, "object"), (actors, "actor")))
    rows = cells.join(o, "object").join(a, "actor").join(F.broadcast(by_tick(chat, k).withColumnRenamed("v", "c")), "tick")
    part = [F.get("o", F.lit(r)) * F.get("c", F.lit(r)) for r in range(k)]
    joint = sum((part[r] * F.get("a", F.lit(r)) for r in range(1, k)), part[0] * F.get("a", F.lit(0)))
    p = joint / sum(part[1:], part[0]) if kind == "given_object_tick" else joint
    return rows.select("object", "actor", "tick", "x", p.alias("p"))


def perplexity(cells_p: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """exp of the mean negative log probability of an event."""
    return cells_p.groupBy(*by).agg(F.exp(-F.sum(F.col("x") * F.log("p")) / F.sum("x")).alias("perplexity"), F.sum("x").alias("n_events"))


def rmse_topic(c: DataFrame, chat: DataFrame) -> DataFrame:
    rows = c.join(chat.withColumnRenamed("weight", "hat"), ["topic", "tick"])
    return rows.groupBy("topic").agg(F.sqrt(F.avg((F.col("weight") - F.col("hat")) * (F.col("weight") - F.col("hat")))).alias("rmse"))


def mae_bias(cells: DataFrame, estimates: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """mae, bias and relative error over the rows of estimates (marginals); missing cells count 0."""
    rows = estimates.join(cells, list(keys), "left").withColumn("x", F.coalesce("x", F.lit(0)))
    d = F.col("xhat") - F.col("x")
    return rows.agg(F.avg(F.abs(d)).alias("mae"), F.avg(d).alias("bias"), (F.sum(F.abs(d)) / F.sum("x")).alias("relative"))


def contingency(labels: DataFrame) -> DataFrame:
    """found, truth, n of rows with both."""
    return labels.groupBy("found", "truth").agg(F.count(F.lit(1)).alias("n"))


def purity(labels: DataFrame) -> DataFrame:
    return contingency(labels).groupBy("found").agg(F.max("n").alias("best"), F.sum("n").alias("n")).agg((F.sum("best") / F.sum("n")).alias("purity"))


def nmi(labels: DataFrame) -> DataFrame:
    """Mutual information over the geometric mean of the entropies."""
    c = contingency(labels)
    share = lambda name: c.groupBy(name).agg(F.sum("n").alias(f"n_{name}"))
    total = c.agg(F.sum("n").alias("total"))
    rows = c.join(share("found"), "found").join(share("truth"), "truth").crossJoin(F.broadcast(total))
    mi = rows.agg(F.sum(F.col("n") / F.col("total") * F.log(F.col("n") * F.col("total") / (F.col("n_found") * F.col("n_truth")))).alias("mi"))
    h = lambda name: share(name).crossJoin(F.broadcast(total)).agg((-F.sum(F.col(f"n_{name}") / F.col("total") * F.log(F.col(f"n_{name}") / F.col("total")))).alias(f"h_{name}"))
    return mi.crossJoin(h("found")).crossJoin(h("truth")).select((F.col("mi") / F.sqrt(F.col("h_found") * F.col("h_truth"))).alias("nmi"))


def flatness(chat: DataFrame, week: int) -> DataFrame:
    """topic, ratio: variance of the last week of a forecast over that of its first; 0 once it has converged to a constant."""
    rows = chat.withColumn("at", F.row_number().over(Window.partitionBy("topic").orderBy("tick"))).withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("topic")))
    first, last = (F.var_pop(F.when(c, F.col("weight"))) for c in (F.col("at") <= week, F.col("at") > F.col("n") - week))
    return rows.groupBy("topic").agg(F.coalesce(F.try_divide(last, first), F.lit(0.0)).alias("ratio"))


def work_labels(cells: DataFrame, windows: list[int]) -> DataFrame:
    """Labels drawn in a sweep: once for all levels when they share one inference, once for each level otherwise."""
    n = F.sum("x")
    return cells.agg(n.alias("shared"), (n * len(windows)).alias("per_level"), F.lit(len(windows)).cast("long").alias("levels"))
