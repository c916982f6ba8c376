"""Topic inference over events of several modes by collapsed Gibbs sampling.

State is one row an event with its label z. A label's weight for topic r is (object's count + alpha) times, for each actor
mode and for time, (the value's count + prior) / (topic's total + prior * size), every count without the label itself.

Two forms of a sweep: synchronous (all labels are redrawn from the last counts: joins and column arithmetic only, and the
same labels on any engine and partitioning), and partitioned (labels change one after the other within a partition, in
Arrow batches, over counts of the last sweep; exact with one partition).
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from eventfacets.functions.rng import uniform
from eventfacets.scratch import drop, settle
from eventfacets.ship import ship_package

#: A count table is broadcast up to so many bytes; beyond it is joined by its key.
BROADCAST_BYTES = 256 << 20


@dataclass(frozen=True)
class FacetConfig:
    """k topics; priors of objects, actor modes and time; sizes of the modes that have a denominator."""

    k: int = 3
    alpha: float = 0.5
    beta: float = 0.1
    gamma: float = 0.1
    actor_modes: tuple[str, ...] = ("actor",)
    time_mode: str | None = "tick"
    n_ticks: int = 360
    sizes: dict[str, int] = field(default_factory=dict)
    seed: int = 42

    def __post_init__(self):
        if self.k < 1 or self.n_ticks < 1 or min(self.alpha, self.beta, self.gamma) <= 0:
            raise ValueError("topics and ticks are at least 1, priors above 0")

    @property
    def modes(self) -> tuple[str, ...]:
        return ("object", *self.actor_modes, *([self.time_mode] if self.time_mode else []))

    def prior(self, mode: str) -> float:
        return self.alpha if mode == "object" else self.gamma if mode == self.time_mode else self.beta

    def size(self, mode: str) -> int:
        return self.n_ticks if mode == self.time_mode else self.sizes[mode]


def with_sizes(events: DataFrame, cfg: FacetConfig) -> FacetConfig:
    """Fills in the sizes of the actor modes by one aggregate."""
    got = events.agg(*(F.count_distinct(m).alias(m) for m in cfg.actor_modes)).first()
    if not all(got):
        raise ValueError("the tensor is empty")
    return FacetConfig(**{**cfg.__dict__, "sizes": {m: got[m] for m in cfg.actor_modes}})


def init_topics(events: DataFrame, cfg: FacetConfig) -> DataFrame:
    return events.withColumn("z", F.floor(uniform(cfg.seed, F.col("event_id"), "init") * cfg.k).cast("int"))


def _by_topic(k: int) -> Column:
    return F.array(*(F.count_if(F.col("z") == r) for r in range(k)))


def topic_counts(state: DataFrame, mode: str | None, k: int) -> DataFrame:
    """mode, n: array of the counts of each topic; without a mode one row of totals."""
    return state.groupBy(*([mode] if mode else [])).agg(_by_topic(k).alias("n"))


def counts_long(state: DataFrame, mode: str) -> DataFrame:
    return state.groupBy(F.col(mode).alias("id"), F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


def _weight(cfg: FacetConfig, r: str, exclude: bool) -> str:
    """The unnormalised weight of topic r (a number or a name) over columns n_<mode> and n_total, as text."""
    own = f" - CAST(z = {r} AS BIGINT)" if exclude else ""
    w = f"(n_object[{r}]{own} + {cfg.alpha!r}D)"
    for m in cfg.modes[1:]:
        w += f" * ((n_{m}[{r}]{own} + {cfg.prior(m)!r}D) / (n_total[{r}]{own} + {cfg.prior(m) * cfg.size(m)!r}D))"
    return w


def _weights(cfg: FacetConfig, exclude: bool = True) -> list[Column]:
    """As text, since building k times modes columns one by one takes longer than a small sweep."""
    return [F.expr(_weight(cfg, str(r), exclude)) for r in range(cfg.k)]


#: Topics up to which each weight is a column of its own; beyond, generated code would grow with their number.
FEW_TOPICS = 8


def _drawn(rows: DataFrame, names: list[str], cfg: FacetConfig, u: Column) -> DataFrame:
    """rows with z drawn anew: weights and the draw are columns first, then running sums, so that nothing is computed twice."""
    k = cfg.k
    if k > FEW_TOPICS:  # the same sums in the same order, in one array
        w = F.expr(f"transform(sequence(0, {k - 1}), r -> {_weight(cfg, 'r', True)})")
        rows = rows.select(*names, u.alias("u"), w.alias("w")).withColumn("most", F.expr("u * aggregate(w, 0D, (a, x) -> a + x)"))
        z = F.expr(f"CAST(least(aggregate(w, named_struct('s', 0D, 'z', 0), (a, x) -> named_struct('s', a.s + x, 'z', a.z + IF(a.s + x <= most, 1, 0))).z, {k - 1}) AS INT)")
        return rows.select(*(z.alias("z") if c == "z" else F.col(c) for c in names))
    rows = rows.select(*names, u.alias("u"), *(w.alias(f"w{r}") for r, w in enumerate(_weights(cfg))))
    rows = rows.select(*names, "u", *(F.expr(" + ".join(f"w{q}" for q in range(r + 1))).alias(f"s{r}") for r in range(k)))
    cases = " ".join(f"WHEN u * s{k - 1} < s{r} THEN {r}" for r in range(k - 1))
    z = F.expr(f"CAST(CASE {cases} ELSE {k - 1} END AS INT)" if cases else "0")
    return rows.select(*(z.alias("z") if c == "z" else F.col(c) for c in names))


def spread(df: DataFrame, key: str) -> DataFrame:
    """df in at least as many partitions as there are cores, as a small table would be swept by one."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores, key) if df.rdd.getNumPartitions() < cores else df


def count_tables(state: DataFrame, cfg: FacetConfig) -> DataFrame:
    """The count arrays of the values of every mode, and the totals, as grouping sets: one scan and one shuffle of partial sums.

    Written out, as each mode's table is then a filter of these few rows, whose size the planner knows.
    """
    sets = [[F.col(m)] for m in cfg.modes] + [[]]
    return settle(state.groupingSets(sets, *cfg.modes).agg(F.grouping_id().cast("int").alias("kept"), _by_topic(cfg.k).alias("n")), "counts")


def _table(tables: DataFrame, cfg: FacetConfig, mode: str | None) -> DataFrame:
    """mode, n_<mode> (or one row n_total) of count tables."""
    every = (1 << len(cfg.modes)) - 1
    if mode is None:
        return tables.where(F.col("kept") == every).select(F.col("n").alias("n_total"))
    own = every - (1 << (len(cfg.modes) - 1 - cfg.modes.index(mode)))
    return tables.where(F.col("kept") == own).select(mode, F.col("n").alias(f"n_{mode}"))


def with_counts(state: DataFrame, cfg: FacetConfig, tables: DataFrame | None = None) -> DataFrame:
    """Each event with the count arrays of its values. Totals are one row; the join of each mode is left to the planner."""
    tables = count_tables(state, cfg) if tables is None else tables
    out = state
    for m in cfg.modes:
        out = out.join(_table(tables, cfg, m), m)
    return out.crossJoin(F.broadcast(_table(tables, cfg, None)))


def topic_conditional(state: DataFrame, cfg: FacetConfig) -> DataFrame:
    """event_id and the probabilities p0, p1, ... that the next draw of its label has."""
    rows = with_counts(state, cfg).select("event_id", *(w.alias(f"w{r}") for r, w in enumerate(_weights(cfg))))
    total = sum((F.col(f"w{r}") for r in range(1, cfg.k)), F.col("w0"))
    return rows.select("event_id", *((F.col(f"w{r}") / total).alias(f"p{r}") for r in range(cfg.k)))


def sweep_synchronous(state: DataFrame, cfg: FacetConfig, it: int, tables: DataFrame | None = None) -> DataFrame:
    """The state with every label redrawn from the counts before. A chain of sweeps settles each of them, as `sweeps` does."""
    u = uniform(cfg.seed, F.col("event_id"), f"sweep{it}")
    return _drawn(with_counts(state, cfg, tables), state.columns, cfg, u)


def sweeps(state: DataFrame, cfg: FacetConfig, first: int, last: int) -> DataFrame:
    """Synchronous sweeps first..last of a settled state: each reads the state twice, writes it once, and deletes what it replaces."""
    for it in range(first, last + 1):
        tables = count_tables(state, cfg)
        state = settle(sweep_synchronous(state, cfg, it, tables), "state", [state, tables])
    return state


def sweep_partitioned(state: DataFrame, cfg: FacetConfig, it: int, partitions: int) -> DataFrame:
    """One pass in which a label's new value counts at once for the labels after it in its partition.

    Partitions go by object, so object counts are exact; counts of other partitions are those of the last sweep. Each
    partition starts from the totals, which are sent to all; the tables of the other modes must fit BROADCAST_BYTES.
    """
    spark = state.sparkSession
    ship_package(spark)
    counts, tables = count_tables(state, cfg), {}
    for m in cfg.modes[1:]:
        t = _table(counts, cfg, m)
        if (rows := t.count()) * cfg.k * 8 > BROADCAST_BYTES:
            raise ValueError(f"counts of {m} have {rows} rows, too many to send; sweep synchronously")
        tables[m] = {r[0]: r[1] for r in t.toLocalIterator()}
    totals = _table(counts, cfg, None).first()[0]
    drop(counts)
    sent = spark.sparkContext.broadcast((tables, totals))
    names, modes = state.columns, cfg.modes

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        if not batches or not sum(b.num_rows for b in batches):
            return
        t = pa.Table.from_batches(batches).sort_by("event_id")
        count = {m: {i: np.array(v, float) for i, v in sent.value[0][m].items()} for m in modes[1:]}
        total = np.array(sent.value[1], float)
        z = t.column("z").to_numpy().copy()
        cols = {m: t.column(m).to_pylist() for m in modes}
        objects: dict = {}
        for o, r in zip(cols["object"], z.tolist()):
            objects.setdefault(o, np.zeros(cfg.k))[r] += 1
        u = t.column("draw").to_numpy()
        for e in range(len(z)):
            rows = [objects[cols["object"][e]], *(count[m][cols[m][e]] for m in modes[1:])]
            for row in (*rows, total):
                row[z[e]] -= 1
            w = rows[0] + cfg.alpha
            for m, row in zip(modes[1:], rows[1:]):
                w = w * (row + cfg.prior(m)) / (total + cfg.prior(m) * cfg.size(m))
            sums = np.cumsum(w)
            z[e] = np.searchsorted(sums, u[e] * sums[-1], side="right")
            for row in (*rows, total):
                row[z[e]] += 1
        out = t.set_column(t.schema.get_field_index("z"), "z", pa.array(z, pa.int32())).select(names)
        yield from out.to_batches()

    drawn = state.withColumn("draw", uniform(cfg.seed, F.col("event_id"), f"sweep{it}"))
    dealt = drawn.coalesce(1) if partitions == 1 else drawn.repartition(partitions, "object")
    return dealt.mapInArrow(sweep, state.schema)


def sweep_cells(cells: DataFrame, cfg: FacetConfig, it: int) -> DataFrame:
    """cells with zc, the counts of each topic: all labels of a cell are drawn as multinomials.

    For each topic q that the cell holds, its zc[q] labels are drawn from the conditional that leaves out one label of q.
    Draws are keyed by the cell, so a repeated task draws the same.
    """
    ship_package(cells.sparkSession)
    k, modes, names = cfg.k, cfg.modes, cells.columns
    sums = [F.sum(F.get("zc", F.lit(r))).alias(f"s{r}") for r in range(k)]
    out = cells
    for m in modes:
        table = cells.groupBy(m).agg(*sums).select(m, F.array(*(F.col(f"s{r}") for r in range(k))).alias(f"n_{m}"))
        out = out.join(table, m)
    total = cells.agg(*sums).select(F.array(*(F.col(f"s{r}") for r in range(k))).alias("n_total"))
    out = out.crossJoin(F.broadcast(total)).withColumn("key", F.xxhash64(F.lit(cfg.seed), F.lit(it), *modes))

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            get = lambda c: np.array(b.column(c).to_pylist(), float).reshape(b.num_rows, k)  # noqa: E731, B023
            zc, n, tot = get("zc").astype(np.int64), {m: get(f"n_{m}") for m in modes}, get("n_total")
            new = np.zeros_like(zc)
            keys = b.column("key").to_pylist()
            for q in range(k):
                own = np.eye(k)[q]
                w = n["object"] - own + cfg.alpha
                for m in modes[1:]:
                    w = w * (n[m] - own + cfg.prior(m)) / (tot - own + cfg.prior(m) * cfg.size(m))
                w = np.maximum(w, 0)
                p = w / w.sum(1, keepdims=True)
                for i in np.flatnonzero(zc[:, q]):
                    rng = np.random.Generator(np.random.Philox(key=[keys[i] & (2**64 - 1), q]))
                    new[i] += rng.multinomial(zc[i, q], p[i])
            arrays = [pa.array(new.tolist(), pa.list_(pa.int64())) if c == "zc" else b.column(c) for c in names]
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    return out.mapInArrow(draw, cells.schema)


def init_cells(cells: DataFrame, cfg: FacetConfig) -> DataFrame:
    """Adds zc: the cell's labels dealt evenly from a start that depends on the cell."""
    start = F.pmod(F.xxhash64(F.lit(cfg.seed), *cfg.modes), F.lit(cfg.k))
    share = [F.floor(F.col("x") / cfg.k) + (F.pmod(F.lit(r) - start, F.lit(cfg.k)) < F.col("x") % cfg.k).cast("long") for r in range(cfg.k)]
    return cells.withColumn("zc", F.array(*share).cast("array<bigint>"))


def estimate(state: DataFrame, mode: str, cfg: FacetConfig) -> DataFrame:
    """id, topic, n, weight. Objects: shares of topics, which sum to one by object. Other modes: shares of values, by topic."""
    counts = topic_counts(state, mode, cfg.k).withColumnRenamed(mode, "id")
    long = counts.select("id", F.posexplode("n").alias("topic", "n"), F.aggregate("n", F.lit(0).cast("long"), lambda a, b: a + b).alias("n_id"))
    if mode == "object":
        return long.select("id", "topic", "n", ((F.col("n") + cfg.alpha) / (F.col("n_id") + cfg.alpha * cfg.k)).alias("weight"))
    total = topic_counts(state, None, cfg.k).select(F.posexplode("n").alias("topic", "n_topic"))
    long = long.join(F.broadcast(total), "topic")  # k rows
    return long.select("id", "topic", "n", ((F.col("n") + cfg.prior(mode)) / (F.col("n_topic") + cfg.prior(mode) * cfg.size(mode))).alias("weight"))


def membership(state: DataFrame, mode: str, cfg: FacetConfig) -> DataFrame:
    """id, topic, weight: the mixture of topics of each value of a mode, which sums to one by value."""
    counts = topic_counts(state, mode, cfg.k).withColumnRenamed(mode, "id")
    every = F.aggregate("n", F.lit(0).cast("long"), lambda a, b: a + b)
    return counts.select("id", F.posexplode("n").alias("topic", "n"), every.alias("n_id")).select("id", "topic", ((F.col("n") + cfg.alpha) / (F.col("n_id") + cfg.alpha * cfg.k)).alias("weight"))


def log_likelihood(state: DataFrame, cfg: FacetConfig, tables: DataFrame | None = None) -> DataFrame:
    """n_events and loglik: the sum over events of the log of the mixture's probability of actor and tick given the object."""
    rows = with_counts(state, cfg, tables)
    n_object = F.aggregate("n_object", F.lit(0).cast("long"), lambda a, b: a + b)
    if cfg.k > FEW_TOPICS:
        every = F.expr(f"aggregate(transform(sequence(0, {cfg.k - 1}), r -> {_weight(cfg, 'r', False)}), 0D, (a, x) -> a + x)")
    else:
        every = sum(_weights(cfg, exclude=False)[1:], _weights(cfg, exclude=False)[0])
    return rows.agg(F.count(F.lit(1)).alias("n_events"), F.sum(F.log(every / (n_object + cfg.alpha * cfg.k))).alias("loglik"))


@dataclass
class FacetModel:
    """Labels after the last sweep, and what follows from them."""

    state: DataFrame
    cfg: FacetConfig
    trace: list[float] = field(default_factory=list)

    def matrix(self, mode: str) -> DataFrame:
        if mode not in self.cfg.modes:
            raise ValueError(f"no mode {mode}")
        return estimate(self.state, mode, self.cfg)

    def objects(self) -> DataFrame:
        return self.matrix("object")

    def actors(self, mode: str = "actor") -> DataFrame:
        return self.matrix(mode)

    def times(self) -> DataFrame:
        return self.matrix(self.cfg.time_mode)

    def groups(self, mode: str) -> DataFrame:
        m = membership(self.state, mode, self.cfg)
        return m.groupBy("id").agg(F.max_by("topic", F.struct("weight", -F.col("topic"))).alias("topic"))

    def write(self, path: str) -> None:
        self.state.write.mode("overwrite").parquet(path)

    @staticmethod
    def read(spark, path: str, cfg: FacetConfig) -> FacetModel:
        return FacetModel(spark.read.parquet(path), cfg)


def choose_layout(sizes: dict[str, int], k: int) -> str:
    """How a fit lays out its count tables: one-big (all but the largest mode are small enough to send), two-big (a second
    one is joined by key), or grid (three or more are too large, so blocks of two modes take turns)."""
    big = sum(n * k * 8 > BROADCAST_BYTES for n in sizes.values())
    return "one-big" if big <= 1 else "two-big" if big == 2 else "grid"


def fit_facets(events: DataFrame, cfg: FacetConfig, sweeps: int = 20, kind: str = "synchronous", restarts: int = 1, partitions: int = 8, plateau: float | None = None) -> FacetModel:
    """Sweeps from a start that depends only on event ids. Each sweep's state is written out, and the one before deleted.

    Of several restarts the one of the greatest in-sample likelihood is kept. With a plateau, the likelihood is traced after each
    sweep, and a chain stops when it gained less than that share of itself.
    """
    cfg = with_sizes(events, cfg)
    best: FacetModel | None = None
    for start in range(restarts):
        own = FacetConfig(**{**cfg.__dict__, "seed": cfg.seed + 1000 * start})
        state, trace = settle(spread(init_topics(events.select("event_id", *cfg.modes), own), "event_id"), "state"), []
        for it in range(1, sweeps + 1):
            if kind == "synchronous":
                tables = count_tables(state, own)
                state = settle(sweep_synchronous(state, own, it, tables), "state", [state, tables])
            else:
                state = settle(sweep_partitioned(state, own, it, partitions), "state", [state])
            if plateau is not None:
                trace.append(_likelihood(state, own))
                if len(trace) > 1 and trace[-1] - trace[-2] < plateau * abs(trace[-2]):
                    break
        model = FacetModel(state, own, trace or ([_likelihood(state, own)] if restarts > 1 else []))
        if best is None or model.trace[-1] > best.trace[-1]:
            best, model = model, best
        if model is not None:
            drop(model.state)
    return best


def _likelihood(state: DataFrame, cfg: FacetConfig) -> float:
    tables = count_tables(state, cfg)
    out = log_likelihood(state, cfg, tables).first()["loglik"]
    drop(tables)
    return out


def fit_cells(cells: DataFrame, cfg: FacetConfig, sweeps: int) -> DataFrame:
    """cells with zc after sweeps that draw each cell's labels at once; each sweep's state is written out."""
    state = settle(init_cells(cells, cfg), "cells")
    for it in range(sweeps):
        state = settle(sweep_cells(state, cfg, it), "cells", [state])
    return state


def fit_levels_naive(events: DataFrame, cfg: FacetConfig, windows: Sequence[int], sweeps: int = 10) -> dict[int, FacetModel]:
    """A fresh inference for each window length over coarser ticks; the contrast to sharing one inference."""
    out = {}
    for length in windows:
        coarse = events.withColumn("tick", F.floor(F.col("tick") / length).cast("long"))
        out[length] = fit_facets(coarse, FacetConfig(**{**cfg.__dict__, "n_ticks": -(-cfg.n_ticks // length)}), sweeps)
    return out


def estimate_averaged(model: FacetModel, mode: str, samples: int, thin: int = 2) -> DataFrame:
    """id, topic, weight: the mean estimate over further samples of a burned-in chain, so that topics keep their names."""
    state, out = settle(model.state, "state"), None  # a copy, as the chain goes on from it
    for s in range(samples):
        state = sweeps(state, model.cfg, 10_000 + s * thin, 10_000 + s * thin + thin - 1)
        one = settle(estimate(state, mode, model.cfg).select("id", "topic", "weight"), "sample")
        out = one if out is None else out.unionByName(one)
    drop(state)
    return out.groupBy("id", "topic").agg((F.sum("weight") / samples).alias("weight"))


def match_topics(a: DataFrame, b: DataFrame, k: int) -> dict[int, int]:
    """b's topic -> a's topic, the assignment of the greatest summed cosine between the columns of two long matrices.

    Only k * k sums reach the driver. All assignments are tried up to six topics; beyond, pairs are taken from the best down.
    """
    from itertools import permutations

    norm = lambda d: d.groupBy("topic").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))
    both = a.select("id", F.col("topic").alias("ta"), F.col("weight").alias("wa")).join(b.select("id", F.col("topic").alias("tb"), F.col("weight").alias("wb")), "id")
    dots = both.groupBy("ta", "tb").agg(F.sum(F.col("wa") * F.col("wb")).alias("dot"))
    na, nb = ({r.topic: r.norm for r in norm(d).collect()} for d in (a, b))
    cosine = {(r.ta, r.tb): r.dot / (na[r.ta] * nb[r.tb]) for r in dots.collect()}
    if k <= 6:
        best = max(permutations(range(k)), key=lambda p: sum(cosine.get((p[t], t), 0.0) for t in range(k)))
        return {t: best[t] for t in range(k)}
    out: dict[int, int] = {}
    for (ta, tb), _ in sorted(cosine.items(), key=lambda x: -x[1]):
        if tb not in out and ta not in out.values():
            out[tb] = ta
    return out


def compare_levels(shared: FacetModel, naive: dict[int, FacetModel]) -> DataFrame:
    """length, topic, distance: half the summed absolute difference between a level's time shares summed from the shared
    inference and those of an inference of its own, topics matched by their objects."""
    k, n, spark = shared.cfg.k, shared.cfg.n_ticks, shared.state.sparkSession
    own = shared.times().select("topic", F.col("id").alias("tick"), "weight")
    out = None
    for length, model in naive.items():
        names = match_topics(shared.objects(), model.objects(), k)
        renamed = model.times().select(F.element_at(F.create_map(*(F.lit(x) for t, a in names.items() for x in (t, a))), F.col("topic")).alias("topic"), F.col("id").alias("tick"), F.col("weight").alias("other"))
        summed = own.groupBy("topic", F.expr(f"tick div {length}").alias("tick")).agg(F.sum("weight").alias("weight"))
        d = summed.join(renamed, ["topic", "tick"], "full").select("topic", F.abs(F.coalesce("weight", F.lit(0.0)) - F.coalesce("other", F.lit(0.0))).alias("d"))
        rows = d.groupBy("topic").agg((F.sum("d") / 2).alias("distance")).select(F.lit(length).cast("long").alias("length"), "topic", "distance")
        out = rows if out is None else out.unionByName(rows)
    return out
