"""Mixing sources to target weights by hash-threshold histograms.

A document's place in its source is a 48-bit hash of its row: its id, its text, its other columns and, among rows that are
alike in all of these, its number. Alike rows are counted before they are numbered, and large counts are numbered in chunks,
so that a third of all rows being alike costs no task more than another. A source's budget is whole passes over the source plus a
rest, and the rest is what lies below a hash threshold. The threshold is found from histograms: sizes are summed by
source and leading hash bits, a running sum over at most 4,096 buckets finds the bucket in which the budget ends, and
only the documents of that bucket are looked at again with the next 12 bits. Four levels use up the hash, so nothing is
sorted but histograms. Thresholds nest: a larger budget takes all that a smaller one takes.

Defined cases: null text has size 0; null source is a source of its own, last in order; rows that share an id, null or not,
have places of their own, and so have repeated rows, of which as many are taken as the budget says (which of them can't be
told apart); a very long text is one unit, so a source's words miss its target by at most half of it; an empty table gives
no rows; other columns count only for a row's place, whatever their names, and in the pipeline stage are carried through.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from eventfacets.llm.common import settle, table, word_count

LEVEL_BITS, LEVELS = 12, 4
#: The weights that sources get in turn.
WEIGHTS = (5, 2, 1)
#: Up to so many sources, what is known of each of them is broadcast (under 100 bytes a source).
BROADCAST_SOURCES = 50_000
SALTS = 32
#: Alike rows that one task numbers at a time.
CHUNK = 4096


def place(*parts, seed: int):
    """48 bits of md5(seed|part|part...), as a long; nulls read "null"."""
    text = F.concat_ws("|", F.lit(str(seed)), *(F.coalesce(p.cast("string"), F.lit("null")) for p in parts))
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")


def row_place(docs: DataFrame):
    """What tells a row apart beside its id: md5 of its text, and its other columns in the order of their names."""
    kinds = dict(docs.dtypes)
    plain = lambda c: F.to_json(F.struct(F.col(f"`{c}`"))) if kinds[c].startswith(("array", "map", "struct", "variant")) else F.col(f"`{c}`").cast("string")
    parts = [F.md5("text"), *(plain(c) for c in sorted(docs.columns) if c not in ("doc_id", "text"))]
    return F.concat_ws("|", *(F.coalesce(p, F.lit("null")) for p in parts))


def numbered(rows: DataFrame, count: str, number: str) -> DataFrame:
    """Each row as often as its count says, with numbers from 1. Large counts are cut into chunks that are dealt to all tasks."""
    few = rows.where(F.col(count) <= CHUNK).withColumn(number, F.explode(F.sequence(F.lit(1).cast("long"), F.col(count))))
    parts = rows.where(F.col(count) > CHUNK).withColumn(number, F.explode(F.sequence(F.lit(0).cast("long"), F.expr(f"({count} - 1) div {CHUNK}"))))
    of = F.col(number) * CHUNK
    many = parts.repartition(*(F.col(c) for c in rows.columns if c != "doc_row"), number).withColumn(number, F.explode(F.sequence(of + 1, F.least(of + CHUNK, F.col(count)))))
    return few.unionByName(many)


def _upto(rows: DataFrame, order: tuple, sums: dict, blocks: int = 0) -> DataFrame:
    """Adds, for each name of sums, the sum of its column over the rows before, in an order.

    With blocks, for many rows: the order is cut into ranges, which are summed first, so that only their sums meet in one task.
    """
    if not blocks:
        over = Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
        return rows.withColumns({name: F.coalesce(F.sum(c).over(over), F.lit(0)) for name, c in sums.items()})
    rows = settle(rows.repartitionByRange(blocks, *order).withColumns({"block": F.spark_partition_id(), **sums}), "ranges")
    earlier = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    before = rows.groupBy("block").agg(*(F.sum(n).alias(n) for n in sums)).select("block", *(F.coalesce(F.sum(n).over(earlier), F.lit(0)).alias(f"{n}_before") for n in sums))
    inner = Window.partitionBy("block").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    both = rows.join(F.broadcast(before), "block")  # one row a block
    return both.withColumns({n: F.coalesce(F.sum(n).over(inner), F.lit(0)) + F.col(f"{n}_before") for n in sums}).drop("block", *(f"{n}_before" for n in sums))


def targets(sizes: DataFrame, share: float = 1.5, most: int = 2, blocks: int = 0) -> DataFrame:
    """source, source_size -> weight, target: share of all words dealt by weight, at most `most` times a source's size.

    What sources at their limit leave over goes to the others by weight until none is above, so every source below its
    limit ends with the same words per unit of weight. Ordered by limit over weight, the sources at their limit come
    first, which running sums find.
    """
    half = round(2 * share)
    dec = lambda c: c.cast("decimal(38,0)")
    named = F.col("source").isNull(), F.col("source")
    w = _upto(sizes, named, {"rank": F.lit(1).cast("long")}, blocks)
    w = w.withColumn("weight", F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.col("rank") % len(WEIGHTS) + 1).cast("int"))).drop("rank")
    w = _upto(w, (F.col("source_size") / F.col("weight"), *named), {"before": dec(F.col("source_size")), "lighter": F.col("weight").cast("long")}, blocks)
    every = w.agg(dec(F.sum("source_size")).alias("total"), F.sum("weight").alias("heavy"))
    w = w.crossJoin(F.broadcast(every))  # one row
    left = F.lit(half) * F.col("total") - F.lit(2 * most) * dec(F.col("before"))  # twice the words left for this and later sources
    w = w.withColumn("full", F.lit(2 * most) * F.col("source_size") * dec(F.col("heavy") - F.col("lighter")) <= F.col("weight") * left)
    ends = w.agg(dec(F.coalesce(F.sum(F.when(F.col("full"), F.col("source_size"))), F.lit(0))).alias("capped"), dec(F.coalesce(F.sum(F.when(~F.col("full"), F.col("weight"))), F.lit(0))).alias("open"))
    w = w.crossJoin(F.broadcast(ends))  # one row
    even = (F.col("weight") * (F.lit(half) * F.col("total") - F.lit(2 * most) * F.col("capped"))).cast("double") / (2 * F.col("open")).cast("double")
    return w.select("source", "source_size", "weight", F.when(F.col("full"), (most * F.col("source_size")).cast("double")).otherwise(even).alias("target"))


def _with_sources(rows: DataFrame, sources: DataFrame, n: int) -> DataFrame:
    """Adds what sources says of each row's source. Few sources are broadcast; many are met by salted keys, as one source may hold a third of all rows."""
    named = sources.withColumnRenamed("source", "of_source")
    if n <= BROADCAST_SOURCES:
        return rows.join(F.broadcast(named), F.col("source").eqNullSafe(F.col("of_source"))).drop("of_source")
    salted = named.withColumn("of_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    on = F.col("source").eqNullSafe(F.col("of_source")) & ((F.col("place") % SALTS) == F.col("of_salt"))
    return rows.join(salted, on).drop("of_source", "of_salt")


def thresholds(sized: DataFrame, budgets: DataFrame, n: int) -> DataFrame:
    """source, budget -> limit: the documents whose place is under the limit have about budget words.

    Level by level, `low` is the first place of the bucket in which the budget ends, and `have` the words before it.
    """
    state = budgets.select("source", "budget", F.lit(0).cast("long").alias("low"), F.lit(0).cast("long").alias("have"))
    rows, top = sized, LEVEL_BITS * LEVELS
    for level in range(1, LEVELS + 1):
        unit = 1 << (top - LEVEL_BITS * level)
        width = unit << LEVEL_BITS
        rows = _with_sources(rows.select("source", "size", "place"), state, n).where((F.col("place") >= F.col("low")) & (F.col("place") < F.col("low") + width))
        bins = rows.groupBy("source", F.expr(f"place div {unit}").alias("bin")).agg(F.sum("size").alias("words"), *(F.first(c).alias(c) for c in ("budget", "have", "low")))
        run = F.sum("words").over(Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)) + F.col("have")
        bins = bins.withColumn("upto", run)
        # The bucket in which the budget ends: at the last level it counts as taken if more than half of it fits.
        fits = F.col("upto") <= F.col("budget") if level < LEVELS else 2 * F.col("upto") - F.col("words") <= 2 * F.col("budget")
        ends = bins.groupBy("source").agg(
            F.min(F.when(~fits, F.col("bin"))).alias("bin"), F.max(F.when(fits, F.col("upto"))).alias("filled"), F.first("budget").alias("budget"), F.first("have").alias("had"), F.first("low").alias("was")
        )
        low = F.coalesce(F.col("bin") * unit, F.col("was") + width)
        state = ends.select("source", "budget", low.cast("long").alias("low"), F.coalesce("filled", "had").cast("long").alias("have"))
    return state.select("source", F.col("low").alias("limit"))


def mix(docs: DataFrame, seed: int = 42, share: float = 1.5, most: int = 2) -> DataFrame:
    """doc_id, row_key, size, source_size, target, taken, times; taken is size times the number of passes that take the document."""
    alike = docs.select("doc_id", row_place(docs).alias("row_key"), "source", word_count(F.col("text")).alias("size"))
    counted = settle(alike.groupBy("doc_id", "row_key", "source").agg(F.first("size").alias("size"), F.count(F.lit(1)).alias("alike")), "alike")
    at = place(F.col("doc_id"), F.col("row_key"), F.col("number"), seed=seed)
    sized = settle(numbered(counted, "alike", "number").select("doc_id", "row_key", "source", "size", at.alias("place")), "sizes", [counted])
    by_source = settle(sized.groupBy("source").agg(F.sum("size").alias("source_size")), "sources")
    n = by_source.count()
    plan = targets(by_source, share, most, 0 if n <= BROADCAST_SOURCES else 64)
    passes = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    plan = settle(plan.withColumn("passes", passes).withColumn("budget", F.col("target") - F.col("passes") * F.col("source_size")), "targets")
    limits = settle(thresholds(sized, plan.where("budget > 0").select("source", "budget"), n), "limits")
    known = plan.alias("p").join(limits.alias("l"), F.col("p.source").eqNullSafe(F.col("l.source")), "left").select("p.source", "source_size", "target", "passes", F.coalesce("limit", F.lit(0).cast("long")).alias("limit"))
    rows = _with_sources(sized, known, n)
    times = F.col("passes") + (F.col("place") < F.col("limit")).cast("long")
    return rows.select("doc_id", "row_key", "size", "source_size", "target", (F.col("size") * times).alias("taken"), times.alias("times"))


def mixed_documents(docs: DataFrame, seed: int = 42) -> DataFrame:
    """The documents the mix takes, each as often as it is taken, with all their columns.

    Of alike rows each comes as often as all of them can, and what is left over as further copies of one of them.
    """
    names = docs.columns
    groups = mix(docs, seed).groupBy(F.col("doc_id").alias("of_id"), F.col("row_key").alias("of_key")).agg(F.sum("times").alias("all"), F.count(F.lit(1)).alias("n"))
    groups = settle(groups.select("of_id", "of_key", F.expr("`all` div n").alias("times"), (F.col("all") % F.col("n")).alias("over")).where("times > 0 OR over > 0"), "taken")
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in names)).alias("doc_row"), F.col("doc_id").alias("my_id"), row_place(docs).alias("my_key"))
    on = lambda g: F.col("my_id").eqNullSafe(F.col("of_id")) & (F.col("my_key") == F.col("of_key"))  # noqa: E731, ARG005
    each = groups.where("times > 0")
    taken = whole.join(each, on(each)).select("doc_row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("times"))).alias("turn"))
    left = groups.where("over > 0")
    over = whole.join(left, on(left)).groupBy("my_id", "my_key").agg(F.first("doc_row").alias("doc_row"), F.first("over").alias("over"))
    taken = taken.select("doc_row").unionByName(numbered(over, "over", "turn").select("doc_row"))
    return taken.select(*(F.col("doc_row").getField(c).alias(c) for c in names))


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


OP2_SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> ''))::BIGINT AS size,
         ('0x' || substr(md5('42|' || coalesce(doc_id::VARCHAR, 'null') || '|' || coalesce(md5(text), 'null') || '|' || coalesce(source, 'null') || '|' || row_number() OVER (PARTITION BY doc_id, text, source)), 1, 12))::BIGINT AS place
  FROM documents),
s AS (SELECT source, sum(size)::HUGEINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5, 2, 1][(row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1] AS weight FROM s),
r AS (
  SELECT *, sum(source_size) OVER () AS total,
         coalesce(sum(source_size) OVER (ORDER BY source_size / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
         sum(weight) OVER (ORDER BY source_size / weight, source IS NULL, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest FROM w),
f AS (SELECT *, 4 * source_size * rest <= weight * (3 * total - 4 * before) AS at_limit FROM r),
c AS (SELECT *, coalesce(sum(CASE WHEN at_limit THEN source_size END) OVER (), 0) AS capped, sum(CASE WHEN NOT at_limit THEN weight END) OVER () AS open FROM f),
t AS (SELECT source, source_size, CASE WHEN at_limit THEN (2 * source_size)::DOUBLE ELSE (weight * (3 * total - 4 * capped))::DOUBLE / (2 * open)::DOUBLE END AS target FROM c),
p AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS passes FROM t),
h AS (SELECT source, place, sum(size) AS words FROM d GROUP BY source, place),
k AS (SELECT source, place, words, sum(words) OVER (PARTITION BY source ORDER BY place) AS upto FROM h),
j AS (SELECT k.source, k.place, 2 * k.upto - k.words <= 2 * (p.target - p.passes * p.source_size) AS fits, p.target - p.passes * p.source_size AS budget
      FROM k JOIN p ON k.source IS NOT DISTINCT FROM p.source),
l AS (SELECT source, place, budget > 0 AND bool_and(fits) OVER (PARTITION BY source ORDER BY place) AS inside FROM j)
SELECT d.doc_id, d.size, p.source_size::BIGINT AS source_size, p.target, (d.size * (p.passes + CASE WHEN l.inside THEN 1 ELSE 0 END))::BIGINT AS taken
FROM d JOIN p ON d.source IS NOT DISTINCT FROM p.source JOIN l ON d.source IS NOT DISTINCT FROM l.source AND d.place = l.place
"""
