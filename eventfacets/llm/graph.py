"""Connected components of an edge table, by alternating star contractions, with all state in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventfacets.llm.common import settle


def _lowest(pairs: DataFrame, label: str) -> DataFrame:
    """u, m: the least of a node and its neighbours. Written out, so that the join that follows can split a hub's rows."""
    return settle(pairs.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), label)


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = _lowest(both, "low")
    return both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = _lowest(down, "low")
    ends = down.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return ends.unionByName(low.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame, label: str = "star") -> DataFrame:
    """u, v (longs, u <> v) -> u, v: each node that isn't the least of its component, with that least node.

    Rounds go on until a round changes nothing; each contracts, so there are about log n of them.
    """
    state, before = settle(edges.where("u <> v").distinct(), label), None
    while True:
        mark = state.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
        if mark == before or mark[0] == 0:
            return state
        before = mark
        state = settle(_small_star(settle(_large_star(state), label)), label)
