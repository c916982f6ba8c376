"""A bounded sample of labelled documents for fitting, and the split that holds rows out."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id's text modulo folds (null ids: null)."""
    return F.crc32(doc_id.cast("string").cast("binary")) % folds


#: Characters of the longest text that a sample takes, so that its bytes are bounded too.
MOST_CHARS = 50_000


def labelled_sample(docs: DataFrame, labels: DataFrame, column: str, learn: Column, per_class: int) -> tuple[list[tuple[str, int]], dict[int, int]]:
    """(text, label) of at most per_class documents of each label, the first in hash order, and how many rows have each label.

    learn says which rows may be learnt from. Texts beyond MOST_CHARS are not learnt from (but scored like any other). The sample is chosen among labels alone; its ids, of a known bound, are then
    broadcast to the documents.
    """
    rows = labels.where(learn & F.col("doc_id").isNotNull() & F.col(column).isin(0, 1)).select(F.col("doc_id").alias("of_id"), F.col(column).cast("int").alias("label"))
    counts = {r["label"]: r["count"] for r in rows.groupBy("label").count().collect()}
    order = F.xxhash64("of_id"), F.col("of_id")
    chosen = [rows.where(F.col("label") == c).orderBy(*order).limit(per_class) for c in (0, 1)]
    chosen = chosen[0].unionByName(chosen[1]).groupBy("of_id").agg(F.min("label").alias("label"))
    found = docs.join(F.broadcast(chosen), F.col("doc_id") == F.col("of_id")).where(F.coalesce(F.length("text"), F.lit(0)) <= MOST_CHARS).groupBy("of_id").agg(F.first("label").alias("label"), F.min("text").alias("text"))
    return [(r.text or "", r.label) for r in found.orderBy("of_id").toLocalIterator()], counts
