"""What the text operators share: the word pattern, row keys and the shared scratch folder."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.scratch import settle, shared_path
from eventfacets.ship import ship_package

__all__ = ["WHITE", "WHITE_SQL", "by_size", "row_key", "settle", "shared_path", "slices", "table", "word_count"]

#: Words are maximal runs of characters outside this class (space, and tab to carriage return).
WHITE = r"[\x20\x09-\x0D]+"
WHITE_SQL = r"[\\x20\\x09-\\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship_package(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_count(text: Column) -> Column:
    """Number of words of a text (null: 0), without building an array of words."""
    bare = F.regexp_replace(F.coalesce(text, F.lit("")), "^" + WHITE + "|" + WHITE + "$", "")
    return F.when(F.length(bare) == 0, F.lit(0)).otherwise(F.size(F.split(bare, WHITE))).cast("long")


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Batches cut into a few rows each: Arrow hands over up to 10,000 texts at once, and a task should hold few of them as objects."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def by_size(batch: pa.RecordBatch, column: str, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """A batch in slices of about so many bytes of a column, of one row at least."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    upto, at = np.cumsum(sizes + 1), 0
    while at < len(sizes):
        to = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + most)))
        yield batch.slice(at, to - at)
        at = to


def row_key(text: Column) -> Column:
    """With doc_id, tells apart rows that share an id but not a text."""
    return F.xxhash64(F.coalesce(text, F.lit("")), F.length(text))
