"""SimHash near-duplicates by covering locality-sensitive hashing.

The 64 bits are dealt to the seven nonzero vectors of three bits. Each of the seven masks takes the bits whose vector
has odd overlap with the mask's own vector, so for any two bits there is a mask that has neither: two fingerprints that
differ in at most two bits agree on all bits of some mask, and meet in that table. No pair within the radius is missed.

Documents of equal fingerprint are one node from the start. A node that meets another in some table is a candidate. Links
are then confirmed without listing pairs: fingerprints differ in at most two bits exactly if both lie within one bit of
some common value, and at most 65 fingerprints lie within one bit of a value. So each candidate names its 65 values, and
each value links those that name it in a star. Work grows with the candidates, not with the square of a group.

Defined cases: null, empty or blank text has fingerprint zero, linked like any other; texts of one or two words have one
shingle; a null doc_id keeps its row, and a component of only null ids has a null component_id; repeated rows are nodes
of one fingerprint; of the rows of a component's least id, the one whose text and other columns hash least stays; very long texts
are hashed whole; an empty table gives no rows; other columns are ignored or, in the pipeline stage, carried through.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import row_key, settle, table
from eventfacets.llm.graph import components

RADIUS = 2
SHINGLE = 3
#: Bits of each table's key: four of the seven vectors have odd overlap with a table's vector.
MASKS = tuple(sum(1 << i for i in range(64) if (((i % 7) + 1) & v).bit_count() % 2) for v in range(1, 8))


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """The unsigned 64-bit fingerprint of a text; bytes.lower() and bytes.split() know ASCII only, as asked."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    join, digest = b" ".join, xxhash.xxh64_intdigest
    if len(words) < shingle:
        return digest(join(words), 42)
    hashes = np.array([digest(join(s), 42) for s in zip(*(words[i:] for i in range(shingle)))], np.uint64)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):  # very long texts in blocks
        ones += np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(np.uint64)[0])


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        found = [_signed(fingerprint(t)) for t in b.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("row_key"), pa.array(found, pa.int64())], names=["doc_id", "row_key", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", row_key(F.col("text")).alias("row_key"), "text").mapInArrow(_fingerprints, f"doc_id {kind}, row_key long, fp long")


def links(distinct: DataFrame) -> DataFrame:
    """fp (distinct) -> u, v: stars that connect all fingerprints within the radius of each other."""
    keys = distinct.select("fp", F.posexplode(F.array(*(F.col("fp").bitwiseAND(F.lit(_signed(m))) for m in MASKS))).alias("t", "key"))
    met = settle(keys.groupBy("t", "key").agg(F.min("fp").alias("a"), F.max("fp").alias("b")).where("a <> b").select("t", "key"), "met")
    candidates = keys.join(met, ["t", "key"]).select("fp").distinct()
    near = F.concat(F.array("fp"), F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: F.col("fp").bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), i))))
    named = candidates.select("fp", F.explode(near).alias("value")).groupBy("value").agg(F.collect_set("fp").alias("fps")).where(F.size("fps") > 1)
    return named.select(F.explode("fps").alias("u"), F.array_min("fps").alias("v")).where("u <> v").distinct()


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, row_key, fp, root (a fingerprint that stands for the component), component_id (its least doc_id)."""
    each = settle(fingerprints(docs), "fingerprints")
    nodes = settle(each.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes")
    stars = components(links(nodes))
    rooted = settle(nodes.join(stars, F.col("fp") == F.col("u"), "left").select("fp", "least", F.coalesce("v", "fp").alias("root")), "rooted")
    lowest = settle(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "lowest")
    of = settle(rooted.join(lowest, "root").select(F.col("fp").alias("of_fp"), "root", "component_id"), "components")
    return each.join(of, F.col("fp") == F.col("of_fp")).select("doc_id", "row_key", "fp", "root", "component_id")


def first_of_each_group(docs: DataFrame) -> DataFrame:
    """One row of each component with all its columns: that of the least doc_id, of rows that share it the least by hash.

    Rows that are alone with their id and text, mostly all, are only joined; just those that are not are grouped as well.
    """
    names = docs.columns
    leads = near_duplicates(docs).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).groupBy("root", "doc_id", "row_key").agg(F.count(F.lit(1)).alias("n"))
    lead = leads.groupBy("root").agg(F.min(F.struct("doc_id", "row_key", "n")).alias("x"))
    stay = settle(lead.select(F.col("x.doc_id").alias("of_id"), F.col("x.row_key").alias("of_key"), (F.col("x.n") == 1).alias("alone")), "stay")
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in names)).alias("doc_row"), F.col("doc_id").alias("my_id"), row_key(F.col("text")).alias("my_key"))
    on = F.col("my_id").eqNullSafe(F.col("of_id")) & (F.col("my_key") == F.col("of_key"))
    once, several = whole.join(stay.where("alone"), on, "left_semi").select("doc_row"), stay.where("NOT alone")
    if not several.isEmpty():
        kept = whole.join(several, on, "left_semi").groupBy("my_id", "my_key").agg(F.min_by("doc_row", F.xxhash64(F.to_json("doc_row"))).alias("doc_row"))
        once = once.unionByName(kept.select("doc_row"))
    return once.select(*(F.col("doc_row").getField(c).alias(c) for c in names))


def op6_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
