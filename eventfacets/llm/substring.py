"""Removal of repeated passages: every word in a window of 35 words that also starts anywhere else.

A window is known by the least hash among its 8-word shingles (its anchor: hash and place, the leftmost of equals) and by a
64-bit hash of all its words. Equal windows have equal anchors at equal offsets, and different starts then have different
anchor places. So the number of places of an anchor is never below the count of any window that has it.

1. Count-min prefilter. Anchor hashes are cut into ranges, of which each has a sketch of two rows of RANGE cells that saturate at
   two; ranges follow the corpus, at five to ten cells in a row for each anchor place, so that some 3% at most of the anchors
   that occur once are let through at any size. A partition's sketch is sent as the list of its cells that are not empty, some
   2**20 places at a time, and a range's lists are merged by one task, so no worker holds more than one range (4 MB).
   What is left is one bit a cell, "two or more". Up to MOST_SENT bytes the bits go to every task. Beyond, each document's
   anchors go to the ranges once, as distinct hashes, and those that pass come back to the document.
2. Exact grouping of the windows whose anchor passes. Consecutive windows with one anchor place are a run (at most 28
   windows), and equal runs are counted first: in copied texts nearly all windows are settled so, with one row a run.
   Only where an anchor has runs of different content are the runs' windows themselves counted, once for each content.
   A window counted twice or more is repeated.
3. The marked windows go back to their documents as bit masks by run, and each document drops the words they cover.

Windows are judged on the input. Hot passages: both counts combine before the shuffle, and the joins that follow are of
written tables by plain keys, so that adaptive execution can split a hot key.

Defined cases: null or short text has no windows and keeps its words; repeated rows are different documents, so all their
windows repeat; null ids are kept apart by text; of anchors with equal hash the leftmost counts; very long texts are one
document of many windows; columns other than doc_id and text are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import by_size, row_key, settle, table

WINDOW, SHINGLE = 35, 8
ROWS, RANGE_BITS, LEAST_BITS = 2, 21, 16
#: Places a partition's sketch gathers before it is sent, and bytes of merged bits that are sent to every task.
FLUSH, MOST_SENT = 1 << 20, 16 << 20
_BASE1, _BASE2 = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F
_HIGH, _LOW = np.uint64(0xFFFFFFFF00000000), np.uint64(0xFFFFFFFF)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finalizer (bijective)."""
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0..n of an odd base and of its inverse modulo 2**64."""
    have = _POWERS.get(base)
    if have is None or len(have[0]) <= n:
        size = max(4096, 1 << (n + 1).bit_length())
        full = lambda b: np.concatenate([[np.uint64(1)], np.cumprod(np.full(size, b, np.uint64), dtype=np.uint64)])
        have = _POWERS[base] = full(base), full(pow(base, -1, 1 << 64))
    return have


class Rolling:
    """Hashes of any span of a word sequence from prefix sums."""

    def __init__(self, hashes: np.ndarray, base: int):
        self.up, down = _powers(base, len(hashes))
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(hashes * down[: len(hashes)], dtype=np.uint64)])

    def spans(self, starts: np.ndarray, lengths) -> np.ndarray:
        return _mix((self.sums[starts + lengths] - self.sums[starts]) * self.up[starts])

    def every(self, length: int) -> np.ndarray:
        d = self.sums[length:] - self.sums[:-length]
        return _mix(d * self.up[: len(d)])


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    size = 1
    while 2 * size <= width:
        x, size = np.minimum(x[:-size], x[size:]), 2 * size
    return np.minimum(x[: len(x) - (width - size)], x[width - size :]) if width > size else x


def anchors(text: str | None) -> tuple[Rolling, np.ndarray, np.ndarray] | None:
    """Of each window: rolling hashes, the place of its anchor, and by place the shingles' hashes. None without a window."""
    words = (text or "").encode().split()
    if len(words) < WINDOW:
        return None
    hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    roll = Rolling(hashes, _BASE1)
    grams = roll.every(SHINGLE)
    packed = (grams & _HIGH) | np.arange(len(grams), dtype=np.uint64)
    place = (_sliding_least(packed, WINDOW - SHINGLE + 1) & _LOW).astype(np.int64)
    return Rolling(_mix(hashes ^ np.uint64(_BASE2)), _BASE2), place, grams


def _run_starts(place: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.flatnonzero(np.diff(place)) + 1])


class Layout:
    """How hashes fall into ranges and cells, for 2**bits cells in each row."""

    def __init__(self, bits: int):
        self.cell_bits = min(bits, RANGE_BITS)
        self.range_bits = bits - self.cell_bits
        self.cells = 1 << self.cell_bits

    def mixed(self, grams: np.ndarray) -> np.ndarray:
        """Anchors are least hashes, so they are mixed again before they are spread."""
        return _mix(grams ^ np.uint64(_BASE1))

    def range_of(self, h: np.ndarray) -> np.ndarray:
        return (h >> np.uint64(64 - self.range_bits) if self.range_bits else np.zeros(len(h), np.uint64)).astype(np.int64)

    def cell(self, h: np.ndarray, row: int) -> np.ndarray:
        return (h >> np.uint64(self.cell_bits * row) & np.uint64(self.cells - 1)).astype(np.int64)

    def bytes(self) -> int:
        return ROWS * self.cells // 8 << self.range_bits


def _passes(bits: np.ndarray, layout: Layout, h: np.ndarray) -> np.ndarray:
    """Whether each hash's cells both hold two or more. bits: rows of one range, or ranges times rows."""
    out = np.ones(len(h), bool)
    of = layout.range_of(h) if bits.ndim == 3 else None
    for row in range(ROWS):
        at = layout.cell(h, row)
        byte = bits[of, row, at >> 3] if of is not None else bits[row, at >> 3]
        out &= (byte >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)
    return out


def sketch(docs: DataFrame, bits: int) -> DataFrame:
    """range, bits: for each row and cell of a range, whether two or more anchor places fell in it."""
    layout = Layout(bits)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def sent() -> Iterator[pa.RecordBatch]:
            h, n = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            of = layout.range_of(h)
            ends = np.append(np.flatnonzero(np.diff(of)) + 1, len(h))
            cells = h & np.uint64((1 << ROWS * layout.cell_bits) - 1) | (n > 1).astype(np.uint64) << np.uint64(63)
            starts = np.concatenate([[0], ends[:-1]])
            yield pa.RecordBatch.from_arrays([pa.array(of[starts]), pa.array([cells[a:b].tobytes() for a, b in zip(starts.tolist(), ends.tolist())], pa.binary())], names=["range", "cells"])

        for whole in batches:
            for b in by_size(whole, "text"):
                for t in b.column("text").to_pylist():
                    if found := anchors(t):
                        _, place, grams = found
                        held.append(layout.mixed(grams[place[_run_starts(place)]]))
                if sum(map(len, held)) >= FLUSH:
                    yield from sent()
        if held:
            yield from sent()

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, at = np.zeros((ROWS, layout.cells), np.uint8), None

        def merged() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([at], pa.int64()), pa.array([np.packbits(seen == 2, axis=1).tobytes()], pa.binary())], names=["range", "bits"])

        for b in batches:
            for k in range(b.num_rows):  # lists of one range follow each other
                if (of := b.column("range")[k].as_py()) != at:
                    if at is not None:
                        yield merged()
                    at, seen[:] = of, 0
                cells = np.frombuffer(b.column("cells")[k].as_buffer(), np.uint64)
                n = 1 + (cells >> np.uint64(63)).astype(np.uint8)
                for row in range(ROWS):
                    where, first = np.unique(layout.cell(cells, row), return_inverse=True)
                    more = np.minimum(2, np.bincount(first, weights=n)).astype(np.uint8)
                    seen[row, where] = np.minimum(2, seen[row, where] + more)
        if at is not None:
            yield merged()

    lists = docs.select("text").mapInArrow(count, "range long, cells binary")
    return settle(lists.repartition("range").sortWithinPartitions("range").mapInArrow(merge, "range long, bits binary"), "sketch")


def sketch_bits(docs: DataFrame) -> int:
    """Cells a row as a power of two: five to ten for each anchor place, of which there is one in some 87 characters."""
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    return max(LEAST_BITS, (chars // 16).bit_length())


def _known(found: DataFrame, layout: Layout) -> Callable:
    """The bits as a function of hashes, sent to every task."""
    out = np.zeros((1 << layout.range_bits, ROWS, layout.cells // 8), np.uint8)
    for at, raw in found.toLocalIterator():
        out[at] = np.frombuffer(raw, np.uint8).reshape(ROWS, -1)
    sent = found.sparkSession.sparkContext.broadcast(out)
    return lambda g: _passes(sent.value, layout, layout.mixed(g))


def with_passing(docs: DataFrame, found: DataFrame, layout: Layout) -> DataFrame:
    """docs with gs, the anchors of each that pass, looked up by range: for sketches that are too large to send."""
    kind = dict(docs.dtypes)["doc_id"]

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in by_size(whole, "text"):
                asked = [np.unique(x[2][x[1][_run_starts(x[1])]]) if (x := anchors(t)) else np.zeros(0, np.uint64) for t in b.column("text").to_pylist()]
                doc = pa.array(np.repeat(np.arange(len(asked)), [len(x) for x in asked]))
                g = np.concatenate([*asked, np.zeros(0, np.uint64)])
                yield pa.RecordBatch.from_arrays([b.column("doc_id").take(doc), b.column("row_key").take(doc), pa.array(g.view(np.int64)), pa.array(layout.range_of(layout.mixed(g)))], names=["doc_id", "row_key", "g", "range"])

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, bits = None, None
        for b in batches:  # a range's bits come before its hashes
            of, g = b.column("range").to_numpy(), b.column("g").fill_null(0).to_numpy(zero_copy_only=False)
            ends = np.append(np.flatnonzero(np.diff(of)) + 1, len(of)) if len(of) else []
            start = 0
            for end in ends:
                if of[start] != at:
                    at, bits = of[start], np.frombuffer(b.column("bits")[start].as_py(), np.uint8).reshape(ROWS, -1)
                    start += 1
                h = g[start:end]
                good = h[_passes(bits, layout, layout.mixed(h.view(np.uint64)))]
                yield pa.RecordBatch.from_arrays([pa.array(good)], names=["g"])
                start = end

    asked = settle(docs.select("doc_id", "row_key", "text").mapInArrow(ask, f"doc_id {kind}, row_key long, g long, range long"), "asked")
    hashes = asked.select("range", "g").distinct().select("range", "g", F.lit(None).cast("binary").alias("bits"))
    both = found.select("range", F.lit(None).cast("long").alias("g"), "bits").unionByName(hashes)
    good = settle(both.repartition("range").sortWithinPartitions("range", F.col("bits").isNull()).mapInArrow(answer, "g long"), "passing")
    mine = asked.join(good, "g").groupBy(F.col("doc_id").alias("g_id"), F.col("row_key").alias("g_key")).agg(F.collect_set("g").alias("gs"))
    return docs.join(settle(mine, "anchors"), F.col("doc_id").eqNullSafe(F.col("g_id")) & (F.col("row_key") == F.col("g_key"))).drop("g_id", "g_key")


RUN = "start int, n int, g long, r long, wins array<long>"


def runs(docs: DataFrame, passes: Callable | None) -> DataFrame:
    """The runs of windows whose anchor the sketch estimates repeated: place, anchor g, content r, and each window's hash.

    passes says which hashes do; without it, gs lists those of each document.
    """

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in by_size(whole, "text"):
                out: list[tuple] = []
                listed = b.column("gs") if passes is None else None
                for i, t in enumerate(b.column("text").to_pylist()):
                    if not (found := anchors(t)):
                        continue
                    roll, place, grams = found
                    start = _run_starts(place)
                    n = np.diff(np.concatenate([start, [len(place)]]))
                    g = grams[place[start]]
                    pick = passes(g) if passes else np.isin(g.view(np.int64), listed[i].values.to_numpy())
                    if not pick.any():
                        continue
                    start, n, g = start[pick], n[pick], g[pick]
                    content = _mix(roll.spans(start, n + WINDOW - 1) ^ (place[start] - start).astype(np.uint64) * np.uint64(_BASE1))
                    ends = np.cumsum(n)
                    each = np.arange(ends[-1]) - np.repeat(ends - n, n) + np.repeat(start, n)
                    out.append((np.full(len(n), i), start, n, g.view(np.int64), content.view(np.int64), roll.spans(each, WINDOW).view(np.int64)))
                if out:
                    doc, start, n, g, content, wins = map(np.concatenate, zip(*out))
                    offsets = pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32())
                    ids = [c.take(pa.array(doc)) for c in (b.column("doc_id"), b.column("row_key"))]
                    yield pa.RecordBatch.from_arrays(
                        [*ids, pa.array(start, pa.int32()), pa.array(n, pa.int32()), pa.array(g), pa.array(content), pa.ListArray.from_arrays(offsets, pa.array(wins))], names=["doc_id", "row_key", "start", "n", "g", "r", "wins"]
                    )

    return docs.select("doc_id", "row_key", "text", *(["gs"] if passes is None else [])).mapInArrow(find, f"doc_id {dict(docs.dtypes)['doc_id']}, row_key long, {RUN}")


def repeated_runs(found: DataFrame) -> DataFrame:
    """g, r, n, mask: of each run content, the windows that are repeated, as bits."""
    kinds = settle(found.groupBy("g", "r", "n").agg(F.count(F.lit(1)).alias("c"), F.first("wins").alias("wins")), "kinds")
    mixed = settle(kinds.groupBy("g").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("g"), "mixed")
    wins = kinds.join(mixed, "g").select("g", "r", "n", "c", F.posexplode("wins").alias("o", "w"))
    twice = settle(wins.groupBy("g", "w").agg(F.sum("c").alias("s")).where("s > 1").select("g", "w"), "twice")
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("o"))
    single = wins.where("c = 1").join(twice, ["g", "w"]).groupBy("g", "r", "n").agg(F.bit_or(bit).alias("mask"))
    whole = kinds.where("c > 1").select("g", "r", "n", (F.call_function("shiftleft", F.lit(1).cast("long"), F.col("n")) - 1).alias("mask"))
    return settle(whole.unionByName(single), "masks")


def _covered(n: int, starts: list[int], masks: list[int]) -> np.ndarray:
    """Which of n words lie in a marked window."""
    step = np.zeros(n + 1, np.int32)
    s, m = np.array(starts, np.int64), np.array(masks, np.int64)
    at = (s[:, None] + np.arange(WINDOW - SHINGLE + 1))[(m[:, None] >> np.arange(WINDOW - SHINGLE + 1) & 1).astype(bool)]
    np.add.at(step, at, 1)
    np.add.at(step, at + WINDOW, -1)
    return np.cumsum(step[:n]) > 0


def _strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in (part for whole in batches for part in by_size(whole, "text")):
        total, removed, kept = [], [], []
        for t, marks in zip(b.column("text").to_pylist(), b.column("marks").to_pylist()):
            words = (t or "").encode().split()
            total.append(len(words))
            if marks:
                gone = _covered(len(words), [x["start"] for x in marks], [x["mask"] for x in marks])
                words = [w for w, g in zip(words, gone.tolist()) if not g]
            removed.append(total[-1] - len(words))
            kept.append(b" ".join(words).decode())
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_text"])


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, kept_text: the kept words joined by one space."""
    docs = docs.select("doc_id", row_key(F.col("text")).alias("row_key"), "text")
    layout = Layout(sketch_bits(docs))
    filled = sketch(docs, layout.range_bits + layout.cell_bits)
    if layout.bytes() <= MOST_SENT:
        found = settle(runs(docs, _known(filled, layout)), "runs", [filled])
    else:
        found = settle(runs(with_passing(docs, filled, layout), None), "runs")
    masks = repeated_runs(found)
    marks = found.select("doc_id", "row_key", "start", "n", "g", "r").join(masks, ["g", "r", "n"])
    marks = marks.groupBy(F.col("doc_id").alias("of_id"), F.col("row_key").alias("of_key")).agg(F.collect_set(F.struct("start", "mask")).alias("marks"))
    whole = docs.join(marks, F.col("doc_id").eqNullSafe(F.col("of_id")) & (F.col("row_key") == F.col("of_key")), "left").select("doc_id", "text", "marks")
    return whole.mapInArrow(_strip, f"doc_id {dict(docs.dtypes)['doc_id']}, n_words long, n_removed long, kept_text string")


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


OP3_SQL = r"""
WITH w AS (
  SELECT row_number() OVER () AS rid, doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w
  FROM documents),
win AS (SELECT rid, i, md5(array_to_string(w[i:i+34], ' ')) AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 33)) AS i FROM w)),
hit AS (SELECT rid, i FROM win QUALIFY count(*) OVER (PARTITION BY g) > 1),
gone AS (SELECT DISTINCT rid, i + k AS p FROM hit, (SELECT unnest(range(0, 35)) AS k)),
word AS (SELECT rid, unnest(range(1, len(w) + 1)) AS p, unnest(w) AS x FROM w),
kept AS (SELECT rid, string_agg(x, ' ' ORDER BY p) AS t, count(*) AS n FROM word ANTI JOIN gone USING (rid, p) GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM w LEFT JOIN kept USING (rid)
"""
