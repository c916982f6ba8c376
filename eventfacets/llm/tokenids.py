"""Token ids in a binary file format: Re-Pair grammar compression by shard, with random access.

Documents are dealt by ranges of doc_id and sorted, encoded with the tokenizer's library, and given an end id. A task cuts
its documents into shards of about a million ids. In each shard frequent pairs of neighbouring symbols are replaced by a
new symbol, again and again: a round counts pairs, picks the most frequent ones that can't overlap (no symbol is right
in one and left in another; a pair of equal symbols is replaced from the left of each run), and replaces every occurrence.
Rounds end when no pair occurs often enough to pay for its rule.
A shard stores its rules, the number of ids that each rule expands to, and the sequence that is left; sums of expansion
lengths lead straight to the symbols that cover a document, so one document is decoded without the rest of its shard.

A shard is a binary cell of a Parquet file, so writing it is atomic by task, on any store that Spark can write. Where each
shard starts among all ids follows from the shards' totals, by prefix sums in two levels.

The library encodes each piece of text only once for each worker: pieces are the library's own pre-tokens, found by array
operations over many texts at once, the library's model encodes them, and their ids are kept in a bounded table. A task holds one shard's ids and the arrays
for PART characters, however long its texts or large its partition.

Defined cases: null or empty text has only the end id; equal doc_ids are ordered by their texts' hash, repeated rows repeat;
null ids come first; an empty table gives no rows; strings of added tokens count as the library's default has them; very
long texts are encoded in parts that end where a piece ends, and a shard then holds one document or more of any length;
columns other than doc_id and text are ignored, whatever their names.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from eventfacets.llm.common import by_size, row_key, shared_path, table
from eventfacets.llm.tokencount import byte_letters, public_path

END_ID = 2
SHARD_IDS = 1 << 20
#: Characters encoded at a time, and pieces that a worker remembers (some 50 bytes each).
PART, MOST_PIECES, TABLE_BITS = 1 << 18, 1 << 19, 20
_CUT = re.compile(r"\S \S")
MAGIC = b"RPG1"
_MULTIPLIER = 0x9E3779B97F4A7C15
LETTER, DIGIT, OTHER, SPACE_CLASS, WHITE, MARK = range(6)


@lru_cache(maxsize=1)
def _classes() -> np.ndarray:
    """The class of each code point; code point 0 also stands for the end of a text."""
    out = np.full(0x110000, OTHER, np.uint8)
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    for pattern, kind in ((r"\p{L}+", LETTER), (r"\p{N}+", DIGIT), (r"\s+", WHITE)):
        for m in regex.finditer(pattern, every):
            out[ord(m[0][0]) : ord(m[0][-1]) + 1] = kind
    out[32] = SPACE_CLASS
    return out


def piece_starts(codes: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Where the library's pre-tokens begin in texts laid end to end, each with a mark after it; marks are pieces of their own.

    A run of letters, digits or others begins a piece, with the one space before it if there is one. A run of white space
    begins a piece, and so does its last character if text follows. A quote that begins a piece takes s, t, m, d, re, ve or ll with it.
    """
    c = _classes()[codes]
    c[ends] = MARK
    before = np.concatenate([[np.uint8(MARK)], c[:-1]])
    after = np.concatenate([c[1:], [np.uint8(MARK)]])
    white, was_white = (c == SPACE_CLASS) | (c == WHITE), (before == SPACE_CLASS) | (before == WHITE)
    starts = np.where(white, ~was_white | (after < SPACE_CLASS), (c != before) & (before != SPACE_CLASS)) | (c == MARK)
    quotes = np.flatnonzero((codes == 39) & starts)
    if len(quotes):
        padded = np.concatenate([codes, np.zeros(3, codes.dtype)])
        one, two = padded[quotes + 1], padded[quotes + 2]
        short = np.isin(one, [ord(x) for x in "stmd"])
        long = ((one == ord("r")) | (one == ord("v"))) & (two == ord("e")) | (one == ord("l")) & (two == ord("l"))
        for at, n in ((quotes[short], 2), (quotes[long], 3)):
            starts[at + 1] = False
            starts[at[at + n < len(codes)] + n] = True
    return starts


class HashTable:
    """64-bit keys (not 0) to numbers, looked up and added to as whole arrays; open addressing."""

    def __init__(self, bits: int):
        self.mask, self.shift = (1 << bits) - 1, np.uint64(64 - bits)
        self.keys, self.values, self.n = np.zeros(1 << bits, np.uint64), np.zeros(1 << bits, np.int32), 0

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The number of each key, or -1."""
        slot = (keys >> self.shift).astype(np.int64)
        have = self.keys[slot]
        out = np.where(have == keys, self.values[slot], -1)
        left = np.flatnonzero((have != keys) & (have != 0))
        slot = slot[left]
        while len(left):
            slot = (slot + 1) & self.mask
            have, want = self.keys[slot], keys[left]
            hit = have == want
            out[left[hit]] = self.values[slot[hit]]
            going = ~hit & (have != 0)
            left, slot = left[going], slot[going]
        return out

    def add(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Keys that are not there yet, each once. The table doubles when it is more than 60% full."""
        self.n += len(keys)
        if 5 * self.n > 3 * len(self.keys):
            had = self.keys != 0
            keys, values, n = np.concatenate([self.keys[had], keys]), np.concatenate([self.values[had], values]), self.n
            self.__init__((5 * n // 3).bit_length())
            self.n = n
        slot = (keys >> self.shift).astype(np.int64)
        while len(keys):
            free = np.flatnonzero(self.keys[slot] == 0)
            _, first = np.unique(slot[free], return_index=True)
            put = free[first]
            self.keys[slot[put]], self.values[slot[put]] = keys[put], values[put]
            stay = np.ones(len(keys), bool)
            stay[put] = False
            keys, values, slot = keys[stay], values[stay], (slot[stay] + 1) & self.mask


class PieceTable:
    """Ids of pieces, each encoded once by the library. Pieces are known by a 64-bit hash of their code points.

    Texts go through in parts of PART characters. At MOST_PIECES the table keeps only pieces that were met again since the last
    time, so that neither long texts nor a large vocabulary make it grow.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            added = [t["content"] for t in json.load(f).get("added_tokens", [])]
        self.added = re.compile("|".join(map(re.escape, added))) if added else None
        self.model, self.letters = self.library.model, dict(enumerate(byte_letters()))
        self.up = self.down = np.ones(1, np.uint64)
        self.index = HashTable(TABLE_BITS)
        self.flat, self.n_flat = np.array([END_ID] * 1024, np.uint32), 1
        self.at, self.size, self.n = np.zeros(1024, np.int32), np.ones(1024, np.int32), 1  # piece 0 is the end of a text
        self.key, self.again = np.zeros(1024, np.uint64), np.ones(1024, bool)

    def _keep_known(self) -> None:
        """Drops the pieces that were not met again; of a table that is full of such as were, all."""
        keep = np.flatnonzero(self.again[: self.n])
        if 2 * len(keep) > MOST_PIECES:
            keep = keep[:1]
        size, n = self.size[keep], len(keep)
        to = np.cumsum(size, dtype=np.int64)
        self.flat = self.flat[np.repeat(self.at[keep] - (to - size), size) + np.arange(to[-1])]
        self.at, self.size, self.key, self.again = (to - size).astype(np.int32), size, self.key[keep], np.zeros(n, bool)
        self.again[0] = True
        self.n_flat, self.n, self.index = int(to[-1]), n, HashTable(TABLE_BITS)
        self.index.add(self.key[1:], np.arange(1, n, dtype=np.int32))

    def _put(self, keys: list[int], ids: np.ndarray, sizes: np.ndarray) -> None:
        """Adds pieces whose ids stand end to end."""
        keys = np.array(keys, np.uint64)
        self.index.add(keys, np.arange(self.n, self.n + len(keys), dtype=np.int32))
        at = self.n_flat + np.cumsum(sizes) - sizes
        for name, n, more in (("flat", self.n_flat, ids), ("at", self.n, at), ("size", self.n, sizes), ("key", self.n, keys), ("again", self.n, np.zeros(len(keys), bool))):
            have = getattr(self, name)
            if n + len(more) > len(have):
                have = np.concatenate([have[:n], np.zeros(n // 2 + 2 * len(more), have.dtype)])
                setattr(self, name, have)
            have[n : n + len(more)] = more
        self.n += len(keys)
        self.n_flat += len(ids)

    def _learn(self, new: dict[int, str]) -> None:
        """Pieces go straight to the library's model, in the letters that stand for their bytes."""
        tokens = [self.model.tokenize(p.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.letters)) for p in new.values()]
        sizes = np.fromiter(map(len, tokens), np.int32, len(tokens))
        self._put(list(new), np.fromiter((t.id for found in tokens for t in found), np.uint32, int(sizes.sum())), sizes)

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        """The ids of each text, with the end id."""
        out: list[list[np.ndarray]] = [[] for _ in texts]
        some: list[tuple[int, str]] = []
        size = 0

        def flush() -> None:
            nonlocal size
            for (i, _), ids in zip(some, self._encode([t for _, t in some])):
                out[i].append(ids)
            some.clear()
            size = 0

        for i, t in enumerate(texts):
            if t and self.added and self.added.search(t):
                out[i].append(np.array(self.library.encode_batch_fast([t], add_special_tokens=False)[0].ids, np.uint32))
                t = ""
            for part in parts(t or ""):
                if size + len(part) > PART:
                    flush()
                some.append((i, part))
                size += len(part) + 1
        flush()
        end = np.array([END_ID], np.uint32)
        return [np.concatenate([*found, end]) for found in out]

    def _encode(self, texts: list[str]) -> list[np.ndarray]:
        """The ids of each text."""
        if not texts:
            return []
        whole = "\0".join(texts) + "\0"
        codes = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32)
        ends = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1) - 1
        if len(self.up) <= len(codes):
            full = np.full(max(PART + 4096, len(codes)), _MULTIPLIER, np.uint64)
            self.up = np.concatenate([np.ones(1, np.uint64), np.cumprod(full, dtype=np.uint64)])
            full[:] = pow(_MULTIPLIER, -1, 1 << 64)
            self.down = np.concatenate([np.ones(1, np.uint64), np.cumprod(full, dtype=np.uint64)])
        begin = np.flatnonzero(piece_starts(codes, ends))
        stop = np.append(begin[1:], len(codes))
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((codes + np.uint64(1)) * self.down[: len(codes)], dtype=np.uint64)])
        h = (sums[stop] - sums[begin]) * self.up[begin]
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) ^ (stop - begin).astype(np.uint64)
        last = np.searchsorted(begin, ends)  # the marks
        h[h == 0] = 1
        if self.n > MOST_PIECES:
            self._keep_known()
        which = self.index.find(h)
        which[last] = 0
        missing = np.flatnonzero(which < 0)
        self.again[which[which > 0]] = True
        if len(missing):
            new, at = np.unique(h[missing], return_index=True)
            first = missing[at]
            self._learn({k: whole[a:b] for k, a, b in zip(new.tolist(), begin[first].tolist(), stop[first].tolist())})
            which[missing] = self.index.find(h[missing])
        size = self.size[which]
        size[last] = 0
        to = np.cumsum(size, dtype=np.int64)
        ids = self.flat[np.repeat(self.at[which] - (to - size), size) + np.arange(to[-1])]
        return np.split(ids, to[last][:-1])


def parts(text: str) -> Iterator[str]:
    """A text in parts of at most PART characters, cut before a space between two characters that are not white, where a piece
    always begins; a stretch without such a place stays whole."""
    at = 0
    while len(text) - at > PART:
        cut = -1
        for m in _CUT.finditer(text, at + PART // 2, at + PART):
            cut = m.start() + 1
            break
        if cut < 0 and (m := _CUT.search(text, at + PART)):
            cut = m.start() + 1
        if cut < 0:
            break
        yield text[at:cut]
        at = cut
    yield text[at:]


@lru_cache(maxsize=1)
def piece_ids(path: str) -> PieceTable:
    return PieceTable(path)


# -- the grammar -------------------------------------------------------------------------------------------------------


#: Pairs are counted by so many bits of a hash; up to SORTED places are sorted and counted exactly.
BUCKETS, SORTED = 20, 1 << 18
#: A pair is worth a rule from so many occurrences on: a rule costs 12 bytes, and each occurrence saves a symbol of 3.
LEAST = 8
MOST_RULES = 4096


def _bucket(left: np.ndarray, right: np.ndarray, turn: int, bits: int) -> np.ndarray:
    """Another hash in each round, so that no pair is hidden by the same other one twice."""
    odd = np.uint32((0x9E3779B1 + 0x7F4A7C16 * turn) & 0xFFFFFFFF | 1)
    return (left * odd ^ right * np.uint32(0x85EBCA77)) * np.uint32(0xC2B2AE3D) >> np.uint32(32 - bits)


def _overlapped(at: np.ndarray, equal: np.ndarray) -> np.ndarray:
    """Of the indices `equal` of places `at` with equal neighbours, those second, fourth and so on in their run, where a pair overlaps the one before."""
    run = at[equal]
    first = np.concatenate([[True], np.diff(run) != 1])
    return equal[(run - np.maximum.accumulate(np.where(first, run, 0))) % 2 == 1]


def _chosen(left: list[int], right: list[int], bucket: list[int], most: int) -> list[int]:
    """Of pairs, the most frequent first, those that can be replaced together: no symbol is left in one and right in another,
    a pair of equal symbols has its symbol to itself, and a bucket has one pair."""
    side: dict[int, int] = {}
    taken: set[int] = set()
    out = []
    for k, (a, b, h) in enumerate(zip(left, right, bucket)):
        if h in taken or (a in side if a == b else side.get(a, 0) != 0 or side.get(b, 1) != 1):
            continue
        side[a], side[b] = (2, 2) if a == b else (0, 1)
        taken.add(h)
        out.append(k)
        if len(out) == most:
            break
    return out


def compress(ids: np.ndarray, least: int = LEAST, most: int = MOST_RULES) -> tuple[np.ndarray, np.ndarray, int]:
    """ids -> sequence, rules (n x 2), and the first symbol that stands for a rule.

    live marks the places whose pair may be frequent: a pair only ever loses occurrences unless it has a new symbol, so a place
    is looked at again only while its pair is frequent or beside a replacement.
    """
    seq, base = ids.astype(np.uint32), int(ids.max(initial=0)) + 1
    number, rules, turn = base, [], 0
    live = np.ones(max(len(seq) - 1, 0), bool)
    while True:
        at = np.flatnonzero(live)
        left, right = seq[at], seq[at + 1]
        bits = max(10, min(BUCKETS, len(at).bit_length()))
        bucket = _bucket(left, right, turn, bits)
        counts = np.bincount(bucket, minlength=1 << bits)
        equal = np.flatnonzero(left == right)
        over = _overlapped(at, equal) if len(equal) else equal
        np.subtract.at(counts, bucket[over], 1)
        heavy = (counts >= least)[bucket]
        live[:] = False
        live[at[heavy]] = True
        heavy[over] = False
        pick = np.flatnonzero(heavy)
        at, left, right, bucket = at[pick], left[pick], right[pick], bucket[pick]
        if exact := len(at) <= SORTED:
            pairs, n = np.unique(left.astype(np.uint64) << np.uint64(32) | right, return_counts=True)
            pairs, n = pairs[n >= least], n[n >= least]
            a, b = (pairs >> np.uint64(32)).astype(np.uint32), pairs.astype(np.uint32)
        else:  # the pair of a bucket is the one at one of its places
            place = np.full(1 << bits, -1, np.int32)
            place[bucket] = np.arange(len(at), dtype=np.int32)
            place, n = place[place >= 0], counts[place >= 0]
            a, b = left[place], right[place]
        if not len(n):
            break
        order = np.argsort(-n, kind="stable")[: 4 * most]
        a, b = a[order], b[order]
        h = _bucket(a, b, turn, bits)
        order = _chosen(a.tolist(), b.tolist(), h.tolist(), most)
        a, b, h = a[order], b[order], h[order]
        rule = np.full(1 << bits, -1, np.int32)
        rule[h] = np.arange(len(h), dtype=np.int32)
        which = rule[bucket]
        hit = np.flatnonzero(which >= 0)
        which = which[hit]
        same = (left[hit] == a[which]) & (right[hit] == b[which])
        hit, which, pairs = at[hit[same]], which[same], np.stack([a, b], 1)
        if not exact and not (worth := np.bincount(which, minlength=len(pairs)) >= least).all():
            same = worth[which]
            hit, which, pairs = hit[same], (np.cumsum(worth) - 1)[which[same]], pairs[worth]
        seq[hit] = which.astype(np.uint32) + np.uint32(number)
        live[hit] = live[np.maximum(hit - 1, 0)] = True
        stay = np.ones(len(seq), bool)
        stay[hit + 1] = False
        live = np.append(live, False)[stay][:-1]
        seq = seq[stay]
        rules.append(pairs)
        number, turn = number + len(pairs), turn + 1
    return seq, np.concatenate(rules) if rules else np.zeros((0, 2), np.uint32), base


def expansion_lengths(rules: np.ndarray, base: int) -> np.ndarray:
    out = np.ones(len(rules), np.uint32)
    for k, (a, b) in enumerate(rules.tolist()):
        out[k] = (out[a - base] if a >= base else 1) + (out[b - base] if b >= base else 1)
    return out


def _planes(seq: np.ndarray) -> bytes:
    """Symbols in three byte planes (four if need be); the file's own compression shrinks the high ones."""
    raw = seq.astype("<u4").view(np.uint8).reshape(-1, 4)
    planes = 4 if raw[:, 3].any() else 3
    return bytes([planes]) + raw[:, :planes].T.tobytes()


def pack(docs: list[np.ndarray]) -> bytes:
    """A shard: magic; counts of documents, rules and symbols, and the first rule's symbol; ids of each document; rules; expansion lengths; sequence."""
    seq, rules, base = compress(np.concatenate(docs))
    head = struct.pack("<4I", len(docs), len(rules), len(seq), base)
    sizes = np.array([len(d) for d in docs], "<u4")
    return MAGIC + head + sizes.tobytes() + rules.astype("<u4").tobytes() + expansion_lengths(rules, base).astype("<u4").tobytes() + _planes(seq)


class Shard:
    """Reads a packed shard."""

    def __init__(self, raw: bytes):
        if raw[:4] != MAGIC:
            raise ValueError("not a shard")
        n_docs, n_rules, n_seq, self.base = struct.unpack_from("<4I", raw, 4)
        at = 20
        self.sizes = np.frombuffer(raw, "<u4", n_docs, at).astype(np.int64)
        at += 4 * n_docs
        self.rules = np.frombuffer(raw, "<u4", 2 * n_rules, at).reshape(-1, 2)
        at += 8 * n_rules
        self.lengths = np.frombuffer(raw, "<u4", n_rules, at).astype(np.int64)
        at += 4 * n_rules
        planes = raw[at]
        seq = np.zeros((n_seq, 4), np.uint8)
        seq[:, :planes] = np.frombuffer(raw, np.uint8, planes * n_seq, at + 1).reshape(planes, n_seq).T
        self.seq = seq.view("<u4").ravel()
        self.starts = np.concatenate([[0], np.cumsum(self.sizes)])
        self.flat = np.empty(int(self.lengths.sum()), np.uint32)  # expansions of all rules, end to end
        self.at = np.concatenate([[0], np.cumsum(self.lengths)])
        for k, sides in enumerate(self.rules.tolist()):
            to = int(self.at[k])
            for s in sides:
                if s < self.base:
                    self.flat[to] = s
                    to += 1
                else:
                    a, b = int(self.at[s - self.base]), int(self.at[s - self.base + 1])
                    self.flat[to : to + b - a] = self.flat[a:b]
                    to += b - a

    def _expand(self, seq: np.ndarray) -> np.ndarray:
        """Plain symbols read themselves and rules their stretch of flat: one gather from both laid end to end."""
        rule = seq >= self.base
        place = np.flatnonzero(rule)
        which = seq[place] - np.uint32(self.base)
        n = np.ones(len(seq), np.int64)
        n[place] = self.lengths[which]
        ends = np.cumsum(n)
        out = np.repeat(seq, n)
        k, begin = n[place], (ends - n)[place]
        inner = np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k)
        out[np.repeat(begin, k) + inner] = self.flat[np.repeat(self.at[which], k) + inner]
        return out

    def flat_ids(self) -> np.ndarray:
        """The ids of all documents, end to end."""
        return self._expand(self.seq)

    def all(self) -> list[np.ndarray]:
        return np.split(self.flat_ids(), self.starts[1:-1])

    def document(self, k: int) -> np.ndarray:
        """The ids of one document, from the symbols that cover it."""
        n = np.ones(len(self.seq), np.int64)
        rule = self.seq >= self.base
        n[rule] = self.lengths[self.seq[rule] - np.uint32(self.base)]
        ends = np.cumsum(n)
        a, b = np.searchsorted(ends, self.starts[k], "right"), np.searchsorted(ends, self.starts[k + 1], "left") + 1
        skip = int(self.starts[k] - (ends[a - 1] if a else 0))
        return self._expand(self.seq[a:b])[skip : skip + int(self.sizes[k])]


# -- files -------------------------------------------------------------------------------------------------------------


def by_ranges(docs: DataFrame, most: int = 1024) -> DataFrame:
    """docs in partitions that are ranges of doc_id, in order.

    Spark's own range partitioning reads whole rows to find its bounds. Numeric ids have theirs from quantiles of the id column
    alone (one number a partition), and a search tree of comparisons names the partition. Ids of other kinds, and more than
    `most` partitions, go Spark's way; so does an id that fills a range alone, whose rows are then split by their texts' hash.
    """
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    by_spark = docs.repartitionByRange(F.col("doc_id"), row_key(F.col("text")))
    if not isinstance(docs.schema["doc_id"].dataType, T.IntegralType) or not 1 < n <= most:
        return by_spark
    bounds = docs.agg(F.percentile_approx("doc_id", [k / n for k in range(1, n)], 100 * n)).first()[0] or []
    if len(set(bounds)) < len(bounds):
        return by_spark

    def number(lo: int, hi: int):
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(F.col("doc_id") > bounds[mid], number(mid + 1, hi)).otherwise(number(lo, mid))

    return docs.repartitionById(n, number(0, len(bounds)))


def write_ids(docs: DataFrame, out: str, path: str | None = None) -> None:
    """Writes the shards of docs (doc_id, text) to the folder out."""
    path = path or public_path()
    kind = dict(docs.dtypes)["doc_id"]

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, number, ids, docs_ids, size = TaskContext.get().partitionId(), 0, [], [], 0

        def shard() -> pa.RecordBatch:
            of = pa.concat_arrays(docs_ids)
            return pa.RecordBatch.from_arrays(
                [pa.array([part], pa.int32()), pa.array([number], pa.int32()), pa.array([size], pa.int64()), pa.ListArray.from_arrays(pa.array([0, len(of)], pa.int32()), of), pa.array([pack(ids)], pa.binary())],
                names=["part", "shard", "n_ids", "doc_ids", "body"],
            )

        for b in batches:
            for part_of in by_size(b, "text", PART):  # a few texts at a time
                found = piece_ids(path).encode(part_of.column("text").to_pylist())
                ids += found
                docs_ids.append(part_of.column("doc_id"))
                size += sum(map(len, found))
                if size >= SHARD_IDS:
                    yield shard()
                    number, ids, docs_ids, size = number + 1, [], [], 0
        if ids:
            yield shard()

    ordered = by_ranges(docs.select("doc_id", "text")).sortWithinPartitions(F.col("doc_id"), row_key(F.col("text")))
    ordered.mapInArrow(encode, f"part int, shard int, n_ids long, doc_ids array<{kind}>, body binary").write.parquet(out)


def shard_starts(shards: DataFrame, block: int = 1024) -> DataFrame:
    """part, shard, before: the ids of all earlier shards. Ranges are in order of part; parts are summed in blocks first."""
    by_part = shards.groupBy("part").agg(F.sum("n_ids").alias("n")).withColumn("block", F.expr(f"part div {block}"))
    blocks = by_part.groupBy("block").agg(F.sum("n").alias("n"))
    upto = Window.unboundedPreceding, -1
    zero = F.lit(0).cast("long")
    blocks = blocks.select("block", F.coalesce(F.sum("n").over(Window.orderBy("block").rowsBetween(*upto)), zero).alias("b0"))
    parts = by_part.join(blocks, "block").select("part", (F.col("b0") + F.coalesce(F.sum("n").over(Window.partitionBy("block").orderBy("part").rowsBetween(*upto)), zero)).alias("p0"))
    inner = F.coalesce(F.sum("n_ids").over(Window.partitionBy("part").orderBy("shard").rowsBetween(*upto)), zero)
    return shards.select("part", "shard", inner.alias("s0")).join(parts, "part").select("part", "shard", (F.col("p0") + F.col("s0")).alias("before"))


def _decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for k in range(b.num_rows):
            s = Shard(b.column("body")[k].as_py())
            flat = memoryview(np.ascontiguousarray(s.flat_ids(), "<u4")).cast("B")
            crc = [zlib.crc32(flat[4 * x : 4 * y]) for x, y in zip(s.starts[:-1].tolist(), s.starts[1:].tolist())]
            n = len(crc)
            same = lambda c: b.column(c).take(pa.array([k] * n))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_ids")[k].values, same("part"), same("shard"), pa.array(s.starts[:-1]), pa.array(s.sizes), pa.array(crc, pa.int64())], names=["doc_id", "part", "shard", "inside", "n_tokens", "ids_crc32"]
            )


def read_ids(spark: SparkSession, out: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each document in the files of a folder."""
    shards = spark.read.parquet(out)
    kind = dict(shards.dtypes)["doc_ids"][6:-1]
    rows = shards.select("part", "shard", "doc_ids", "body").mapInArrow(_decode, f"doc_id {kind}, part int, shard int, inside long, n_tokens long, ids_crc32 long")
    starts = shard_starts(shards.select("part", "shard", "n_ids"))
    return rows.join(starts, ["part", "shard"]).select("doc_id", (F.col("before") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32")


def token_ids(docs: DataFrame, path: str | None = None) -> DataFrame:
    out = shared_path(docs.sparkSession, "token-ids")
    write_ids(docs, out, path)
    return read_ids(docs.sparkSession, out)


def op10_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_ids(table(spark, sf_dir, "documents").select("doc_id", "text"))
