"""Token counts by a compiled finite-state tokenizer.

A cascade of two deterministic transducers: the splitter (pretokens.py), whose transitions are annotated with the pieces
they open and which is run over chunks by composing state maps in a parallel prefix scan, and a piece transducer, which
emits the number of tokens of a piece. The full automaton of 50,000 merges is too large to build ahead, so the second is
compiled as it is used: a piece met for the first time is merged by rank, and its count becomes the annotation of the
transition that accepts it. The table is bounded; at its bound it starts anew, which costs time and changes no count.

Defined cases: null or empty text has 0 bytes and 0 tokens; strings of added tokens inside a text count as the library's
default has them, one token each; a null doc_id keeps its row; repeated rows repeat; very long texts are counted whole, in chunks;
an empty table gives no rows; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import by_size, table
from eventfacets.llm.pretokens import Splitter, slices

TOKENIZER = "byte_bpe_50k.json"
LIMIT = 1024
MOST_PIECES = 600_000


def public_path(name: str = TOKENIZER) -> str:
    from eventfacets import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> list[str]:
    """The letter that stands for each byte in byte-level vocabularies: printable Latin-1 for itself, the rest from U+0100 on."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    odd = iter(range(256))
    return [chr(b) if b in plain else chr(256 + next(odd)) for b in range(256)]


class PieceCounts(dict):
    """Piece -> number of tokens, compiled on first use."""

    def __init__(self, path: str):
        super().__init__()
        with open(path, encoding="utf-8") as f:
            made = json.load(f)
        ids = made["model"]["vocab"]
        self.byte_ids = [ids[c] for c in byte_letters()]
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        for i, m in enumerate(made["model"]["merges"]):
            a, b = m.split(" ") if isinstance(m, str) else m
            self.rank[ids[a], ids[b]] = (i, ids[a + b])
        self.added = {t["content"] for t in made.get("added_tokens", [])}

    def merged(self, piece: str) -> list[int]:
        """The tokens of a piece: always the leftmost pair of the lowest rank."""
        parts, rank = [self.byte_ids[b] for b in piece.encode("utf-8", "surrogatepass")], self.rank
        if len(parts) > 48:
            return self._merged_long(parts)
        while len(parts) > 1:
            best = min((r for r in map(rank.get, zip(parts, parts[1:])) if r), default=None)
            if best is None:
                break
            pair, i, out = best[1], 0, []
            while i < len(parts):
                if i + 1 < len(parts) and rank.get((parts[i], parts[i + 1])) == best:
                    out.append(pair)
                    i += 2
                else:
                    out.append(parts[i])
                    i += 1
            parts = out
        return parts

    def _merged_long(self, parts: list[int]) -> list[int]:
        """The same in n log n, by a heap over a linked list."""
        n, rank = len(parts), self.rank
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(rank[p][0], i, p) for i, p in enumerate(zip(parts, parts[1:])) if p in rank]
        heapq.heapify(heap)
        while heap:
            _, i, (a, b) = heapq.heappop(heap)
            j = after[i]
            if parts[i] != a or j >= n or parts[j] != b:
                continue
            parts[i], parts[j] = rank[a, b][1], -1
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
                if (p := (parts[i], parts[after[i]])) in rank:
                    heapq.heappush(heap, (rank[p][0], i, p))
            if before[i] >= 0 and (p := (parts[before[i]], parts[i])) in rank:
                heapq.heappush(heap, (rank[p][0], before[i], p))
        return [x for x in parts if x >= 0]

    def __missing__(self, piece: str) -> int:
        if len(self) >= MOST_PIECES:
            self.clear()
        n = self[piece] = 1 if piece in self.added else len(self.merged(piece))
        return n


@lru_cache(maxsize=2)
def compiled(path: str) -> tuple[Splitter, PieceCounts]:
    return Splitter(path), PieceCounts(path)


def token_counts(texts: list[str | None], path: str) -> np.ndarray:
    splitter, counts = compiled(path)
    out = np.zeros(len(texts), np.int64)
    for a, b in slices(texts):
        pieces, offsets = splitter.split(texts[a:b])
        sums = np.concatenate([[0], np.cumsum(np.fromiter(map(counts.__getitem__, pieces), np.int64, len(pieces)))])
        out[a:b] = sums[offsets[1:]] - sums[offsets[:-1]]
    return out


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit. path is where the executors find the tokenizer's file."""
    path = path or public_path()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole in batches for part in by_size(whole, "text", 4 << 20)):
            n = token_counts(b.column("text").to_pylist(), path)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_bytes"), pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    kind = dict(docs.dtypes)["doc_id"]
    rows = docs.select("doc_id", "text", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    return rows.mapInArrow(count, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents").select("doc_id", "text"))
