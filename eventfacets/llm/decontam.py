"""Benchmark decontamination: BM25 over an inverted index of test items, searched by block-max WAND.

Every training text is cut into segments of S words (S: 64, or the longest item if that is longer); two neighbouring
segments are a passage, so an item copied into a text lies whole in some passage. A passage is a query of its distinct
words, and an item's score is its BM25 sum divided by the sum that the item's own words would give, so that one threshold
fits items of all lengths.

The index keeps postings with impacts, and for each word and each block of four items that has it the greatest impact. An
item's words are ordered from the rarest on, and its pivot is the word after which the impacts left are below the threshold: an
item without a word up to its pivot can't reach it. So only the postings up to the pivots are followed, and the frequent words'
are not read at all. They lead to blocks; the maxima of all the passage's words in a block bound its items, blocks below the
threshold are skipped, and the items of the others are scored exactly. All items at or above the threshold are retrieved. All
passages of many texts go through each step together.

A retrieved item counts as leaked if its question (all but the last sentence) shares 0.8 of its 5-word shingles with the
passage, and its answer (the last sentence) 0.8 of its words.

Items of fewer than five words are searched exactly in the same pass: a text leaks one if it has its words in a row. Items in
scripts that write no spaces are searched as a row of characters too, with all but letters and digits left out, since
their words are whole clauses.

The items are a stated query set: every task gets them, GROUP items at a time (about 1 kB an item), each group with word
statistics of its own and one pass over the documents. No document is shuffled, and there is no limit to the items.

Defined cases: null or empty texts leak nothing; items without letters and digits have nothing to leak; repeated items are each
reported; repeated rows are each judged; null ids are kept; an empty benchmark leaves every document; of passages that leak an
item with equal scores the one of the greatest overlaps counts; very long texts are searched 512 segments at a time; columns
other than doc_id, text and item_id are ignored or, in the pipeline stage, carried through, whatever their names.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from functools import reduce
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import by_size, table

K1, B = 1.2, 0.75
BLOCK_ITEMS = 4
THRESHOLD, QUESTION_SHARE, ANSWER_SHARE = 0.6, 0.8, 0.8
SHINGLE, LEAST_WORDS, SEGMENT = 5, 5, 64
GROUP = 100_000
_WORD = re.compile(r"\w+")
#: Thai, Lao, Tibetan, Myanmar, Khmer, kana and Han.
_UNSPACED = re.compile("[\u0e00-\u0fff\u1000-\u109f\u1780-\u17ff\u3040-\u30ff\u31f0-\u31ff\u3400-\u4dbf\u4e00-\u9fff\uf900-\ufaff\uff66-\uff9d\U00020000-\U0003ffff]")
ANCHOR = 8
#: Passages that are searched together, and pairs of a word and a block that are looked up together.
TURN, MOST_PAIRS = 512, 1 << 20
_SENTENCE = re.compile(r"(?<=[.!?])\s+|\n")


def words_of(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def shingles(words: list[str], size: int = SHINGLE) -> set[tuple[str, ...]]:
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)}


def shingle_share(part: list[str], passage: list[str]) -> float:
    """The share of a part's shingles that the passage has; a part of fewer words is one shingle."""
    size = min(SHINGLE, len(part))
    asked = shingles(part, size) if part else set()
    return len(asked & shingles(passage, size)) / len(asked) if asked else 1.0


def question_and_answer(text: str) -> tuple[list[str], list[str]]:
    parts = [w for w in map(words_of, _SENTENCE.split(text)) if w]
    if len(parts) > 1:
        return [w for p in parts[:-1] for w in p], parts[-1]
    words = parts[0] if parts else []
    cut = len(words) - len(words) // 4
    return words[:cut], words[cut:]


class Exact:
    """Items by number, found where their words, or in unspaced scripts their characters, stand in a row."""

    def __init__(self, items: list[tuple[int, str]]):
        self.by_word: dict[str, list[tuple[int, list[str]]]] = {}
        self.by_start: dict[str, list[tuple[int, str]]] = {}
        for k, text in items:
            words = words_of(text)
            if _UNSPACED.search("".join(words)):
                run = "".join(words)
                self.by_start.setdefault(run[:ANCHOR], []).append((k, run))
            else:
                self.by_word.setdefault(words[0], []).append((k, words))
        self.sizes = sorted({len(a) for a in self.by_start})

    def found(self, text: str | None) -> set[int]:
        if not text or not (self.by_word or self.by_start):  # as in most benchmarks
            return set()
        words, out = words_of(text), set()
        if self.by_word:
            for i, w in enumerate(words):
                out.update(k for k, item in self.by_word.get(w, ()) if words[i : i + len(item)] == item)
        if self.by_start and _UNSPACED.search(run := "".join(words)):
            for i in range(len(run)):
                for size in self.sizes:
                    out.update(k for k, item in self.by_start.get(run[i : i + size], ()) if k not in out and run.startswith(item, i))
        return out


class Index:
    """Postings of a group of items, with statistics over those of five words and more; shorter ones are searched exactly."""

    def __init__(self, items: list[tuple[object, str]]):
        counts = [(i, t, Counter(words_of(t))) for i, t in items]
        short = [(i, t) for i, t, c in counts if sum(c.values()) < LEAST_WORDS]
        counts = [x for x in counts if sum(x[2].values()) >= LEAST_WORDS]
        df = Counter(w for _, _, c in counts for w in c)
        counts.sort(key=lambda x: max(x[2], key=lambda w: (df[w], w)))  # alike items, such as of one language, share blocks
        self.ids, self.texts = [i for i, _, _ in counts], [t for _, t, _ in counts]
        self.exact = Exact([(k, t) for k, (_, t, _) in enumerate(counts) if _UNSPACED.search(t)] + [(len(counts) + k, t) for k, (_, t) in enumerate(short)])
        self.ids += [i for i, _ in short]
        self.n = n = len(counts)
        self.term = {w: k for k, w in enumerate(sorted(df))}
        sizes = [sum(c.values()) for _, _, c in counts]
        mean, self.segment = sum(sizes) / max(n, 1), max([SEGMENT, *sizes])
        found: list[tuple[int, int, float]] = []
        for k, ((_, _, c), size) in enumerate(zip(counts, sizes)):
            gain = {w: math.log(1 + (n - df[w] + 0.5) / (df[w] + 0.5)) * f * (K1 + 1) / (f + K1 * (1 - B + B * size / mean)) for w, f in c.items()}
            total = sum(gain.values())
            found += [(self.term[w], k, g / total) for w, g in gain.items()]
        term, item, gain = (np.array([x[i] for x in found], kind) for i, kind in enumerate((np.int64, np.int64, np.float32)))
        order = np.lexsort((item, term))
        self.key, self.gain = (term * max(n, 1) + item)[order], gain[order]  # postings, by word and item
        block = term[order] * self.blocks + item[order] // BLOCK_ITEMS
        self.block_key, first = np.unique(block, return_index=True)
        self.block_most = np.maximum.reduceat(self.gain, first) if len(first) else np.zeros(0, np.float32)
        self.df = np.array([df[w] for w in sorted(df)], np.int64)
        self.pivots: dict[float, tuple[np.ndarray, np.ndarray]] = {}

    def _up_to_pivots(self, threshold: float) -> tuple[np.ndarray, np.ndarray]:
        """Where each word's postings begin, and their items: of every item its rarest words, until those left can't reach the threshold."""
        if threshold not in self.pivots:
            term, item = self.key // max(self.n, 1), self.key % max(self.n, 1)
            order = np.lexsort((term, -self.df[term], item))  # of each item the most frequent word first
            upto = np.cumsum(self.gain[order], dtype=np.float64)
            first = np.searchsorted(item[order], item[order])
            upto -= (upto - self.gain[order])[first]
            term, item = (x[order][upto >= threshold - 1e-4] for x in (term, item))
            order = np.lexsort((item, term))
            self.pivots[threshold] = np.searchsorted(term[order], np.arange(len(self.term) + 1)), item[order]
        return self.pivots[threshold]

    @property
    def blocks(self) -> int:
        return max(1, -(-self.n // BLOCK_ITEMS))

    def _rows(self, passage: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of each candidate passage its number, once for each of its words, and where they stand."""
        begin, end = np.searchsorted(passage, of), np.searchsorted(passage, of, "right")
        ends = np.cumsum(end - begin)
        row = np.repeat(np.arange(len(of)), end - begin)
        return row, np.arange(len(row)) + np.repeat(begin - (ends - (end - begin)), end - begin)

    def _candidates(self, passage: np.ndarray, term: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
        """Passage and block of every block that an item at the threshold can be in. passage, term: the words of passages, by passage."""
        begin, items = self._up_to_pivots(threshold)
        n = begin[term + 1] - begin[term]
        ends = np.cumsum(n)
        at = np.arange(ends[-1]) + np.repeat(begin[term] - (ends - n), n)
        key = np.unique(np.repeat(passage, n) * self.blocks + items[at] // BLOCK_ITEMS)
        of, block = key // self.blocks, key % self.blocks
        keep = np.zeros(len(of), bool)
        for a in range(0, len(of), MOST_PAIRS // 128):
            row, at = self._rows(passage, of[a : a + MOST_PAIRS // 128])
            key = term[at] * self.blocks + block[a + row]
            at = np.minimum(np.searchsorted(self.block_key, key), len(self.block_key) - 1)
            most = np.where(self.block_key[at] == key, self.block_most[at], 0)
            keep[a : a + MOST_PAIRS // 128] = np.bincount(row, most, minlength=min(MOST_PAIRS // 128, len(of) - a)) >= threshold - 1e-4
        return of[keep], block[keep]

    def _scores(self, passage: np.ndarray, term: np.ndarray, of: np.ndarray, block: np.ndarray, threshold: float) -> Iterator[tuple[int, int, float]]:
        """Passage, item and score of the items at the threshold in the given blocks, each scored by all words of its passage."""
        row, at = self._rows(passage, of)
        words = term[at]
        for k in range(BLOCK_ITEMS):
            item = block * BLOCK_ITEMS + k
            key = words * self.n + item[row]
            at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
            hit = (self.key[at] == key) & (item[row] < self.n)
            sums = np.bincount(row[hit], self.gain[at[hit]], minlength=len(of))
            for c in np.flatnonzero(sums >= threshold):
                yield int(of[c]), int(item[c]), float(sums[c])

    def search(self, texts: list[list[str]], threshold: float = THRESHOLD) -> Iterator[tuple[int, int, float, list[str]]]:
        """Text, item, score and the passage's words, for every passage of texts given as words."""
        if not self.term or not texts:
            return
        get, n_terms = self.term.get, len(self.term)
        sizes = np.array([len(w) for w in texts])
        terms = np.fromiter((get(w, -1) for words in texts for w in words), np.int64, int(sizes.sum()))
        passages = np.maximum(1, -(-sizes // self.segment) - 1)
        base = np.cumsum(passages) - passages  # of each text among all passages
        at = np.flatnonzero(terms >= 0)
        text = np.repeat(np.arange(len(texts)), sizes)[at]
        segment = (at - (np.cumsum(sizes) - sizes)[text]) // self.segment
        # a segment is in the passage that it begins and in the one it ends
        both = np.concatenate([base[text] + np.minimum(segment, passages[text] - 1), base[text] + np.maximum(segment - 1, 0)])
        key = np.unique(both * n_terms + np.concatenate([terms[at], terms[at]]))
        passage, term = key // n_terms, key % n_terms
        turns = np.arange(0, int(passages.sum()) + TURN, TURN)
        cuts = np.searchsorted(passage, turns)
        for first, a, b in zip(turns.tolist(), cuts[:-1].tolist(), cuts[1:].tolist()):  # long texts in turns
            if a == b:
                continue
            of, block = self._candidates(passage[a:b] - first, term[a:b], threshold)
            for p, k, score in self._scores(passage[a:b], term[a:b], of + first, block, threshold):
                i = int(np.searchsorted(base, p, "right")) - 1
                start = (p - int(base[i])) * self.segment
                yield i, k, score, texts[i][start : start + 2 * self.segment]

    def leaks(self, texts: list[str | None], threshold: float = THRESHOLD) -> list[list[tuple[object, float, float, float]]]:
        """For each text item id, score, question and answer overlap of each item that it leaks (its best passage)."""
        best: list[dict[int, tuple[float, float, float]]] = [{k: (1.0, 1.0, 1.0) for k in self.exact.found(t)} for t in texts]
        for i, k, score, passage in self.search([words_of(t) for t in texts], threshold):
            (question, answer), said = question_and_answer(self.texts[k]), Counter(passage)
            q = shingle_share(question, passage)
            a = sum(min(n, said[w]) for w, n in Counter(answer).items()) / len(answer) if answer else 1.0
            if q >= QUESTION_SHARE and a >= ANSWER_SHARE:
                best[i][k] = max(best[i].get(k, (0.0, 0.0, 0.0)), (score, q, a))
        return [[(self.ids[k], *v) for k, v in sorted(found.items())] for found in best]


def indexes(benchmark: DataFrame) -> Iterator[Index]:
    """One index for each group of items; the driver holds one group at a time."""
    items = benchmark.where("text IS NOT NULL").select("item_id", "text").orderBy("item_id", "text")
    rows = ((r.item_id, r.text) for r in items.toLocalIterator() if words_of(r.text))
    while group := list(islice(rows, GROUP)):
        yield Index(group)


def find_leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, item_id, score, question_overlap, answer_overlap of every leak."""
    spark, doc_kind, item_kind = docs.sparkSession, dict(docs.dtypes)["doc_id"], dict(benchmark.dtypes)["item_id"]
    schema = f"doc_id {doc_kind}, item_id {item_kind}, score double, question_overlap double, answer_overlap double"

    def of(index: Index) -> DataFrame:
        sent = spark.sparkContext.broadcast(index)

        def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in (part for whole in batches for part in by_size(whole, "text")):
                found = [(i, *leak) for i, leaks in enumerate(sent.value.leaks(b.column("text").to_pylist(), threshold)) for leak in leaks]
                if found:
                    at, items, *rest = map(list, zip(*found))
                    yield pa.RecordBatch.from_arrays([b.column("doc_id").take(pa.array(at)), pa.array(items), *map(pa.array, rest)], names=["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

        return docs.select("doc_id", "text").mapInArrow(search, schema)

    found = [of(i) for i in indexes(benchmark)]
    return reduce(DataFrame.unionByName, found) if found else spark.createDataFrame([], schema)


def clean_documents(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows that leak nothing, with all their columns; nothing is shuffled or joined."""
    for index in indexes(benchmark):
        sent = docs.sparkSession.sparkContext.broadcast(index)

        def keep(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for b in (part for whole in batches for part in by_size(whole, "text")):
                yield b.filter(pa.array([not found for found in sent.value.leaks(b.column(b.schema.get_field_index("text")).to_pylist(), threshold)], pa.bool_()))

        docs = docs.mapInArrow(keep, docs.schema)
    return docs


def op7_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_leaks(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark").select("item_id", "text"))
    return found.select("doc_id", "item_id", *(F.round(c, 6).alias(c) for c in ("score", "question_overlap", "answer_overlap")))
