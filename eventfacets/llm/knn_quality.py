"""Quality by nearest-neighbour voting among labelled latent-semantic vectors.

A text's terms are the trigrams of its characters' kinds (letter, capital, digit, space, line end, and kinds of marks), over
the whole text, and a few graded facts about its words and lines (how many are repeated, how long they are). Counts are
damped, weighed by rarity in the labelled sample and reduced to DIMS latent dimensions by a singular value decomposition of
the sample. The sample's vectors, of a documented bound, are broadcast; every document is compared with all of them in
blocked matrix products, so its neighbours are exact. The NEIGHBOURS nearest vote with a power of their cosine, and votes
are set to the labels' own shares, as the sample has both labels alike.

Sample bound: PER_CLASS documents of each label. No label, language, source or id is an input of a score.

Defined cases: null or empty text has the graded facts of no words; a null doc_id is in no fold, so it is not held out;
repeated rows get equal scores; of neighbours whose cosines tie with the last one all vote; very long texts are counted whole, in
blocks; with no labels every score is 0.5; an empty table gives no rows; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import by_size, table
from eventfacets.llm.labelled import fold, labelled_sample

PER_CLASS, DIMS, NEIGHBOURS, SHARPNESS = 2_000, 48, 21, 8
DOC_BLOCK = 1_024
KINDS = 12
GRADES, FACTS, FACT_WEIGHT = 10, 7, 6.0
TERMS = KINDS**3 + FACTS * GRADES


def _kinds() -> np.ndarray:
    out = np.zeros(256, np.int64)  # letters, and all bytes beyond ASCII
    for letters, kind in (("ABCDEFGHIJKLMNOPQRSTUVWXYZ", 1), ("0123456789", 2), (" \t\r\x0b\x0c", 3), ("\n", 4), (".", 5), (",;:", 6), ("!?", 7), ("|", 8), ("#*$%&<>@^~", 9), ("'\"()[]{}", 10), ("-_/\\=+`", 11)):
        out[[ord(c) for c in letters]] = kind
    return out


_KIND = _kinds()


def _graded(share: float) -> int:
    return min(GRADES - 1, int(GRADES * share))


def terms(text: str | None) -> np.ndarray:
    """Damped counts of a text's terms."""
    raw = (text or "").encode()
    out = np.zeros(TERMS, np.float32)
    if len(raw) > 2:
        for at in range(0, len(raw) - 2, 1 << 20):  # long texts in blocks that overlap by two
            k = _KIND[np.frombuffer(raw[at : at + (1 << 20) + 2], np.uint8)]
            out[: KINDS**3] += np.bincount((k[:-2] * KINDS + k[1:-1]) * KINDS + k[2:], minlength=KINDS**3)
        out = np.log1p(out * (2000 / (len(raw) + 100)))
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x.strip()]
    n = len(words)
    pairs = set(zip(words, words[1:]))
    facts = (
        1 - len(set(words)) / n if n else 0.0,
        1 - len(pairs) / (n - 1) if n > 1 else 0.0,
        1 - len(set(lines)) / len(lines) if lines else 0.0,
        min(1.0, sum(map(len, words)) / n / 20) if n else 0.0,
        min(1.0, np.log1p(n) / 10),
        sum(a == b for a, b in zip(words, words[1:])) / (n - 1) if n > 1 else 0.0,
        sum(w.isupper() for w in words) / n if n else 0.0,
    )
    for f, share in enumerate(facts):
        out[KINDS**3 + f * GRADES + _graded(share)] = FACT_WEIGHT
    return out


class Model:
    """weights: rarity of each term; axes: terms x dims; vectors: dims x sample, of length one; labels and votes of the sample."""

    def __init__(self, weights: np.ndarray, axes: np.ndarray, vectors: np.ndarray, labels: np.ndarray, votes: np.ndarray):
        self.weights, self.axes, self.vectors, self.labels, self.votes = weights, axes, vectors, labels, votes

    def latent(self, texts: list[str | None]) -> np.ndarray:
        x = np.array([terms(t) for t in texts], np.float32).reshape(-1, TERMS) * self.weights
        x = x @ self.axes
        return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)

    def scores(self, texts: list[str | None]) -> np.ndarray:
        if not self.vectors.shape[1]:
            return np.full(len(texts), 0.5)
        out = np.empty(len(texts))
        k = min(NEIGHBOURS, self.vectors.shape[1])
        for at in range(0, len(texts), DOC_BLOCK):
            cosine = self.latent(texts[at : at + DOC_BLOCK]) @ self.vectors
            least = np.partition(cosine, -k, axis=1)[:, -k]
            vote = np.where(cosine >= least[:, None], np.maximum(cosine, 0.0) ** SHARPNESS * self.votes + 1e-12, 0.0)  # all that tie with the last
            out[at : at + DOC_BLOCK] = np.minimum(vote @ self.labels / vote.sum(1), 1.0)  # the two sums may round apart
        return out


def fit(sample: list[tuple[str, int]], counts: dict[int, int]) -> Model:
    if not sample:
        return Model(np.ones(TERMS, np.float32), np.zeros((TERMS, 1), np.float32), np.zeros((1, 0), np.float32), np.zeros(0), np.zeros(0))
    x = np.array([terms(t) for t, _ in sample], np.float32)
    weights = np.log((1 + len(x)) / (1 + (x > 0).sum(0))).astype(np.float32) + 1
    x *= weights
    rng = np.random.default_rng(7)
    basis = x.T @ (x @ rng.standard_normal((TERMS, DIMS + 16)).astype(np.float32))  # a randomized decomposition, two power steps
    for _ in range(2):
        basis, _ = np.linalg.qr(basis)
        basis = x.T @ (x @ basis)
    basis, _ = np.linalg.qr(basis)
    _, _, right = np.linalg.svd(x @ basis, full_matrices=False)
    axes = (basis @ right[:DIMS].T).astype(np.float32)
    vectors = x @ axes
    vectors /= np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)
    labels = np.array([label for _, label in sample])
    have = {c: max(1, int((labels == c).sum())) for c in (0, 1)}
    votes = np.array([counts.get(int(c), 0) / have[int(c)] for c in labels], np.float64)
    return Model(weights, axes, np.ascontiguousarray(vectors.T), labels.astype(np.float64), votes / votes.mean())


def score_quality(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole in batches for part in by_size(whole, "text", 4 << 20)):
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(sent.value.scores(b.column("text").to_pylist()), pa.float64())], names=["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(score, f"doc_id {dict(docs.dtypes)['doc_id']}, score double")


def op9_quality_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    sample, counts = labelled_sample(docs, table(spark, sf_dir, "labels"), "quality", fold(F.col("doc_id"), 4) != 2, PER_CLASS)
    held_out = F.coalesce(fold(F.col("doc_id"), 4) == 2, F.lit(False))
    return score_quality(docs, fit(sample, counts)).select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
