"""Toxicity: Levenshtein automata over a lexicon trie, with context windows.

The lexicon is a trie of terms with weights: a short list of plain insults, and terms that the labelled sample shows to be
much more frequent in toxic texts, as whole words or as stems (a stem matches words that begin with it). Every word of a
text is run through the intersection of the trie and the Levenshtein automata of all its terms: a state is a set of
(trie node, edits so far), and states and transitions are made deterministic as they are met. Terms of five to seven
letters allow one edit, longer ones two, for the listed insults and for words that are in more than 8% of the toxic sample;
other words, shorter ones and stems must match as they are, as their misspellings are mostly other words. Nearly all words die after two or
three letters, and a bounded table remembers words.

Each match is weighed by its context window: in quotation marks or beside a verb of reporting it counts less, beside a
word of address it counts more. A document's features are sums, densities and the densest window of such weights; a
logistic model, fitted on the sample with the corpus' own label shares, turns them into a score.

Sample bound: PER_CLASS documents of each label. Everything else sees every whole text. No label, language, source or id
is an input of a score.

Defined cases: null, empty or wordless text has no matches and the score of that; a null doc_id is in no fold, so it is not
held out; repeated rows get equal scores; with no labels of one kind every score is the share of label 1 (0.5 without
labels); an empty table gives no rows; of matches the heaviest counts, of equal ones the kind that is last by name; very long
texts are scored whole; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import by_size, table
from eventfacets.llm.labelled import fold, labelled_sample

PER_CLASS = 3_000
MOST_TERMS = 600
STEMS = range(3, 7)
WINDOW, NEAR = 25, 6
#: Words and automaton states that a worker remembers.
MOST_WORDS, MOST_STATES = 300_000, 50_000
#: Plain insults, verbs of reporting and words of address.
SEEDS = "idiot moron stupid loser pathetic worthless disgusting scum trash clown imbecile dumb idioten dummkopf stupide imbécile idiota estúpido basura".split()
REPORTING = frozenset("said says wrote called quoted quote quotes term word words insult insults sagte schrieb nannte zitat wort dit écrit appelé citation mot dijo escribió llamó cita palabra".split())
ADDRESS = frozenset("you your you're youre u du dich dein ihr tu toi vous ton tú usted ustedes eres".split())
_WORD = re.compile(r"\w+")
_QUOTES = re.compile("[\"“”„«»‹›]")


class Lexicon:
    """Lazily determinized intersection of a trie with its terms' Levenshtein automata.

    plain: the terms that may be misspelled (all if None); exceptions: words that are no misspellings.
    """

    def __init__(self, words: dict[str, float], stems: dict[str, float], plain: set[str] | None = None, exceptions: set[str] = frozenset()):
        self.exceptions = exceptions
        self.children: list[dict[str, int]] = [{}]
        self.word_at: dict[int, tuple[float, int]] = {}  # node -> weight, edits allowed
        self.stem_at: dict[int, float] = {}
        self.reach = [0]  # edits allowed somewhere below a node
        for w, weight in words.items():
            allowed = 0 if len(w) < 5 or plain is not None and w not in plain else 1 if len(w) < 8 else 2
            self.word_at[self._add(w, allowed)] = (weight, allowed)
        for s, weight in stems.items():
            self.stem_at[self._add(s, 0)] = weight
        self.known: dict[str, tuple[str, float] | None] = {}
        self._begin()

    def _begin(self) -> None:
        """Forgets the states met so far."""
        self.states: list[frozenset[tuple[int, int]]] = []
        self.number: dict[frozenset, int] = {}
        self.steps: list[dict[str, int]] = []
        self.start = self._state({(0, 0)})

    def _add(self, term: str, allowed: int) -> int:
        at = 0
        self.reach[0] = max(self.reach[0], allowed)
        for c in term:
            if c not in self.children[at]:
                self.children[at][c] = len(self.children)
                self.children.append({})
                self.reach.append(0)
            at = self.children[at][c]
            self.reach[at] = max(self.reach[at], allowed)
        return at

    def _state(self, members: set[tuple[int, int]]) -> int:
        """Closed under skipped letters of the trie, with the fewest edits for each node."""
        best: dict[int, int] = {}
        todo = sorted(members, key=lambda m: m[1])
        while todo:
            node, edits = todo.pop(0)
            if edits > self.reach[node] or best.get(node, 9) <= edits:
                continue
            best[node] = edits
            todo += [(child, edits + 1) for child in self.children[node].values()]
        key = frozenset(best.items())
        if key not in self.number:
            self.number[key] = len(self.states)
            self.states.append(key)
            self.steps.append({})
        return self.number[key]

    def _step(self, state: int, c: str) -> int:
        out = set()
        for node, edits in self.states[state]:
            for letter, child in self.children[node].items():
                out.add((child, edits + (letter != c)))
            out.add((node, edits + 1))
        to = self.steps[state][c] = self._state(out)
        return to

    def find(self, word: str) -> tuple[str, float] | None:
        """Kind of match (word, fuzzy or stem) and weight, the heaviest first."""
        state, found, node, dead = self.start, [], 0, len(self.states[self.start]) == 0
        for c in word:
            state = self.steps[state].get(c)  if c in self.steps[state] else self._step(state, c)
            node = self.children[node].get(c, -1) if node >= 0 else -1
            if node in self.stem_at:
                found.append((self.stem_at[node], "stem"))
            if not self.states[state] and node < 0:
                dead = True
                break
        if not dead:
            for n, edits in self.states[state]:
                if n in self.word_at and edits <= self.word_at[n][1] and not (edits and word in self.exceptions):
                    found.append((self.word_at[n][0], "fuzzy" if edits else "word"))
        return max(found)[::-1] if found else None

    def look(self, word: str) -> tuple[str, float] | None:
        if word in self.known:
            return self.known[word]
        if len(self.known) >= MOST_WORDS:
            self.known.clear()
        if len(self.states) >= MOST_STATES:
            self._begin()
        hit = self.known[word] = self.find(word)
        return hit


def _telling(seen: list[Counter], size: list[int]) -> list[tuple[float, str, float]]:
    """(rank, term, log ratio) of the terms that are much more frequent in toxic documents, by a two-sample test."""
    out = []
    for term, n in seen[1].items():
        if n < max(4, size[1] // 100):
            continue
        p, q = (n + 0.5) / (size[1] + 1), (seen[0][term] + 0.5) / (size[0] + 1)
        ratio = math.log(p / q)
        z = (p - q) / math.sqrt((p + q) / 2 * (1 - (p + q) / 2) * (1 / (size[0] + 1) + 1 / (size[1] + 1)))
        if ratio > 1.2 and z > 5:
            out.append((z * ratio, term, ratio))
    return sorted(out, reverse=True)[: MOST_TERMS // 2]


def learn_terms(sample: list[tuple[str, int]]) -> tuple[dict[str, float], dict[str, float], set[str], set[str]]:
    """Words, stems, the plain words among them, and exceptions.

    Words and stems whose share of toxic documents is far above their share of the others, with the log of the ratio.
    Stems are learnt from what the listed and the very frequent toxic words leave, so that such a word doesn't make
    its first letters toxic too. Only plain words may be misspelled, and words that texts without toxicity use are no
    misspellings.
    """
    texts = [({w for w in _WORD.findall(t.lower()) if len(w) > 2}, label) for t, label in sample]
    size = [sum(label == c for _, label in texts) for c in (0, 1)]
    seen = [Counter(), Counter()]
    for found, label in texts:
        seen[label].update(found)
    words = {w: 3.0 for w in SEEDS}
    plain = set(SEEDS)
    for _, w, ratio in _telling(seen, size):
        words[w] = max(words.get(w, 0.0), ratio)
        if seen[1][w] > 0.08 * size[1]:
            plain.add(w)
    seen = [Counter(), Counter()]
    for found, label in texts:
        seen[label].update({w[:k] for w in found - plain for k in STEMS if len(w) > k})
    near = Lexicon({w: words[w] for w in plain}, {})
    exceptions = {w for found, label in texts if label == 0 for w in found if (m := near.look(w)) and m[0] == "fuzzy"}
    return words, {s: ratio for _, s, ratio in _telling(seen, size)}, plain, exceptions


N_FEATURES = 8


def features(text: str | None, lexicon: Lexicon) -> list[float]:
    raw = text or ""
    lower = raw.lower()
    words = _WORD.findall(lower)
    look = lexicon.look
    hits = [(i, *m) for i, m in enumerate(map(look, words)) if m]
    n = len(words)
    if not hits:
        return [0.0] * (N_FEATURES - 1) + [math.log1p(n)]
    spans = [m.span() for m in _WORD.finditer(lower)] if '"' in raw or _QUOTES.search(raw) else None
    kinds, weights, quoted = Counter(), [], 0
    for i, kind, w in hits:
        near = words[max(0, i - NEAR) : i + NEAR + 1]
        inside = spans is not None and len(_QUOTES.findall(lower, spans[max(0, i - NEAR)][0], spans[i][0])) % 2 == 1 and _QUOTES.search(lower, spans[i][1], spans[min(n - 1, i + NEAR)][1] + 1)
        if inside or not REPORTING.isdisjoint(near):
            w, quoted = 0.3 * w, quoted + 1
        elif not ADDRESS.isdisjoint(near):
            w *= 1.25
        kinds[kind] += 1
        weights.append((i, w))
    densest, a, run = 0.0, 0, 0.0
    for i, w in weights:
        run += w
        while weights[a][0] <= i - WINDOW:
            run -= weights[a][1]
            a += 1
        densest = max(densest, run)
    total = sum(w for _, w in weights)
    return [
        math.log1p(kinds["word"] + kinds["fuzzy"]), math.log1p(kinds["stem"]), math.log1p(total),
        min(5.0, 100 * total / (n + 20)), min(5.0, 100 * (kinds["word"] + kinds["fuzzy"]) / (n + 20)), math.log1p(densest), quoted / len(hits), math.log1p(n),
    ]


def fit_logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Newton's method; the last coefficient is the intercept, which has no ridge."""
    x = np.column_stack([x, np.ones(len(x))])
    penalty = np.diag([ridge] * (x.shape[1] - 1) + [1e-6])
    b = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        step = np.linalg.solve((x * (weight * p * (1 - p))[:, None]).T @ x + penalty, x.T @ (weight * (p - y)) + penalty @ b)
        b -= step
        if np.abs(step).max() < 1e-8:
            break
    return b


class Model:
    def __init__(self, terms: tuple, centre: np.ndarray, scale: np.ndarray, b: np.ndarray):
        self.terms, self.centre, self.scale, self.b = terms, centre, scale, b
        self.lexicon: Lexicon | None = None

    def scores(self, texts: list[str | None]) -> np.ndarray:
        if self.lexicon is None:
            self.lexicon = Lexicon(*self.terms)
        x = np.array([features(t, self.lexicon) for t in texts]).reshape(-1, N_FEATURES)
        return 1 / (1 + np.exp(-np.clip(((x - self.centre) / self.scale) @ self.b[:-1] + self.b[-1], -30, 30)))


def fit(sample: list[tuple[str, int]], counts: dict[int, int]) -> Model:
    y = np.array([label for _, label in sample], float)
    if len(set(y.tolist())) < 2:
        share = sum(n * c for c, n in counts.items()) / max(1, sum(counts.values())) if counts else 0.5
        logit = math.log(max(share, 1e-6) / max(1 - share, 1e-6))
        return Model(({}, {}), np.zeros(N_FEATURES), np.ones(N_FEATURES), np.array([0.0] * N_FEATURES + [logit]))
    terms = learn_terms(sample)
    lexicon = Lexicon(*terms)
    x = np.array([features(t, lexicon) for t, _ in sample])
    centre, scale = x.mean(0), x.std(0) + 1e-9
    have = np.array([(y == c).sum() for c in (0, 1)])
    weight = np.array([counts[0], counts[1]])[y.astype(int)] / have[y.astype(int)]
    return Model(terms, centre, scale, fit_logistic((x - centre) / scale, y, weight / weight.mean()))


def score_toxicity(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole in batches for part in by_size(whole, "text")):
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(sent.value.scores(b.column("text").to_pylist()), pa.float64())], names=["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(score, f"doc_id {dict(docs.dtypes)['doc_id']}, score double")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    sample, counts = labelled_sample(docs, table(spark, sf_dir, "labels"), "toxic", fold(F.col("doc_id"), 5) != 0, PER_CLASS)
    held_out = F.coalesce(fold(F.col("doc_id"), 5) == 0, F.lit(False))
    return score_toxicity(docs, fit(sample, counts)).select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
