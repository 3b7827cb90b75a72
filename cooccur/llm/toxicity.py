"""Toxicity by class-conditional Kneser-Ney models (operator 7).

Two models of words, one of toxic and one of ordinary texts, give every word a
log-likelihood. Each is interpolated over three levels, discounting its own
counts: a word's characters given all those before them; characters given the
ORDER - 1 before them, at every place of every word; and, below, one Kneser-Ney
distribution of characters that the counts of both classes share. So an
expression that is rare in a class gets nearly the same probability from both,
and words never seen are told apart by the character sequences in them. A word
counts as often as it has different words before it. What neither class has seen
after its context leaves only the ratio of the two backoff weights to the level
below, so ratios of grams and of weights are all that is kept.

A level for pairs of words was tried and made errors more frequent in cross-
validation, so an expression of several words is known by its words.

The score compares the two log-likelihoods normalised by length: their mean
difference a word; and, as a long text dilutes that, the part of it that is due
to words where the classes differ decisively, by length and in the WINDOW words
where it is largest. A logistic calibration of the three, fitted on texts that
its models haven't seen, turns them into a probability.

Training reads at most `per_class` labelled texts of each class, whole, chosen
by a hash of the id. Scoring is one pass without a shuffle.

Defined cases: null or wordless texts get the score of no evidence; a null label
isn't learned from; an id with several labels counts as toxic if one says so;
without both classes every score is the share of toxic labels (0 if there are
none); repeated rows are scored alike; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.llm.common import lowest_hashes

#: Labelled texts of a class that training reads at most.
PER_CLASS = 2000
#: Characters of a gram, absolute discount, and how many observations the level below weighs in a class: of characters
#: after ORDER - 1 others, and after all of the word's.
ORDER, DISCOUNT, PLACE_PRIOR, PRIOR = 5, 0.75, 3000.0, 30.0
#: Characters of a word that contexts of the second level hold from its first; later ones have the ORDER - 1 characters before them.
LONGEST = 24
#: Figures of a text that the calibration sees.
FEATURES = 3
#: A word's ratio beyond this is decisive; the part beyond it is its excess.
STRONG = 1.5
#: Words of a window, and words that a worker remembers.
WINDOW, REMEMBERED = 40, 1 << 20
#: One text in so many is kept from the models and calibrates the score.
CALIBRATION = 4
_WORD = r"[^\W\d_]+"
_MIX = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: str | None) -> list[str]:
    return re.findall(_WORD, (text or "").lower())


def _grams(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the grams that end at each character, one row per order from 1, and the word each character is of.

    A word is closed by one boundary, and boundaries before it fill the context.
    """
    line = "".join(f"{w} " for w in words)
    points = np.frombuffer(line.encode("utf-32-le", "surrogatepass"), dtype="<u4").astype(np.uint64)
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1
    owner = np.repeat(np.arange(len(words)), lengths)
    place = np.arange(len(points)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    rows = []
    current = np.zeros(len(points), dtype=np.uint64)
    for k in range(ORDER):
        back = np.zeros(len(points), dtype=np.uint64)
        back[k:] = points[: len(points) - k]
        back[place < k] = 1
        current = (current * _MIX) ^ (back + np.uint64((k + 1) * 0x2545F4914F6CDD1D % (1 << 64)))
        current ^= current >> np.uint64(29)
        rows.append(current)
    return np.stack(rows) if rows else np.zeros((ORDER, 0), np.uint64), owner


def _contexts(words: list[str]) -> np.ndarray:
    """Hashes of the contexts before each character, one row per order from 1 (order k has k - 1 characters)."""
    grams, _ = _grams(words)
    line = "".join(f"{w} " for w in words)
    first = np.fromiter((c == " " for c in " " + line[:-1]), dtype=bool, count=len(line)) if line else np.zeros(0, bool)
    rows = [np.zeros(grams.shape[1], dtype=np.uint64)]
    for k in range(1, ORDER):
        before = np.concatenate((np.zeros(1, np.uint64), grams[k - 1][:-1])) if grams.shape[1] else grams[k - 1]
        rows.append(np.where(first, np.uint64(k), before))
    return np.stack(rows)


def _prefixes(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of each word's prefixes that end at each character, of the prefixes before it, and the words' indices.

    From place LONGEST on, the last ORDER - 1 characters stand for the prefix, so every character is in some gram.
    """
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1
    points = np.frombuffer("".join(f"{w} " for w in words).encode("utf-32-le", "surrogatepass"), dtype="<u4").astype(np.uint64)
    starts = np.cumsum(lengths) - lengths
    ends, before = np.zeros(len(points), np.uint64), np.zeros(len(points), np.uint64)
    state = np.full(len(words), 1, dtype=np.uint64)

    def after(x: np.ndarray, at: np.ndarray) -> np.ndarray:
        mixed = (x ^ points[at]) * _MIX
        return mixed ^ (mixed >> np.uint64(31))

    for k in range(min(LONGEST, int(lengths.max(initial=0)))):
        on = lengths > k
        at = starts[on] + k
        before[at] = state[on]
        state[on] = after(state[on], at)
        ends[at] = state[on]
    owner = np.repeat(np.arange(len(words)), lengths)
    late = np.flatnonzero(np.arange(len(points)) - starts[owner] >= LONGEST)
    context = np.full(len(late), 2, dtype=np.uint64)
    for back in range(ORDER - 1, 0, -1):
        context = after(context, late - back)
    before[late], ends[late] = context, after(context, late)
    return ends, before, owner


Table = tuple[np.ndarray, np.ndarray]
_NONE: Table = (np.zeros(0, np.uint64), np.zeros(0))


@dataclass
class Level:
    """Log ratios of grams seen in either class, and of the backoff weights of contexts seen; keys ascending."""

    grams: Table = _NONE
    contexts: Table = _NONE

    def ratios(self, grams: np.ndarray, contexts: np.ndarray, below: np.ndarray) -> np.ndarray:
        seen, value = _get(*self.grams, grams)
        _, weight = _get(*self.contexts, contexts)
        return np.where(seen, value, weight + below)


@dataclass
class Ratios:
    """Log-likelihood ratios of the two classes at each level."""

    characters: Level = field(default_factory=Level)
    prefixes: Level = field(default_factory=Level)
    weights: np.ndarray = field(default_factory=lambda: np.zeros(1 + FEATURES))
    scale: np.ndarray = field(default_factory=lambda: np.ones(FEATURES))
    memory: dict[str, float] = field(default_factory=dict)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"memory": {}}

    def words(self, words: list[str]) -> np.ndarray:
        """Ratio of each word by itself: the sum over its characters."""
        if not words:
            return np.zeros(0)
        grams, _ = _grams(words)
        ends, before, owner = _prefixes(words)
        lower = self.characters.ratios(grams[-1], _contexts(words)[-1], np.zeros(len(ends)))
        return np.bincount(owner, weights=self.prefixes.ratios(ends, before, lower), minlength=len(words))

    def tokens(self, lists: list[list[str]]) -> list[np.ndarray]:
        """Ratio of every word of the lists."""
        new = {w for ws in lists for w in ws} - self.memory.keys()
        if len(self.memory) + len(new) > REMEMBERED:
            self.memory.clear()
            new = {w for ws in lists for w in ws}
        ordered = sorted(new)
        for k in range(0, len(ordered), 1 << 16):
            part = ordered[k : k + (1 << 16)]
            self.memory.update(zip(part, self.words(part).tolist(), strict=True))
        return [np.fromiter(map(self.memory.__getitem__, ws), dtype=np.float64, count=len(ws)) for ws in lists]

    def evidence(self, texts: list[str | None]) -> np.ndarray:
        """Of each text, the mean ratio of its words; the excess of decisive ones by length; the mean excess of its densest WINDOW words."""
        out = np.zeros((len(texts), FEATURES))
        for row, own in zip(out, self.tokens([words_of(t) for t in texts]), strict=True):
            if len(own):
                sums = np.concatenate(([0.0], np.cumsum(np.maximum(own - STRONG, 0))))
                width = min(WINDOW, len(own))
                row[:] = own.mean(), np.log1p(100 * sums[-1] / len(own)), (sums[width:] - sums[:-width]).max() / WINDOW
        return out

    def scores(self, texts: list[str | None]) -> np.ndarray:
        x = self.evidence(texts) * self.scale
        return 1 / (1 + np.exp(-np.clip(self.weights[0] + x @ self.weights[1:], -30, 30)))


def _get(keys: np.ndarray, values: np.ndarray, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of the keys asked for are there, and their values, 0 if not."""
    if not len(keys):
        return np.zeros(len(asked), bool), np.zeros(len(asked))
    at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
    found = keys[at] == asked
    return found, np.where(found, values[at], 0.0)


def _shared(words: list[str], counts: np.ndarray) -> np.ndarray:
    """Kneser-Ney probability of the character at every place of the words, from the counts of both classes.

    The longest order has the counts, the shorter ones the number of distinct longer grams.
    """
    grams, owner = _grams(words)
    contexts = _contexts(words)
    p = np.full(grams.shape[1], 1e-4)
    for k in range(ORDER):
        _, at, inverse = np.unique(grams[k], return_index=True, return_inverse=True)
        if k == ORDER - 1:
            own = np.bincount(inverse, weights=counts[owner])
        else:
            _, first = np.unique(grams[k + 1], return_index=True)
            own = np.bincount(inverse[first], minlength=len(at)).astype(np.float64)
        _, group = np.unique(contexts[k][at], return_inverse=True)
        total, types = np.bincount(group, weights=own)[group], np.bincount(group)[group]
        p = (np.maximum(own - DISCOUNT, 0) / total)[inverse] + (DISCOUNT * types / total)[inverse] * p
    return p


def _level(grams: np.ndarray, contexts: np.ndarray, counts: np.ndarray, below: np.ndarray, prior: float) -> tuple[Level, np.ndarray, np.ndarray]:
    """A level of both classes' models from grams and their contexts (hashes) with counts and the level below's
    probabilities (one row per class): its ratios, the probabilities of the distinct grams, and the grams' indices."""
    keys, at, inverse = np.unique(grams, return_index=True, return_inverse=True)
    names, group = np.unique(contexts[at], return_inverse=True)
    logs, weights = [], []
    for c, lower in zip(counts, below, strict=True):
        own = np.bincount(inverse, weights=c, minlength=len(keys))
        total, types = np.bincount(group, weights=own), np.bincount(group, weights=own > 0)
        weight = (DISCOUNT * types + prior) / (total + prior)
        logs.append(np.log(np.maximum(own - DISCOUNT, 0) / (total + prior)[group] + weight[group] * lower[at]))
        weights.append(np.log(weight))
    return Level((keys, logs[0] - logs[1]), (names, weights[0] - weights[1])), np.exp(logs), inverse


def kinds_before(texts: list[np.ndarray], words: list[str]) -> Counter:
    """Of each word, how many different words (or the beginning) come before it. texts: indices into words."""
    pairs = [np.concatenate(([-1], t[:-1])).astype(np.int64) * len(words) + t for t in texts if len(t)]
    of = np.unique(np.concatenate(pairs)) % len(words) if pairs else np.zeros(0, np.int64)
    found, counts = np.unique(of, return_counts=True)
    return Counter({words[k]: c for k, c in zip(found.tolist(), counts.tolist(), strict=True)})


def fit_ratios(toxic: Counter, ordinary: Counter) -> Ratios:
    """Both classes' models from counts of words, as ratios."""
    words = sorted(toxic.keys() | ordinary.keys())
    if not words:
        return nothing_known()
    counts = np.array([[c[w] for w in words] for c in (toxic, ordinary)], dtype=np.float64)
    grams, owner = _grams(words)
    shared = _shared(words, counts.sum(axis=0))
    characters, p, inverse = _level(grams[-1], _contexts(words)[-1], counts[:, owner], np.stack([shared, shared]), PLACE_PRIOR)
    ends, before, _ = _prefixes(words)
    prefixes, _, _ = _level(ends, before, counts[:, owner], p[:, inverse], PRIOR)
    return Ratios(characters, prefixes)


def nothing_known() -> Ratios:
    """A model that knows nothing."""
    return Ratios()


def _logistic(x: np.ndarray, y: np.ndarray, penalty: float = 1e-2, rounds: int = 50) -> np.ndarray:
    """Newton's method with a small penalty on the slopes."""
    x = np.column_stack([np.ones(len(x)), x])
    w, ridge = np.zeros(x.shape[1]), penalty * np.diag([0.01] + [1.0] * (x.shape[1] - 1))
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge, x.T @ (y - p) - ridge @ w)
        w += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(rows: list[tuple[str | None, int]]) -> Ratios:
    """rows: text and label of each text, in any order."""
    rows = sorted((t or "", int(y)) for t, y in rows)
    index: dict[str, int] = {}
    lists = [np.array([index.setdefault(w, len(index)) for w in words_of(text)], dtype=np.int32) for text, _ in rows]
    names = list(index)
    held = [row for k, row in enumerate(rows) if not k % CALIBRATION]

    def model_of(chosen: list[int]) -> Ratios:
        return fit_ratios(*(kinds_before([lists[k] for k in chosen if rows[k][1] == label], names) for label in (1, 0)))

    labels = [y for _, y in rows]
    if len(set(labels)) < 2:
        constant = nothing_known()
        constant.weights[0] = 30.0 if labels and labels[0] else -30.0
        return constant
    partial = model_of([k for k in range(len(rows)) if k % CALIBRATION])
    x, y = partial.evidence([t for t, _ in held]), np.array([y for _, y in held], dtype=float)
    scale = 1 / np.maximum(np.abs(x).max(axis=0), 1e-9)
    del partial
    model = model_of(list(range(len(rows))))
    if len(set(y.tolist())) == 2:
        model.scale, model.weights = scale, _logistic(x * scale, y)
    else:
        model.weights = np.array([0.0, *[1.0] * FEATURES])
    return model


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> Ratios:
    """Learn from the rows of labels given (doc_id, toxic) and the texts of their documents."""
    known = labels.where(labels["toxic"].isNotNull() & labels["doc_id"].isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("label"))
    known = known.join(docs.select(F.col("doc_id").alias("doc_id")).distinct(), "doc_id", "left_semi")
    # 2 * per_class rows: a bound that doesn't grow with the input
    chosen = lowest_hashes(known, "label", "doc_id", per_class).select(F.col("doc_id").alias("_id"), "label")
    texts = docs.join(F.broadcast(chosen), docs["doc_id"] == chosen["_id"]).select("_id", docs["text"].cast("string").alias("text"), "label")
    rows = texts.dropDuplicates(["_id"]).toArrow()
    return fit(list(zip(rows.column("text").to_pylist(), rows.column("label").to_pylist(), strict=True)))


def score(docs: DataFrame, model: Ratios) -> DataFrame:
    """doc_id, score, predicted."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = sent.value
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                found = own.scores(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(found), pa.array((found >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))
    return shipped(rows).mapInArrow(mapped, "doc_id long, score double, predicted int")
