"""Language identification by nearest centroids (operator 9).

A text becomes a TF-IDF vector of hashed letter bigrams and trigrams (words
padded by one boundary, everything but letters is boundary), normalised to
length one. Every language has a few centroids from spherical k-means; a text
takes the language of the centroid with the largest cosine. A text whose cosine
stays below a distance threshold of that language is rejected.

Training reads at most `per_language` labelled texts of each language, whole,
chosen by a hash of the id; it sends their feature counts, not the texts, to the
driver. Prediction is one pass without a shuffle.

Defined cases: a null text or one without letters is `und` with score 0 and is
rejected; a null lang is not learned from; with nothing to learn from every text
is `und`; of equally near languages the first by name wins; repeated rows count
as often as they come; other columns are ignored.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.llm.common import lowest_hashes, remainder

UNKNOWN = "und"
#: Hash buckets of n-grams, as a power of two.
DIM_BITS = 13
#: Labelled texts of a language that training reads at most, and centroids of a language.
PER_LANGUAGE, CENTROIDS = 400, 3
#: A text is rejected below this share of the similarity that all but a hundredth of its language's training texts reach.
REJECT_SHARE = 0.5
#: Texts with fewer n-grams than this are rejected only if no n-gram is known.
EVIDENCE = 40
#: Sharpness of the score: softmax over the languages' cosines times this.
SHARPNESS = 20.0


@lru_cache(1)
def letters() -> np.ndarray:
    """Whether a code point is a letter."""
    return np.fromiter((chr(c).isalpha() for c in range(sys.maxunicode + 1)), dtype=bool, count=sys.maxunicode + 1)


def ngram_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Buckets that occur in a text, and how often; empty without letters."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), dtype="<u4")
    points = np.where(letters()[points], points, 0)
    before = np.concatenate((np.zeros(1, points.dtype), points[:-1]))
    line = points[(points != 0) | (before != 0)]
    if not len(line):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    line = np.concatenate((np.zeros(1, np.uint32), line.astype(np.uint32), np.zeros(1, np.uint32)))
    two = line[:-1] * np.uint32(0x9E3779B1) + line[1:] * np.uint32(0x85EBCA6B)
    three = two[:-1] + line[2:] * np.uint32(0xC2B2AE35) + np.uint32(0x27D4EB2F)
    mixed = np.concatenate((two, three))
    mixed ^= mixed >> np.uint32(15)
    mixed *= np.uint32(0x2C1B3C6D)
    counts = np.bincount(mixed >> np.uint32(32 - DIM_BITS), minlength=1 << DIM_BITS)
    found = np.flatnonzero(counts)
    return found, counts[found]


@dataclass
class Model:
    idf: np.ndarray
    centroids: np.ndarray
    languages: list[str]
    #: Language of each centroid, as an index into languages.
    owner: np.ndarray
    #: Least cosine of each language.
    least: np.ndarray
    starts: np.ndarray = field(init=False)

    def __post_init__(self) -> None:
        self.starts = np.searchsorted(self.owner, np.arange(len(self.languages)))

    def vector(self, found: np.ndarray, counts: np.ndarray) -> np.ndarray:
        x = (1 + np.log(counts)) * self.idf[found]
        return x / np.sqrt(x @ x)

    def predict(self, text: str | None) -> tuple[str, float, float, bool]:
        """Language, score, cosine and whether the text is rejected."""
        found, counts = ngram_counts(text or "")
        if not len(found) or not self.languages:
            return UNKNOWN, 0.0, 0.0, True
        cosines = self.centroids[:, found] @ self.vector(found, counts)
        best = np.maximum.reduceat(cosines, self.starts)
        top = int(best.argmax())
        share = np.exp(SHARPNESS * (best - best[top]))
        needed = self.least[top] if counts.sum() >= EVIDENCE else 0.0
        return self.languages[top], float(1 / share.sum()), float(best[top]), bool(best[top] <= needed)


def _k_means(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means; each further seed is the vector that is least like all seeds so far."""
    seeds = [int((x @ x.mean(axis=0)).argmax())]
    while len(seeds) < min(k, len(x)):
        seeds.append(int((x @ x[seeds].T).max(axis=1).argmin()))
    centroids = x[seeds]
    for _ in range(rounds):
        nearest = (x @ centroids.T).argmax(axis=1)
        sums = np.stack([x[nearest == c].sum(axis=0) if (nearest == c).any() else centroids[c] for c in range(len(centroids))])
        centroids = sums / np.linalg.norm(sums, axis=1, keepdims=True)
    return centroids


def fit(rows: list[tuple[str, list[int], list[int]]], centroids: int = CENTROIDS) -> Model:
    """rows: language, buckets and counts of a text each."""
    rows = sorted((r for r in rows if len(r[1])), key=lambda r: (r[0], r[1], r[2]))
    dim = 1 << DIM_BITS
    seen = np.zeros(dim)
    for _, found, _ in rows:
        seen[found] += 1
    model = Model(np.log((1 + len(rows)) / (1 + seen)) + 1, np.zeros((0, dim)), [], np.zeros(0, int), np.zeros(0))
    parts, owner, least, languages = [], [], [], sorted({r[0] for r in rows})
    for k, language in enumerate(languages):
        own = [r for r in rows if r[0] == language]
        x = np.zeros((len(own), dim), dtype=np.float32)
        for row, (_, found, counts) in zip(x, own, strict=True):
            row[found] = model.vector(np.array(found), np.array(counts))
        parts.append(_k_means(x, centroids))
        owner += [k] * len(parts[-1])
        least.append(REJECT_SHARE * float(np.quantile((x @ parts[-1].T).max(axis=1), 0.01)))
    if not parts:
        return model
    return Model(model.idf, np.concatenate(parts), languages, np.array(owner), np.array(least))


def train(docs: DataFrame, per_language: int = PER_LANGUAGE, centroids: int = CENTROIDS) -> Model:
    """Learn from all rows given: text and lang of at most per_language rows of each language."""
    labelled = docs.where(docs["lang"].isNotNull() & docs["text"].isNotNull() & docs["doc_id"].isNotNull())
    texts = lowest_hashes(labelled, "lang", "doc_id", per_language).select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [ngram_counts(x.as_py()) for x in batch.column(1)]
            arrays = [pa.array([f[k].astype(np.int32) for f in found], type=pa.list_(pa.int32())) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *arrays], names=["lang", "buckets", "counts"])

    rows = shipped(texts).mapInArrow(features, "lang string, buckets array<int>, counts array<int>").toArrow()
    return fit(list(zip(*(rows.column(k).to_pylist() for k in range(3)), strict=True)), centroids)


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred, score, cosine, rejected for each row."""

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            answers = [model.predict(x.as_py()) for x in batch.column(1)]
            kinds = (pa.string(), pa.float64(), pa.float64(), pa.bool_())
            columns = [pa.array([a[k] for a in answers], type=kind) for k, kind in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["doc_id", "lang_pred", "score", "cosine", "rejected"])

    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))
    return shipped(rows).mapInArrow(mapped, "doc_id long, lang_pred string, score double, cosine double, rejected boolean")


def held_out(docs: DataFrame) -> DataFrame:
    """The split of the contract: rows whose crc32 leaves remainder 2 are never learned from."""
    return docs.where(remainder(docs["doc_id"], 4) == 2)


def learned_from(docs: DataFrame) -> DataFrame:
    return docs.where(remainder(docs["doc_id"], 4) != 2)


def keep_identified(docs: DataFrame, model: Model) -> DataFrame:
    """The rows that are not rejected, with all their columns. Each is judged by itself, whatever its id."""
    at = docs.columns.index("text")

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array([not model.predict(x.as_py())[3] for x in batch.column(at).cast(pa.string())], type=pa.bool_()))

    return shipped(docs).mapInArrow(mapped, docs.schema)
