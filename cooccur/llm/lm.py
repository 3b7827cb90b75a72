"""Language-model scores by causal self-attention on subword ids (operator 3).

A text is the subword ids of its lower-cased words, each with the blank before
it, and one end. Every token, a word or the end, has a window of the CONTEXT
subword ids before it; windows overlap and each token is scored once, by batched
masked attention of its last id over its window, which predicts the class of the
subword that comes next. Classes have equal mass; frequent subwords have one of
their own. As the only layer's queries, keys and values depend on the subword
alone, products of queries and keys are looked up.

A word's probability is a mixture of three, each of which adds up to one over
all words: the class of its first subword by attention, and the word by its
add-one share of the class; the same class, the first subword by its share of
it and the other subwords one by one, by how often subwords go on with a word
and end one; and the add-one unigram probability. Shares and counts cover every
training text.

The weights are fitted in numpy, from random ones, on every word of all training
texts, each the goal of one window. Texts are dealt into ROUNDS shares by a hash;
a round reads those of its share from the input, and nothing is written. In it
each task makes gradient steps on the windows of its own texts, all from the
same weights, and the tasks' weights are averaged by their numbers of windows, in
two steps, so that one row reaches the driver.

Words are split, counted and looked up for many texts at once by Arrow's compiled
functions. They are counted per task, summed over tasks, tokenised once each, and handed
to blocks of documents, each of which asks for its own words. All of that goes by
buckets of words: what a task or block has to do with a bucket is one row of packed
words, so that rows are few. A block holds BLOCK_BYTES of text on average, a
bucket the words of BUCKET_BYTES, however many texts there are, and a text of any
length is scored piece by piece. The texts are shuffled once, into blocks, and
both passes over blocks read that; no vocabulary is ever broadcast, only tables
of the tokenizer's size are.

Defined cases: null and blank texts are the end token alone; with nothing to
learn from, N and V are 0 and every token has probability one under the unigram;
repeated rows are rows of their own; other columns are ignored.
"""

from __future__ import annotations

import copy
import re
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import lru_cache
from itertools import chain, groupby
from operator import itemgetter
from typing import TypeVar

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.llm.bpe import load_ranks
from cooccur.llm.common import cut, remainder, text_of

#: Bytes of text in a block on average: a worker holds a block's texts and words. Bytes of text for each bucket of words.
BLOCK_BYTES, BUCKET_BYTES = 8 << 20, 16 << 20
#: Subwords of a window; width; subwords with an embedding of their own; classes.
CONTEXT, WIDTH, OWN, CLASSES = 8, 16, 1024, 48
#: Shares of the texts, each of which is learned from in a round of its own; windows of a step, learning rate.
ROUNDS, BATCH, RATE = 8, 256, 0.015
#: Words of a line at most, words of a span of first_fit(), and lines below which they are shorter.
STRIDE, SPAN, SPANS = 512, 16, 1 << 17
#: Training words a window of a step, which are eight times as many in large tables.
STEP_WORDS = 1 << 14
#: Steps of a fit in one process, and times that it sees a window at most, on average.
STEPS, EPOCHS = 500, 2
#: Shares of the mixture: class and word, class and subwords, unigram.
MIX = (0.94, 0.02, 0.04)
#: Words that are scored together, bytes of a text that are split at once, and bytes of texts whose words are looked up at once.
TOGETHER, PIECE, GROUP = 1 << 16, 1 << 20, 1 << 22
#: Windows whose classes are worked out at once, so few that products of matrices neither leave the cache nor call on more threads.
FEW = 512
#: Words that a task collects before it hands them on, and bytes of a word beyond which its bucket comes from a checksum.
HELD, LONG = 1 << 18, 32
LN10 = float(np.log(10.0))
T = TypeVar("T")
_BLANK = re.compile(rb"[\x20\x09-\x0d]")
#: White space that words may hold, and words that are encoded at once.
_SPACE, LINE = re.compile("[\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]"), 256


def tokens(text: bytes) -> list[bytes]:
    return text.lower().split()


def parts(text: bytes) -> Iterator[tuple[bytes, bool]]:
    """A text part by part, no word of which is cut, and whether a part is the last."""
    at = 0
    while len(text) - at > PIECE and (blank := _BLANK.search(text, at + PIECE)):
        yield text[at : blank.start()], False
        at = blank.start()
    yield text[at:], True


def grouped(texts: Iterable[tuple[T, bytes]]) -> Iterator[list[tuple[T, bytes, bool]]]:
    """What comes with a text, a part of it and whether that is its last, in groups of about GROUP bytes."""
    group, size = [], 0
    for with_it, text in texts:
        for part, last in parts(text):
            group.append((with_it, part, last))
            size += len(part)
            if size >= GROUP:
                yield group
                group, size = [], 0
    if group:
        yield group


def words_of(texts: list[bytes]) -> tuple[pa.Array, np.ndarray]:
    """The tokens() of all texts, one after another, and how many each has."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(pa.array(texts, pa.binary()).view(pa.string())))  # these look at bytes only
    ends, words = lists.offsets.to_numpy(), lists.values.view(pa.binary())
    some = pc.greater(pc.binary_length(words), 0)  # there are empty ones beside blanks at either end
    before = np.concatenate(([0], np.cumsum(some.to_numpy(zero_copy_only=False))))
    return words.filter(some), np.diff(before[ends])


@lru_cache(2)
def subwords(path: str):
    """The library's encoder for a rank file and the public pattern: the same ids as operator 6, in compiled code."""
    from cooccur import _tokenizer_assets
    import tiktoken

    return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=load_ranks(path), special_tokens={})


def ids_of(words: list[bytes], path: str) -> list[list[int]]:
    """Ids of each word, encoded with the blank before it."""
    encode = subwords(path).encode_ordinary
    return [encode(" " + w.decode("utf-8", "replace")) for w in words]


@lru_cache(2)
def _starting(path: str) -> np.ndarray:
    """id -> whether its bytes begin with a blank."""
    ranks = load_ranks(path)
    found = np.zeros(max(ranks.values()) + 1, dtype=bool)
    found[[i for token, i in ranks.items() if token.startswith(b" ")]] = True
    return found


def packed_ids(words: pa.Array, path: str) -> tuple[np.ndarray, np.ndarray]:
    """The ids_of() words one after another, and how many each has.

    Encoded LINE words at a time: the pattern cuts before each blank, and a word's first id begins with it. Words that
    hold white space of other kinds, at which the pattern also cuts, are encoded by themselves.
    """
    encode, starting, ids, lengths = subwords(path).encode_ordinary, _starting(path), [], []
    cuts = pa.array([*range(0, len(words), LINE), len(words)], pa.int32())
    for k, line in enumerate(pc.binary_join(pa.ListArray.from_arrays(cuts, words), b" ") if len(words) else ()):
        part = words[k * LINE : (k + 1) * LINE]
        line = " " + line.as_py().decode("utf-8", "replace")
        found = np.array(encode(line), dtype="<i4")
        starts = np.flatnonzero(starting[found])
        if len(starts) != len(part) or not line.isascii() and _SPACE.search(line):
            known = ids_of(part.to_pylist(), path)
            lengths.append(np.fromiter(map(len, known), np.int64, len(known)))
            ids.append(np.fromiter(chain.from_iterable(known), "<i4"))
        else:
            lengths.append(np.diff(np.append(starts, len(found))))
            ids.append(found)
    return np.concatenate([np.empty(0, "<i4"), *ids]), np.concatenate([np.empty(0, np.int64), *lengths])


@dataclass
class Attention:
    """Weights, and the tables of subwords that they refer to. The last id is the end, which also begins a text."""

    place: np.ndarray  # id -> embedding
    group: np.ndarray  # id that begins a word -> class
    begins: np.ndarray  # id -> whether it begins a word
    head: np.ndarray  # id -> logarithm of its share of its class, of the ids that begin a word
    later: np.ndarray  # id -> logarithm of its share of the ids that go on with a word
    stop: np.ndarray  # id -> logarithm of the probability that a word ends with it, once it is there
    more: np.ndarray  # id -> logarithm of the probability that the word goes on
    totals: np.ndarray  # class -> add-one count of the words that begin with one of its subwords, and one for unknown ones
    embed: np.ndarray
    query: np.ndarray
    key: np.ndarray
    value: np.ndarray
    bias: np.ndarray
    out: np.ndarray
    offset: np.ndarray

    @property
    def end(self) -> int:
        return len(self.place) - 1

    def weights(self) -> list[np.ndarray]:
        return [self.embed, self.query, self.key, self.value, self.bias, self.out, self.offset]

    def packed(self) -> bytes:
        return np.concatenate([w.ravel() for w in self.weights()]).astype(np.float64).tobytes()

    def unpack(self, flat: np.ndarray) -> None:
        at = 0
        for w in self.weights():
            w[...] = flat[at : at + w.size].reshape(w.shape)
            at += w.size

    def forward(self, rows: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, ...]:
        """Class probabilities after each window, with all that gradients need. rows: embeddings; mask: places that exist."""
        x = self.embed[rows]
        q, k, v = x[:, -1] @ self.query, x @ self.key, x @ self.value
        s = np.einsum("nw,nkw->nk", q, k) / np.float32(np.sqrt(WIDTH)) + self.bias
        s = np.where(mask, s, np.float32(-1e9))
        a = np.exp(s - s.max(axis=1, keepdims=True))
        a /= a.sum(axis=1, keepdims=True)
        y = np.einsum("nk,nkw->nw", a, v) + x[:, -1]
        logits = y @ self.out + self.offset
        p = np.exp(logits - logits.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        return x, q, k, v, a, y, p

    def logs(self, line: np.ndarray, at: np.ndarray, goals: np.ndarray, chunk: int = 1024) -> np.ndarray:
        """Logarithm of the probability of each goal's class after the CONTEXT places of the line before `at`.

        The same as forward(), with what doesn't depend on the window looked up. line: embeddings, their number for a
        place that doesn't exist; goals: classes.
        """
        none = len(self.embed)
        scores = (self.embed @ self.query) @ (self.embed @ self.key).T / np.float32(np.sqrt(WIDTH))
        top = scores.max(axis=1, keepdims=True) + self.bias.max()  # so that no weight overflows, and the largest possible is one
        tall = np.concatenate((np.exp(scores - top), np.zeros((none, 1), np.float32)), axis=1).ravel()
        rooms = np.exp(self.bias)
        value = np.zeros((none + 1, WIDTH), np.float32)
        value[:none] = self.embed @ self.value
        direct = self.embed @ self.out + self.offset
        direct -= direct.max(axis=1, keepdims=True) + np.abs(value @ self.out).max()  # no logit is above zero
        slots = np.arange(-CONTEXT, 0, dtype=np.int32)
        line, at = line.astype(np.int32), at.astype(np.int32)
        found = np.empty(len(at), np.float32)
        ones = np.ones((CLASSES, 1), np.float32)
        for lo in range(0, len(at), chunk):
            rows = line.take(at[lo : lo + chunk, None] + slots)
            last = rows[:, -1]
            a = tall.take(rows + (last * np.int32(none + 1))[:, None])
            a *= rooms
            a /= np.maximum(a @ ones[:CONTEXT], np.float32(1e-30))
            logits = np.einsum("nk,nkw->nw", a, value.take(rows, axis=0)) @ self.out
            logits += direct.take(last, axis=0)
            np.exp(logits, out=logits)
            np.divide(logits[np.arange(len(logits)), goals[lo : lo + chunk]], (logits @ ones)[:, 0] + np.float32(1e-30), out=found[lo : lo + chunk])
        return np.log(found.astype(np.float64) + 1e-12)


def tables(path: str, counts: dict[int, tuple[int, int, int, int]], texts: int) -> Attention:
    """An unfitted model. counts: id -> occurrences, count and number of the words that begin with it, count of the words that end with it."""
    ranks = load_ranks(path)
    size = max(ranks.values()) + 1
    seen, first, kinds, last = np.zeros((4, size + 1))
    for i, row in counts.items():
        seen[i], first[i], kinds[i], last[i] = row
    seen[size], first[size], kinds[size], last[size] = texts, texts, texts > 0, texts
    begins = np.zeros(size + 1, dtype=bool)
    begins[[i for token, i in ranks.items() if token.startswith(b" ")]] = True
    begins[size] = True
    group, rank = np.zeros(size + 1, dtype=np.int64), np.empty(size + 1, dtype=np.int64)
    order = np.argsort(-seen, kind="stable")
    rank[order] = np.arange(size + 1)
    heads = order[begins[order]]
    mass = np.cumsum(seen[heads] + 1)
    group[heads] = np.minimum(CLASSES - 1, (mass - (seen[heads] + 1)) * CLASSES // mass[-1]).astype(np.int64)
    by_class = np.bincount(group[heads], weights=seen[heads] + 1, minlength=CLASSES)
    totals = np.bincount(group[heads], weights=(first + kinds)[heads], minlength=CLASSES) + 1
    stop = (last + 1) / (seen + 2)
    stop[size] = 1.0
    random = np.random.default_rng(42)
    normal = lambda *shape: random.normal(0, 0.1, shape).astype(np.float32)
    with np.errstate(divide="ignore"):
        more = np.log(1 - stop)
    return Attention(
        np.where(rank < OWN, rank, OWN + np.where(begins, group, CLASSES)), group, begins, np.log((seen + 1) / by_class[group]), np.log((seen + 1) / (seen + 1)[~begins].sum()), np.log(stop), more, totals,
        normal(OWN + CLASSES + 1, WIDTH), normal(WIDTH, WIDTH), normal(WIDTH, WIDTH), normal(WIDTH, WIDTH), np.zeros(CONTEXT, np.float32), normal(WIDTH, CLASSES), np.log((by_class + 1) / (by_class + 1).sum()).astype(np.float32),
    )


def softmax(x: np.ndarray) -> np.ndarray:
    """Of each column, in place."""
    x -= x.max(axis=0)
    np.exp(x, out=x)
    x /= x.sum(axis=0)
    return x


def summed_by(groups: np.ndarray, size: int, x: np.ndarray) -> np.ndarray:
    """Sums of x (windows, places, features) in each group 0..size-1 (windows, places): groups by features, which go in pairs."""
    flat, pairs, out = groups.ravel(), x.reshape(-1, x.shape[-1]).view(np.complex64), np.zeros((x.shape[-1] // 2, size), np.complex64)
    for f, total in enumerate(out):
        np.add.at(total, flat, pairs[:, f])
    return np.ascontiguousarray(out.T).view(np.float32)


class Learner:
    """Adam on the cross-entropy of the next subword's class."""

    def __init__(self, model: Attention) -> None:
        self.model, self.step, self.windows = model, 0, 0
        ends = np.cumsum([w.size for w in model.weights()])
        self.mean, self.square, self.change = np.zeros((3, ends[-1]), np.float32)  # for all weights, one after another
        mean, square, self.changes = ([x.reshape(w.shape) for x, w in zip(np.split(flat, ends[:-1]), model.weights(), strict=True)] for flat in (self.mean, self.square, self.change))
        self.moments = list(zip(mean, square, strict=True))
        self.room = [np.empty((0, CONTEXT, WIDTH), np.float32)]

    def learn(self, rows: np.ndarray, masks: np.ndarray, goals: np.ndarray, rate: float) -> None:
        """One step. rows: embeddings of the windows' places; goals: classes.

        The gradients of forward(). Products with keys and values are products of embeddings with what the keys' and
        values' weights make of the other side, so a window's embeddings are looked up once and read four times, and
        their own gradients, one small product of matrices a window, take their place.
        """
        model, root, n = self.model, np.float32(1 / np.sqrt(WIDTH)), len(rows)
        if n > len(self.room[0]):  # memory that is used again needn't be cleared by the system
            self.room = [np.empty((n, *shape), np.float32) for shape in ((CONTEXT, WIDTH), (2, WIDTH), (CONTEXT, 2))]
        # embeddings, what they are multiplied by (asked, back), and how much of that is each place's gradient
        x, sides, weights = (x[:n] for x in self.room)
        model.embed.take(rows, axis=0, out=x, mode="clip")
        ones, late = np.ones(n, np.float32), x[:, -1].copy()
        q = late @ model.query
        q *= root
        sides[:, 0] = q @ model.key.T
        a = np.ascontiguousarray(np.einsum("nw,nkw->nk", sides[:, 0], x).T)
        a += model.bias[:, None]
        np.copyto(a, np.float32(-1e9), where=~masks.T)
        a = np.ascontiguousarray(softmax(a).T)
        seen = np.einsum("nk,nkw->nw", a, x)
        y = seen @ model.value
        y += late
        dy, out, offset = np.empty_like(y), np.zeros((CLASSES, WIDTH), np.float32), np.zeros(CLASSES, np.float32)
        for lo in range(0, n, FEW):
            some = slice(lo, lo + FEW)
            d = model.out.T @ y[some].T
            d += model.offset[:, None]
            d = softmax(d)
            d[goals[some], np.arange(d.shape[1])] -= 1
            d /= np.float32(n)
            dy[some] = d.T @ model.out.T
            out += d @ y[some]
            offset += d @ ones[some]
        sides[:, 1] = dy @ model.value.T
        ds = np.einsum("nw,nkw->nk", sides[:, 1], x)
        ds -= np.einsum("nk,nk->n", a, ds)[:, None]
        ds *= a
        turned = np.einsum("nk,nkw->nw", ds, x)
        dq = turned @ model.key
        dq *= root
        grads = [None, late.T @ dq, turned.T @ q, seen.T @ dy, ones @ ds, out.T, offset]
        weights[..., 0], weights[..., 1] = ds, a
        np.matmul(weights, sides, out=x)
        x[:, -1] += dq @ model.query.T + dy
        grads[0] = summed_by(rows, len(model.embed), x)
        self.step += 1
        self.windows += n
        g = np.concatenate([g.ravel() for g in grads])
        self.mean += 0.1 * (g - self.mean)
        self.square += 0.01 * (g * g - self.square)
        np.sqrt(np.divide(self.square, 1 - 0.99**self.step, out=g), out=g)
        g += 1e-8
        np.divide(self.mean, g, out=self.change)
        self.change *= rate / (1 - 0.9**self.step)
        for w, change in zip(model.weights(), self.changes, strict=True):
            w -= change


def span_of(words: list[bytes], at: int, starts: bool, ends: bool, end: int, encode) -> list[int]:
    """Subword ids of the words from `at` on; those at the start of the text have places before them that don't exist (-1)."""
    span = b" ".join(words[at : at + SPAN]).decode("utf-8", "replace")
    line = encode(" " + span) if span else []
    if starts:
        line = [-1] * (CONTEXT - 1) + [end, *line]
    return [*line, end] if ends else line


def packed(values: np.ndarray, ends: np.ndarray) -> pa.Array:
    """Values in rows that end at `ends`, as bytes."""
    offsets = values.itemsize * np.concatenate(([0], ends))
    return pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(offsets.astype("<i4")), pa.py_buffer(np.ascontiguousarray(values))])


def unpacked(column: pa.Array, dtype: str = "<i4") -> tuple[np.ndarray, np.ndarray]:
    """Packed values (32-bit ids) of all rows, one after another, and how many each row has."""
    if not len(column):
        return np.empty(0, dtype), np.empty(0, np.int64)
    _, ends, data = column.buffers()
    ends = np.frombuffer(ends, dtype="<i4", count=column.offset + len(column) + 1)[column.offset :].astype(np.int64)
    flat = np.frombuffer(data, dtype=np.uint8, count=ends[-1])[ends[0] :].view(dtype) if ends[-1] > ends[0] else np.empty(0, dtype)
    return flat, np.diff(ends) // flat.itemsize


def packed_words(words: pa.Array, ends: np.ndarray) -> list[pa.Array]:
    """Words in rows that end at `ends`: their bytes, and how many each word has."""
    _, offsets, data = words.buffers()
    offsets = np.frombuffer(offsets, dtype="<i4")[words.offset : words.offset + len(words) + 1]
    rows = pa.py_buffer(np.ascontiguousarray(offsets[np.concatenate(([0], ends))]))
    return [pa.Array.from_buffers(pa.binary(), len(ends), [None, rows, data]), packed(np.diff(offsets), ends)]


def unpacked_words(words: pa.Array, sizes: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The packed_words() of all rows, one after another, and how many each row has."""
    lengths, n = unpacked(sizes)
    if not len(lengths):
        return pa.array([], pa.binary()), n
    _, offsets, data = words.buffers()
    ends = np.concatenate(([0], np.cumsum(lengths, dtype=np.int64))) + np.frombuffer(offsets, dtype="<i4")[words.offset]
    return pa.Array.from_buffers(pa.binary(), len(lengths), [None, pa.py_buffer(ends.astype("<i4")), data]), n


def buckets_of(words: pa.Array, buckets: int) -> np.ndarray:
    """A bucket for each word, by a hash of its bytes."""
    if not len(words):
        return np.empty(0, np.int64)
    _, offsets, data = words.buffers()
    offsets = np.frombuffer(offsets, dtype="<i4")[words.offset : words.offset + len(words) + 1]
    starts, lengths, data = offsets[:-1], np.diff(offsets), np.frombuffer(data or b"", np.uint8)
    h = np.full(len(words), 0xCBF29CE484222325, np.uint64)
    for k in range(int(min(LONG, lengths.max()))):
        some = np.flatnonzero(lengths > k)
        h[some] = (h[some] ^ data[starts[some] + k]) * np.uint64(0x100000001B3)
    for k in np.flatnonzero(lengths > LONG).tolist():
        h[k] = zlib.crc32(data[offsets[k] : offsets[k + 1]])
    h ^= h >> np.uint64(32)
    h *= np.uint64(0x9E3779B97F4A7C15)
    return (h >> np.uint64(32)).astype(np.int64) % buckets


def in_buckets(words: pa.Array, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[pa.Array]]:
    """Buckets that have words, the order that brings those of a bucket together, where each ends in it, and the words so packed."""
    x = buckets_of(words, buckets)
    order, many = np.argsort(x), np.bincount(x)
    some = np.flatnonzero(many)
    ends = np.cumsum(many[some])
    return some, order, ends, packed_words(words.take(pa.array(order)), ends)


def runs(batches: Iterator[pa.RecordBatch], *names: str) -> Iterator[tuple[tuple, pa.RecordBatch]]:
    """Neighbouring rows of a batch that have the same numbers in the named columns, after these numbers."""
    for batch in batches:
        keys = np.stack([batch.column(batch.schema.get_field_index(name)).to_numpy() for name in names])
        cuts = [*(np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1).tolist(), len(batch)]
        for lo, hi in zip([0, *cuts], cuts, strict=False):
            if hi > lo:
                yield tuple(keys[:, lo].tolist()), batch.slice(lo, hi - lo)


def picked(x: np.ndarray, flat: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids of words x one after another, and how many each has. flat, lengths: of all words."""
    own = lengths[x]
    at = np.cumsum(own) - own
    return flat[np.arange(own.sum()) + np.repeat((np.cumsum(lengths) - lengths)[x] - at, own)], own


class Windows:
    """Whole windows of spans: subword ids, -1 where there is no place, and the id that comes next, which begins a word."""

    def __init__(self, model: Attention) -> None:
        self.model, self.held, self.size = model, [], 0

    def batches(self, lines: pa.Array, least: int) -> Iterator[np.ndarray]:
        """Windows of packed lines, as add() and take() give them, as soon as there are `least` of them."""
        flat, own = unpacked(lines)
        at = np.concatenate(([0], np.cumsum(own)))
        inside = np.arange(len(flat)) - np.repeat(at[:-1], own)
        goals = np.flatnonzero((inside >= CONTEXT) & self.model.begins[flat])
        until = np.searchsorted(goals, at[1:])  # windows of the lines up to each
        done = 0
        while done < len(goals):
            k = int(np.searchsorted(until, done + least - self.size))
            new = goals[done : until[k] if k < len(until) else len(goals)]
            self.held.append(flat[new[:, None] + np.arange(-CONTEXT, 1)])
            self.size += len(new)
            done += len(new)
            if self.size >= least:
                yield self.take()

    def add(self, line: np.ndarray) -> None:
        if len(line) > CONTEXT:
            cut_ = np.lib.stride_tricks.sliding_window_view(line, CONTEXT + 1)
            cut_ = cut_[self.model.begins[cut_[:, -1]]]
            self.held.append(cut_)
            self.size += len(cut_)

    def take(self) -> np.ndarray:
        out = np.concatenate(self.held) if self.held else np.empty((0, CONTEXT + 1), np.int64)
        self.held, self.size = [], 0
        return out

    def learn(self, learner: Learner, windows: np.ndarray, rate: float) -> None:
        rows = windows[:, :-1]
        learner.learn(self.model.place[rows], rows >= 0, self.model.group[windows[:, -1]], rate)


def first_fit(model: Attention, texts: list[bytes], path: str, steps: int = STEPS) -> Attention:
    """A fit in one process: steps on random windows of the given texts. score() fits on spans of all texts instead."""
    windows, encode = Windows(model), subwords(path).encode_ordinary
    for text in texts:
        words = tokens(text)
        for at in range(0, max(1, len(words)), SPAN // 2):
            windows.add(np.array(span_of(words, at, at == 0, at + SPAN >= len(words), model.end, encode)))
    known = windows.take()
    if not len(known):
        return model
    random, learner = np.random.default_rng(7), Learner(model)
    steps = min(steps, 1 + EPOCHS * len(known) // BATCH)
    for step in range(1, steps + 1):
        windows.learn(learner, known[random.integers(0, len(known), BATCH)], RATE * min(1, 2 - 2 * step / steps))
    return model


def stride_for(words: int) -> int:
    """Words of a line; the next one goes on where it ends, so that lines are all words, whatever their length."""
    return min(STRIDE, max(SPAN // 2, words // SPANS))


def spans(rows: DataFrame, path: str, end: int, stride: int) -> DataFrame:
    """line: all training texts in lines of `stride` words (32-bit ids, packed). rows: held_out, text."""
    texts = shipped(rows.where(~F.col("held_out")).select("text"))
    return texts.mapInArrow(lambda batches: (pa.RecordBatch.from_arrays([x], names=["line"]) for x in _lines(batches, path, end, stride)), "line binary")


def _lines(batches: Iterator[pa.RecordBatch], path: str, end: int, stride: int) -> Iterator[pa.Array]:
    """Packed lines of texts, after the CONTEXT ids before each; at the start of a text all but one of these don't exist (-1)."""
    begin = np.array([-1] * (CONTEXT - 1) + [end], dtype="<i4")
    before, ending = begin, begin[-1:]
    for group in grouped((None, text.as_py()) for batch in batches for text in batch.column(0)):
        words, n = words_of([part for _, part, _ in group])
        coded = words.dictionary_encode()
        ids, own = picked(coded.indices.to_numpy(), *packed_ids(coded.dictionary, path))
        at = np.concatenate(([0], np.cumsum(own)))
        lines, lo = [], 0
        for (_, _, last), hi in zip(group, np.cumsum(n).tolist(), strict=True):
            for k in range(lo, max(hi, lo + last), stride):  # a text without words has its end
                to = min(k + stride, hi)
                line = np.concatenate((before, ids[at[k] : at[to]], ending[: last and to == hi]))
                before = line[-CONTEXT:]
                lines.append(line.tobytes())
            lo, before = hi, begin if last else before
        yield pa.array(lines, type=pa.binary())


def fitted(rows: DataFrame, path: str, model: Attention, words: int) -> Attention:
    """The model after a round over each share of the training texts (doc_id, held_out, text), at rates that fall towards the end. words: how many they have."""
    few = max(1, int(rows.rdd.getNumPartitions() ** 0.5))
    schema = "n long, weights binary"
    stride, batch = stride_for(words), min(8 * BATCH, max(BATCH, words // STEP_WORDS))
    share = F.pmod(F.xxhash64(F.lit(29), "text", "doc_id"), F.lit(ROUNDS))  # not by what deals out blocks
    for k in range(ROUNDS):
        sent = rows.sparkSession.sparkContext.broadcast(model)
        learned = _learned(sent, path, stride, batch, RATE * min(1.0, 2 - 2 * k / ROUNDS) ** 2)
        partial = shipped(rows.where(~F.col("held_out") & (share == k)).select("text")).mapInArrow(learned, schema).repartition(few).mapInArrow(_added, schema)
        for row in partial.repartition(1).mapInArrow(_added, schema).collect():
            model.unpack(np.frombuffer(bytes(row["weights"])) / row["n"])
        sent.destroy()
    return model


def _learned(sent, path: str, stride: int, batch: int, rate: float):
    """A task's part of a round: its number of windows, and the weights times that."""

    def learned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        learner = Learner(copy.deepcopy(sent.value))  # a worker may have several tasks of a round
        windows = Windows(learner.model)

        def learn(known: np.ndarray) -> None:
            places, masks, goals = learner.model.place[known[:, :-1]], known[:, :-1] >= 0, learner.model.group[known[:, -1]]
            cuts = [len(x) for x in np.array_split(goals, max(1, len(known) // batch))]
            for hi, size in zip(np.cumsum(cuts).tolist(), cuts, strict=True):
                learner.learn(places[hi - size : hi], masks[hi - size : hi], goals[hi - size : hi], rate)

        for lines in _lines(batches, path, learner.model.end, stride):
            for known in windows.batches(lines, 8 * batch):
                learn(known)
        if len(known := windows.take()):
            learn(known)
        if learner.windows:
            yield _weighted(learner.windows, np.frombuffer(learner.model.packed()) * learner.windows)

    return learned


def _added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    n, total = 0, 0.0
    for batch in batches:
        for k, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            n, total = n + k, total + np.frombuffer(blob.as_py())
    if n:
        yield _weighted(n, total)


def _weighted(n: int, weights: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([n], type=pa.int64()), pa.array([weights.tobytes()], type=pa.binary())], names=["n", "weights"])


def _prepared(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, held_out, text, block; rows that repeat an id are spread by their text. size: bytes of all texts."""
    blocks = max(1, -(-size // BLOCK_BYTES))
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), (remainder(docs["doc_id"], 7) == 2).alias("held_out"), text_of(docs).cast("binary").alias("text"))
    return rows.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int"))


def added(words: list[pa.Array], counts: list[np.ndarray]) -> tuple[pa.Array, np.ndarray]:
    """Each word once, with the sum of its counts."""
    both = pa.concat_arrays([pa.array([], pa.binary()), *words]).dictionary_encode()
    return both.dictionary, np.bincount(both.indices.to_numpy(), weights=np.concatenate([np.empty(0), *counts]), minlength=len(both.dictionary)).astype(np.int64)


def vocabulary(rows: DataFrame, path: str, buckets: int) -> DataFrame:
    """Every word of all rows, packed in rows of its bucket with its count in training rows (c), how many subword ids it has (n) and these (ids).

    total, kinds: the sum of a row's counts and its words with one. block: -1, which sorts before the blocks that ask.
    """

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, counts = pa.array([], pa.binary()), np.empty(0, np.int64)
        for group in grouped((held, text.as_py()) for batch in batches for held, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True)):
            words, n = words_of([part for _, part, _ in group])
            found, counts = added([found, words], [counts, np.repeat([not held for held, _, _ in group], n)])
            if len(found) > HELD:  # partial sums are added up later
                yield dealt(found, counts)
                found, counts = found[:0], counts[:0]
        if len(found):
            yield dealt(found, counts)

    def dealt(found: pa.Array, counts: np.ndarray) -> pa.RecordBatch:
        some, order, ends, words = in_buckets(found, buckets)
        return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), *words, packed(counts[order], ends)], names=["bucket", "words", "sizes", "c"])

    def tokenised(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (bucket,), its in groupby(runs(batches, "bucket"), key=itemgetter(0)):
            words, counts, held = [], [], 0
            for _, part in its:
                words.append(unpacked_words(part.column(1), part.column(2))[0])
                counts.append(unpacked(part.column(3), "<i8")[0])
                if sum(map(len, words[1:])) > max(HELD, 2 * held):
                    words, counts = ([x] for x in added(words, counts))
                    held = len(words[0])
            found, counts = added(words, counts)
            for k in range(0, len(found), 1 << 16):
                some, c = found[k : k + (1 << 16)], counts[k : k + (1 << 16)]
                flat, n = packed_ids(some, path)
                one = np.array([len(some)])
                arrays = [pa.array([bucket], pa.int32()), pa.array([-1], pa.int32()), *packed_words(some, one), packed(c, one), packed(n.astype("<i4"), one), packed(flat, np.array([len(flat)]))]
                yield pa.RecordBatch.from_arrays([*arrays, pa.array([int(c.sum())]), pa.array([int((c > 0).sum())])], names=["bucket", "block", "words", "sizes", "c", "n", "ids", "total", "kinds"])

    partial = shipped(rows.select("held_out", "text")).mapInArrow(counted, "bucket int, words binary, sizes binary, c binary")
    schema = "bucket int, block int, words binary, sizes binary, c binary, n binary, ids binary, total long, kinds long"
    return partial.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(tokenised, schema)


def answers_to(wanted: DataFrame, known: DataFrame) -> DataFrame:
    """block, words, sizes, c, n, ids: what a vocabulary() says of the words that blocks want, packed. wanted: bucket, block, words, sizes."""

    def answered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, its in groupby(runs(batches, "bucket"), key=itemgetter(0)):
            told, table = [], None
            for _, part in its:
                first = int(np.count_nonzero(part.column(1).to_numpy() < 0))  # rows of the vocabulary come before those that ask
                told += [_told(part[:first])] if first else []
                if first < len(part):
                    table = table or (pa.concat_arrays([t[0] for t in told]), *(np.concatenate([t[k] for t in told]) for k in (1, 2, 3)))
                    yield _answer(part[first:], *table)

    rows = known.select("bucket", "block", "words", "sizes", "c", "n", "ids").unionByName(wanted, allowMissingColumns=True)
    return rows.repartition("bucket").sortWithinPartitions("bucket", "block").mapInArrow(answered, "block int, words binary, sizes binary, c binary, n binary, ids binary")


def _told(part: pa.RecordBatch) -> tuple[pa.Array, np.ndarray, np.ndarray, np.ndarray]:
    """Words of rows of a vocabulary(), their counts, how many ids each has and the ids."""
    words, sizes, c, n, ids = part.columns[2:]
    return unpacked_words(words, sizes)[0], unpacked(c, "<i8")[0], unpacked(n)[0], unpacked(ids)[0]


def _answer(part: pa.RecordBatch, index: pa.Array, c: np.ndarray, n: np.ndarray, flat: np.ndarray) -> pa.RecordBatch:
    block, words, sizes = part.columns[1:4]
    asks, m = unpacked_words(words, sizes)
    x = pc.index_in(asks, value_set=index)
    if x.null_count:
        raise KeyError("a word that isn't in the vocabulary")
    ids, own = picked(x.to_numpy(), flat, n)
    ends = np.cumsum(m)
    figures = packed(c[x.to_numpy()], ends), packed(own, ends), packed(ids, np.concatenate(([0], np.cumsum(own)))[ends])
    return pa.RecordBatch.from_arrays([block, words, sizes, *figures], names=["block", "words", "sizes", "c", "n", "ids"])


def subword_counts(known: DataFrame) -> dict[int, tuple[int, int, int, int]]:
    """Occurrences of each id, count and number of the known words that begin with it, count of those that end with it: a row per id at most.

    known: c and ids, a word a row; or those of a vocabulary(), of which n is how many ids each word has.
    """
    many = "n" in known.columns

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((4, 0), np.int64)
        for batch in batches:
            c, (flat, n) = unpacked(batch.column(0), "<i8")[0] if many else batch.column(0).to_numpy(), unpacked(batch.column(1))
            n = unpacked(batch.column(2))[0] if many else n
            starts = np.cumsum(n) - n
            heads, lasts, size = flat[starts], flat[starts + n - 1], max(total.shape[1], int(flat.max(initial=-1)) + 1)
            total = np.pad(total, ((0, 0), (0, size - total.shape[1])))
            for k, (ids, weights) in enumerate(((flat, np.repeat(c, n)), (heads, c), (heads, c > 0), (lasts, c))):
                total[k] += np.bincount(ids, weights=weights, minlength=size).astype(np.int64)
        if len(seen := np.flatnonzero(total[0])):
            arrays = [pa.array(seen, type=pa.int32()), *(pa.array(row[seen]) for row in total)]
            yield pa.RecordBatch.from_arrays(arrays, names=["id", "n", "c", "k", "e"])

    rows = known.select("c", "ids", "n") if many else known.select("c", "ids")
    partial = shipped(rows).mapInArrow(summed, "id int, n long, c long, k long, e long")
    return {r["id"]: (r["n"], r["c"], r["k"], r["e"]) for r in partial.groupBy("id").agg(*(F.sum(x).alias(x) for x in "ncke")).collect()}


class Block:
    """Scores the texts of a block, whose words it knows: bytes, training counts and packed ids of each."""

    def __init__(self, model: Attention, words: list[bytes] | pa.Array, counts: np.ndarray, ids: list[bytes] | pa.Array, texts: int, total: int, kinds: int) -> None:
        self.model, self.index = model, words if isinstance(words, pa.Array) else pa.array(words, pa.binary())
        ids = ids if isinstance(ids, pa.Array) else pa.array(ids, pa.binary())
        flat, self.lengths = unpacked(ids)
        self.places = model.place[flat]
        self.starts = np.cumsum(self.lengths) - self.lengths
        counts = np.append(counts, texts).astype(np.float64)
        heads, lasts = flat[self.starts], flat[self.starts + self.lengths - 1]
        #: Of each word, and of the end in the last place: known or not, class, natural logarithms of unigram probability,
        #: share of the class, and share of the class by subwords.
        self.known = counts > 0
        self.group = model.group[np.append(heads, model.end)]
        self.base = np.log(counts + 1) - np.log(total + kinds + 1)
        self.whole = np.log(counts + 1) - np.log(model.totals[self.group])
        if len(ids):
            within = model.later[flat] + np.concatenate((np.zeros(1), model.more[flat[:-1]]))
            within[self.starts] = model.head[heads]
            chain = np.add.reduceat(within, self.starts) + model.stop[lasts]
        else:
            chain = np.empty(0)
        self.chain = np.append(chain, model.head[model.end])

    def subwords(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Embeddings of the subwords of words one after another, and how many each has."""
        n = self.lengths[x]
        at = np.cumsum(n) - n
        return self.places[np.arange(n.sum()) + np.repeat(self.starts[x] - at, n)], n

    def score(self, units: list[tuple[np.ndarray, np.ndarray, bool]]) -> list[tuple[int, int, float, float]]:
        """Tokens, known ones, and the two sums of natural logarithms for each unit: words, embeddings before them, whether the text ends."""
        model, end = self.model, len(self.known) - 1
        x = np.concatenate([u[0] for u in units])
        words = np.array([len(u[0]) for u in units])
        final = np.array([u[2] for u in units])
        flat, n = self.subwords(x)
        owner = np.repeat(np.arange(len(units)), words)
        size = np.bincount(owner, weights=n, minlength=len(units)).astype(np.int64)  # subwords of each unit
        shift = CONTEXT * np.arange(1, len(units) + 1)  # each unit's subwords have CONTEXT places before them
        line = np.full(len(flat) + CONTEXT * len(units), len(model.embed))
        line[np.arange(len(flat)) + np.repeat(shift, size)] = flat
        first = np.cumsum(size) - size + shift
        for (_, before, _), at in zip(units, first.tolist(), strict=True):
            line[at - len(before) : at] = before
        at = np.cumsum(n) - n + shift[owner]
        stop = (first + size)[final]
        ends = np.full(len(stop), end)
        every = np.concatenate((x, ends))
        logs = self.mixed(every, model.logs(line, np.concatenate((at, stop)), self.group[every]))
        score = np.bincount(owner, weights=logs[: len(x)], minlength=len(units))
        base = np.bincount(owner, weights=self.base[x], minlength=len(units))
        known = np.bincount(owner, weights=self.known[x], minlength=len(units)).astype(np.int64)
        score[final] += logs[len(x) :]
        base[final] += self.base[end]
        known[final] += int(self.known[end])
        return list(zip((words + final).tolist(), known.tolist(), base.tolist(), score.tolist(), strict=True))

    def mixed(self, x: np.ndarray, attended: np.ndarray) -> np.ndarray:
        """Logarithm of the mixture, from that of the class."""
        whole, chain, base = MIX
        given = whole * np.exp(self.whole[x]) + chain * np.exp(self.chain[x])
        return np.log(np.exp(attended) * given + base * np.exp(self.base[x]))

    def texts(self, texts: Iterator[bytes]) -> list[list[float]]:
        """The four figures of each text, scored in batches of about TOGETHER words; a long text is several units."""
        out: list[list[float]] = []
        units, owners, held = [], [], 0

        def settle() -> None:
            nonlocal units, owners, held
            for k, row in zip(owners, self.score(units) if units else [], strict=True):
                out[k] = [a + b for a, b in zip(out[k], row, strict=True)]
            units, owners, held = [], [], 0

        before = begin = np.array([self.model.place[self.model.end]])
        for group in grouped(enumerate(texts)):
            words, n = words_of([part for _, part, _ in group])
            places = pc.index_in(words, value_set=self.index)
            if places.null_count:
                raise KeyError("a word that the block wasn't told")
            for (k, _, last), x in zip(group, np.split(places.to_numpy().astype(np.int64), np.cumsum(n)[:-1]), strict=True):
                if k == len(out):
                    out.append([0, 0, 0.0, 0.0])
                units.append((x, before, last))
                owners.append(k)
                held += len(x) + 1
                before = begin if last else np.concatenate((before, self.subwords(x[-CONTEXT:])[0]))[-CONTEXT:]
                if held >= TOGETHER:
                    settle()
        settle()
        return out


def score(docs: DataFrame, path: str, sample: int | None = None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score. sample: no longer used, the fit is on all training texts."""
    learned = remainder(docs["doc_id"], 7) != 2
    size, texts = docs.agg(F.coalesce(F.sum(F.octet_length(text_of(docs))), F.lit(0)), F.count(F.when(learned, 1))).first()
    rows = _prepared(docs, size)
    buckets = max(1, -(-size // BUCKET_BYTES))
    known = cut(vocabulary(rows, path, buckets))
    total, kinds = known.agg(*(F.coalesce(F.sum(x), F.lit(0)) for x in ("total", "kinds"))).first()
    total, kinds = total + texts, kinds + (texts > 0)
    model = tables(path, subword_counts(known), texts)
    model = fitted(rows, path, model, total)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    dealt = shipped(rows).repartition("block")

    def asked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def texts_of() -> Iterator[tuple[int, bytes]]:
            for batch in batches:
                at = batch.schema.get_field_index("block"), batch.schema.get_field_index("text")
                yield from ((block, text.as_py()) for block, text in zip(batch.column(at[0]).to_pylist(), batch.column(at[1]), strict=True))

        for block, its in groupby(texts_of(), key=itemgetter(0)):
            found = pa.array([], pa.binary())
            for group in grouped(its):
                found = pa.concat_arrays([found, words_of([part for _, part, _ in group])[0]]).unique()
                if len(found) > HELD:  # a word that a block asks for twice has two equal answers
                    yield wanted_of(block, found)
                    found = found[:0]
            if len(found):
                yield wanted_of(block, found)

    def wanted_of(block: int, found: pa.Array) -> pa.RecordBatch:
        some, _, _, words = in_buckets(found, buckets)
        return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(np.full(len(some), block, np.int32)), *words], names=["bucket", "block", "words", "sizes"])

    # all columns go in, so that this pass and the next read the same shuffled texts
    wanted = dealt.sortWithinPartitions("block").mapInArrow(asked, "bucket int, block int, words binary, sizes binary")
    answers = answers_to(wanted, known)

    def scored(left: pa.Table, right: pa.Table) -> pa.Table:
        words, sizes, counts, n, ids = (whole(right.column(name)) for name in ("words", "sizes", "c", "n", "ids"))
        own = packed(unpacked(ids)[0], np.cumsum(unpacked(n)[0]))
        block = Block(sent.value, unpacked_words(words, sizes)[0], unpacked(counts, "<i8")[0], own, texts, total, kinds)
        rows = block.texts(t.as_py() for t in left.column("text"))
        figures = (pa.array([r[0] for r in rows], type=pa.int64()), pa.array([r[1] for r in rows], type=pa.int64()), *(pa.array([r[k] / LN10 for r in rows], type=pa.float64()) for k in (2, 3)))
        return pa.Table.from_arrays([left.column("doc_id"), left.column("held_out"), *figures], names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"])

    joined = dealt.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(scored, "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double")
    return joined.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), "base_score", "score")


def whole(column: pa.ChunkedArray) -> pa.Array:
    return pa.concat_arrays([x.cast(pa.binary()) for x in column.chunks]) if column.num_chunks else pa.array([], pa.binary())
