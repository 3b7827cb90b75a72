"""Byte-level BPE encoding and decoding (operator 6).

Pre-tokenisation uses no regular expression. Every code point gets a class from
an array; white space and apostrophes are told apart further by what follows
them. Each class is a transition function on a few states, and because such
functions compose associatively, the states before all characters come from a
blocked scan over the finite set of composed functions. A table of (state,
class) tells where a token starts. The slices go through cached pair merging.

The pieces are those of the public pattern of the rank files: contractions
(lower case), letters, numbers and others with at most one space before them,
and white space that leaves its last character to the next piece.

Defined cases: a null text is empty and has no ids; any text decodes to its own
bytes; long pieces are merged with a heap, so no text is cut; repeated rows and
extra columns make no difference.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import struct
import sys
import unicodedata
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.llm.common import text_of

#: Code points that are scanned together, entries of the cache and characters of a cached piece at most.
CHUNK, CACHE, CACHED_LENGTH = 1 << 18, 1 << 18, 64

LETTER, NUMBER, OTHER, SHORT, LONG, BLANK, SPACE_LAST, BLANK_LAST = range(8)
FRESH, AFTER_SPACE, IN_LETTERS, IN_NUMBERS, IN_OTHERS, IN_BLANKS, ONE_LEFT, TWO_LEFT = range(8)
#: Code points with the property White_Space (fixed values).
WHITE = [0x9, 0xA, 0xB, 0xC, 0xD, 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]


@lru_cache(1)
def point_classes() -> np.ndarray:
    """LETTER, NUMBER, OTHER or BLANK of every code point."""
    major = {"L": LETTER, "N": NUMBER}
    table = np.fromiter((major.get(unicodedata.category(chr(c))[0], OTHER) for c in range(sys.maxunicode + 1)), dtype=np.uint8, count=sys.maxunicode + 1)
    table[WHITE] = BLANK
    return table


def _step(state: int, kind: int) -> tuple[int, bool]:
    """State after a character, and whether a token starts with it."""
    if kind == BLANK:
        return IN_BLANKS, state != IN_BLANKS
    if kind in (SPACE_LAST, BLANK_LAST):
        return (AFTER_SPACE if kind == SPACE_LAST else FRESH), True
    if kind == LETTER and state in (ONE_LEFT, TWO_LEFT):
        return (FRESH if state == ONE_LEFT else ONE_LEFT), False
    if kind in (SHORT, LONG) and state in (FRESH, IN_LETTERS, IN_NUMBERS):
        return (ONE_LEFT if kind == SHORT else TWO_LEFT), True
    run = {LETTER: IN_LETTERS, NUMBER: IN_NUMBERS}.get(kind, IN_OTHERS)
    return run, state not in (run, AFTER_SPACE)


@lru_cache(1)
def machine() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Element of each class (and, 8 further on, of each class that begins a text), composition, images, token starts."""
    steps = [tuple(_step(s, k)[0] for s in range(8)) for k in range(8)]
    steps += [(f[FRESH],) * 8 for f in steps]
    elements = {tuple(range(8)): 0}
    for f in steps:
        elements.setdefault(f, len(elements))
    grown = True
    while grown:
        grown = False
        for f in list(elements):
            for g in steps:
                if (h := tuple(g[s] for s in f)) not in elements:
                    elements[h], grown = len(elements), True
    kind = np.uint8 if len(elements) <= 256 else np.uint16
    known = list(elements)
    compose = np.array([[elements[tuple(g[s] for s in f)] for g in known] for f in known], dtype=kind)
    starts = np.array([[_step(s, k)[1] for k in range(8)] for s in range(8)])
    return np.array([elements[f] for f in steps], dtype=kind), compose, np.array(known, dtype=np.uint8), starts


def scan(functions: np.ndarray, compose: np.ndarray, block: int = 128) -> np.ndarray:
    """Inclusive prefix compositions; blocks run side by side and their totals are scanned in turn."""
    n = len(functions)
    if n <= block:
        out = functions.copy()
        for k in range(1, n):
            out[k] = compose[out[k - 1], out[k]]
        return out
    rows = -(-n // block)
    padded = np.zeros(rows * block, dtype=functions.dtype)
    padded[:n] = functions
    side = np.ascontiguousarray(padded.reshape(rows, block).T)
    for k in range(1, block):
        side[k] = compose[side[k - 1], side[k]]
    totals = scan(side[-1], compose, block)
    side[:, 1:] = compose[totals[:-1], side[:, 1:]]
    return side.T.reshape(-1)[:n]


def token_starts(texts: list[str]) -> list[np.ndarray]:
    """Where the pieces of each text start, in code points."""
    lengths = np.array([len(t) for t in texts], dtype=np.int64)
    points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), dtype="<u4")
    if not len(points):
        return [np.empty(0, np.int64) for _ in texts]
    kinds = point_classes()[points]
    ends = np.cumsum(lengths)
    firsts = (ends - lengths)[lengths > 0]
    final = np.zeros(len(points), dtype=bool)
    final[ends[lengths > 0] - 1] = True
    blank = kinds == BLANK
    last = blank & ~final
    last[:-1] &= ~blank[1:]
    kinds[last] = np.where(points[last] == 0x20, SPACE_LAST, BLANK_LAST)
    at = np.flatnonzero((points == 0x27) & ~final)
    after = points[at + 1]
    kinds[at[np.isin(after, [ord(c) for c in "stmd"])]] = SHORT
    two = at[~final[at + 1]]
    pair = [(ord(a), ord(b)) for a, b in ("re", "ve", "ll")]
    kinds[two[np.logical_or.reduce([(points[two + 1] == a) & (points[two + 2] == b) for a, b in pair])]] = LONG
    generators, compose, images, starts = machine()
    begins = np.zeros(len(points), dtype=np.uint8)
    begins[firsts] = 8
    states = images[scan(generators[kinds + begins], compose), FRESH]
    before = np.concatenate((np.zeros(1, np.uint8), states[:-1]))
    before[firsts] = FRESH
    found = np.flatnonzero(starts[before, kinds])
    cuts = np.searchsorted(found, np.concatenate(([0], ends)))
    return [found[a:b] - (e - n) for a, b, e, n in zip(cuts, cuts[1:], ends, lengths, strict=False)]


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as file:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, file)}


def merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Join the neighbours of the lowest rank, leftmost first, until none can be joined."""
    if (whole := ranks.get(piece)) is not None:
        return [whole]
    n = len(piece)
    ends, nexts, prevs = list(range(1, n + 1)), list(range(1, n + 1)), list(range(-1, n - 1))
    heap = [(rank, i, i + 2) for i in range(n - 1) if (rank := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    alive = [True] * n
    while heap:
        _, i, end = heapq.heappop(heap)
        if not alive[i] or (j := nexts[i]) >= n or ends[j] != end:
            continue
        alive[j] = False
        ends[i], nexts[i] = end, nexts[j]
        if nexts[i] < n:
            prevs[nexts[i]] = i
            if (rank := ranks.get(piece[i : ends[nexts[i]]])) is not None:
                heapq.heappush(heap, (rank, i, ends[nexts[i]]))
        if (p := prevs[i]) >= 0 and (rank := ranks.get(piece[p:end])) is not None:
            heapq.heappush(heap, (rank, p, end))
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : ends[i]]])
        i = nexts[i]
    return out


class Pieces(dict):
    """piece -> its ids as bytes of 32-bit numbers, which take a third of a list's memory; pieces that are not there are merged."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        super().__init__()
        self.ranks, self.older = ranks, {}

    def __missing__(self, piece: str) -> bytes:
        if (found := self.older.pop(piece, None)) is None:
            ids = merge(piece.encode("utf-8", "surrogatepass"), self.ranks)
            found = struct.pack(f"={len(ids)}i", *ids)
        if len(piece) <= CACHED_LENGTH:
            if len(self) >= CACHE // 2:  # what is in use comes back from the older half
                self.older = dict(self)
                self.clear()
            self[piece] = found
        return found


class Codec:
    def __init__(self, path: str) -> None:
        self.pieces = Pieces(load_ranks(path))
        self.tokens = {i: token for token, i in self.pieces.ranks.items()}
        self.decimals = {i: str(i) for i in self.tokens}

    def packed(self, texts: Iterable[str]) -> Iterator[tuple[np.ndarray, list[bytes]]]:
        """For each text, where its pieces start and their ids as bytes; only texts that are scanned together are held."""
        held, size = [], 0
        for text in chain(texts, [None]):
            if held and (text is None or size + len(text) > CHUNK):
                for own, starts in zip(held, token_starts(held), strict=True):
                    cuts = [*starts.tolist(), len(own)]
                    yield starts, [self.pieces[own[a:b]] for a, b in zip(cuts, cuts[1:], strict=False)]
                held, size = [], 0
            if text is not None:
                held.append(text)
                size += len(text)

    def encode(self, texts: Iterable[str]) -> Iterator[tuple[np.ndarray, list[tuple[list[int], str]]]]:
        """For each text, where its pieces start and their ids, also in decimal."""
        for starts, pieces in self.packed(texts):
            lists = [np.frombuffer(p, np.int32).tolist() for p in pieces]
            yield starts, [(ids, self.written(ids)) for ids in lists]

    def written(self, ids: list[int]) -> str:
        return " ".join(map(self.decimals.__getitem__, ids))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


@lru_cache(2)
def codec(path: str) -> Codec:
    return Codec(path)


def _texts(batch: pa.RecordBatch) -> Iterator[str]:
    return (x.as_buffer().to_pybytes().decode("utf-8", "replace") for x in batch.column(1))


def _input(docs: DataFrame) -> DataFrame:
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).cast("binary").alias("text"))


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids, piece_starts (code points), piece_ids (ids of each piece, as a count): offsets to decode any part."""

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path)
        ints = pa.list_(pa.int32())
        for batch in batches:
            ids, starts, counts = [], [], []
            for at, pieces in own.packed(_texts(batch)):
                ids.append(np.frombuffer(b"".join(pieces), np.int32))
                starts.append(at.astype(np.int32))
                counts.append([len(p) // 4 for p in pieces])
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, type=ints) for x in (ids, starts, counts))], names=["doc_id", "ids", "piece_starts", "piece_ids"])

    return shipped(_input(docs)).mapInArrow(mapped, "doc_id long, ids array<int>, piece_starts array<int>, piece_ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, bytes from doc_id, ids."""

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([own.decode(x or []) for x in batch.column(1).to_pylist()], type=pa.binary())], names=["doc_id", "bytes"])

    return shipped(encoded.select("doc_id", "ids")).mapInArrow(mapped, "doc_id long, bytes binary")


def round_trip(docs: DataFrame, path: str, keep_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (and ids): each text is encoded and its ids are decoded, in one pass."""
    listed = ", ids array<int>" if keep_ids else ""

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path)
        for batch in batches:
            counts, coded, decoded, kept = [], [], [], []
            for _, pieces in own.packed(_texts(batch)):
                array = np.frombuffer(b"".join(pieces), np.int32)
                ids = array.tolist()
                counts.append(len(ids))
                coded.append(hashlib.sha256(own.written(ids).encode()).hexdigest())
                decoded.append(hashlib.sha256(own.decode(ids)).hexdigest())
                if keep_ids:
                    kept.append(array)
            columns = {"doc_id": batch.column(0), "n_tokens": pa.array(counts, pa.int64()), "ids_sha256": pa.array(coded, pa.string()), "decoded_sha256": pa.array(decoded, pa.string())}
            if keep_ids:
                columns["ids"] = pa.array(kept, type=pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    return shipped(_input(docs)).mapInArrow(mapped, f"doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string{listed}")
