"""Exact deduplication by Grace hash partitioning (operator 10).

Texts are equal when they are identical after deleting every ASCII blank. Each
task first folds its own rows (a partial pass), so a text with any number of
copies is shuffled at most once per task; the distinct texts are then dealt by
their 64-bit hash and folded once more. Both passes use the same structure: an
open-addressing table that compares complete contents; when its contents exceed
the memory budget, it is emptied into spill files by four further bits of the
hash, and each file is folded by itself in the same way. Spill files live in
the task's own temporary folder and go with it; a lost task starts over.

Defined cases: a null or blank text is the empty text, and all such rows are
copies of one another; of equal texts the one with most code points stays, then
the smallest id (a null id is the last); an empty table gives no rows; other
columns are ignored. Rows that repeat both id and text are one row told twice
and get the same answer.
"""

from __future__ import annotations

import os
import struct
import tempfile
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.llm.common import one_row_each, text_of, without_blanks

#: Bytes of content that a table may hold before it spills.
TABLE_BYTES = 64 << 20
#: Bits of the hash that each level of partitioning uses, and the hash's length.
LEVEL_BITS, HASH_BITS = 4, 64

_HEAD = "<Qqq?qI"
_SCHEMA = "h long, digest binary, content binary, n_chars long, doc_id long, copies long"
_ARROW = pa.schema([("h", pa.int64()), ("digest", pa.binary()), ("content", pa.binary()), ("n_chars", pa.int64()), ("doc_id", pa.int64()), ("copies", pa.int64())])

#: A record: hash, digest, content, code points of the original text, id or None, number of copies.
Record = tuple[int, bytes, bytes, int, int | None, int]


def _stays(n_chars: int, doc_id: int | None, other_chars: int, other_id: int | None) -> bool:
    """Whether the first row stays before the second."""
    if n_chars != other_chars:
        return n_chars > other_chars
    return doc_id is not None and (other_id is None or doc_id < other_id)


class ContentTable:
    """Open addressing with linear probing; equal means equal in complete content."""

    def __init__(self) -> None:
        self.slots = np.full(1024, -1, dtype=np.int64)
        self.rows: list[list] = []
        self.bytes = 0

    def _grow(self) -> None:
        size = 2 * len(self.slots)
        self.slots = np.full(size, -1, dtype=np.int64)
        for k, row in enumerate(self.rows):
            at = row[0] & (size - 1)
            while self.slots[at] >= 0:
                at = (at + 1) & (size - 1)
            self.slots[at] = k

    def add(self, record: Record) -> None:
        h, _, content, n_chars, doc_id, copies = record
        mask = len(self.slots) - 1
        at = h & mask
        while (k := self.slots[at]) >= 0:
            row = self.rows[k]
            if row[0] == h and row[2] == content:
                row[5] += copies
                if _stays(n_chars, doc_id, row[3], row[4]):
                    row[3], row[4] = n_chars, doc_id
                return
            at = (at + 1) & mask
        self.slots[at] = len(self.rows)
        self.rows.append(list(record))
        self.bytes += len(content) + 200
        if 2 * len(self.rows) > len(self.slots):
            self._grow()


def _write(file, record: Record) -> None:
    h, digest, content, n_chars, doc_id, copies = record
    file.write(struct.pack(_HEAD, h, n_chars, copies, doc_id is None, doc_id or 0, len(content)) + digest + content)


def _read(path: str) -> Iterator[Record]:
    with open(path, "rb") as file:
        while head := file.read(struct.calcsize(_HEAD)):
            h, n_chars, copies, no_id, doc_id, length = struct.unpack(_HEAD, head)
            digest = file.read(32)
            yield h, digest, file.read(length), n_chars, None if no_id else doc_id, copies


def fold(records: Iterable[Record], budget: int = TABLE_BYTES, level: int = 0) -> Iterator[Record]:
    """One record for each distinct content, whatever the memory budget."""
    records, table, last = iter(records), ContentTable(), (level + 1) * LEVEL_BITS > HASH_BITS
    for record in records:
        table.add(record)
        if table.bytes > budget and len(table.rows) > 1 and not last:
            break
    else:
        yield from map(tuple, table.rows)
        return
    with tempfile.TemporaryDirectory(prefix="grace-") as folder:
        paths = [os.path.join(folder, str(k)) for k in range(1 << LEVEL_BITS)]
        files = [open(p, "wb") for p in paths]  # noqa: SIM115
        shift, mask = HASH_BITS - (level + 1) * LEVEL_BITS, (1 << LEVEL_BITS) - 1
        try:
            for part in (table.rows, records):
                for record in part:
                    _write(files[record[0] >> shift & mask], record)
        finally:
            for file in files:
                file.close()
        del table
        for path in paths:
            yield from fold(_read(path), budget, level + 1)
            os.remove(path)


def _records(batches: Iterable[pa.RecordBatch]) -> Iterator[Record]:
    for batch in batches:
        columns = [batch.column(name) for name in ("h", "digest", "content", "n_chars", "doc_id", "copies")]
        h = columns[0].to_numpy(zero_copy_only=False).view(np.uint64).tolist()
        yield from zip(h, columns[1].to_pylist(), (x.as_py() for x in columns[2]), *(c.to_pylist() for c in columns[3:]), strict=True)


def _batches(records: Iterable[Record], content: bool, rows: int = 4096, most: int = 16 << 20) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for record in records:
        held.append(record if content else (*record[:2], b"", *record[3:]))
        size += len(held[-1][2])
        if len(held) >= rows or size >= most:
            yield _batch(held)
            held, size = [], 0
    if held:
        yield _batch(held)


def _batch(held: list[Record]) -> pa.RecordBatch:
    h, *rest = zip(*held, strict=True)
    columns = [pa.array(np.array(h, dtype=np.uint64).view(np.int64))]
    return pa.RecordBatch.from_arrays([*columns, *(pa.array(c, type=f.type) for c, f in zip(rest, list(_ARROW)[1:], strict=True))], schema=_ARROW)


def classes(docs: DataFrame, budget: int = TABLE_BYTES) -> DataFrame:
    """One row per distinct text: digest, keep_id, group_size."""
    content = without_blanks(text_of(docs))
    rows = docs.select(
        F.xxhash64(content).alias("h"), F.unhex(F.sha2(content.cast("binary"), 256)).alias("digest"), content.cast("binary").alias("content"),
        F.length(text_of(docs)).cast("long").alias("n_chars"), docs["doc_id"].cast("long").alias("doc_id"), F.lit(1).cast("long").alias("copies"),
    )

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _batches(fold(_records(batches), budget), content=True)

    def final(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _batches(fold(_records(batches), budget), content=False)

    met = shipped(rows).mapInArrow(partial, _SCHEMA).repartition(F.col("h")).mapInArrow(final, _SCHEMA)
    return met.select("digest", F.col("doc_id").alias("keep_id"), F.col("copies").alias("group_size"))


def exact_duplicates(docs: DataFrame, budget: int = TABLE_BYTES) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    The digest only labels the classes that complete comparison has found. The
    join that hands the answers back has one small row on one side per text, so
    adaptive execution can split a text with very many copies on the other.
    """
    found = classes(docs, budget)
    members = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.unhex(F.sha2(without_blanks(text_of(docs)).cast("binary"), 256)).alias("digest"))
    joined = members.join(found, "digest", "left")
    return joined.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def drop_exact_duplicates(docs: DataFrame, budget: int = TABLE_BYTES) -> DataFrame:
    """The documents that stay, one row for each text, with all their columns."""
    digest = F.unhex(F.sha2(without_blanks(text_of(docs)).cast("binary"), 256))
    return one_row_each(docs, digest, classes(docs, budget).select(F.col("keep_id").alias("_id"), F.col("digest").alias("_digest")))
