"""Near-duplicates by SimHash and a binary trie self-join (operator 5).

A fingerprint has 64 bits, each the majority of that bit over the XXH64 values
of the text's word shingles. Two fingerprints are linked when at most `budget`
bits differ. Distinct fingerprints only are compared.

The trie is dealt over the cluster by the pigeonhole principle: with m blocks
of bits, two linked fingerprints agree in at least m - budget blocks, so every
choice of m - budget blocks is a key and each link meets under one of them. m
grows with the number of fingerprints, so a key holds few of them. Within a key
a binary trie over the sorted fingerprints is joined with itself: node pairs
descend together, differing bits are added up and pairs beyond the budget are
pruned. A key with very many fingerprints is cut into chunks, and each pair of
chunks is a task of its own. Only a spanning forest of each task's links leaves
it, so copies and near-copies never become all pairs. Connected components then
come from alternating star contractions, checkpointed in the shared folder.

Defined cases: null and blank texts have fingerprint zero and are linked like
any other; texts shorter than a shingle are one shingle; repeated rows, ties and
an empty table need no special treatment; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.llm.common import cut, text_of

SEED = 42
#: Bits that may differ.
BUDGET = 4
#: Fingerprints of a key beyond which it is cut into chunks.
CHUNK = 1 << 14
#: Node pairs that are held at once.
FRONTIER = 1 << 21
#: Links of a task in a round of components, as far as that leaves so many tasks at least.
DEALT, TASKS = 1 << 16, 8


def shingle_hashes(text: bytes, width: int) -> np.ndarray:
    """XXH64 of the shingles of a text; A-Z are lower-cased and words are joined by one space."""
    words = text.lower().split()
    if not words:
        return np.empty(0, dtype=np.uint64)
    line = b" ".join(words)
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    starts = np.concatenate(([0], np.cumsum(lengths + 1)[:-1]))
    last = max(1, len(words) - width + 1)
    ends = (starts + lengths)[min(width, len(words)) - 1 :]
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(line[s:e], SEED) for s, e in zip(starts[:last].tolist(), ends.tolist(), strict=True)), dtype=np.uint64, count=last)


def fingerprint(hashes: np.ndarray) -> int:
    """Bit b is set if it is in over half of the hashes."""
    if not len(hashes):
        return 0
    counts = np.zeros(64, dtype=np.int64)
    for k in range(0, len(hashes), 1 << 16):
        block = np.ascontiguousarray(hashes[k : k + (1 << 16)], dtype="<u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(block, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int = 4) -> DataFrame:
    """doc_id, fp (the 64 bits as a long)."""

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = np.array([fingerprint(shingle_hashes(x.as_buffer().to_pybytes(), width)) for x in batch.column(1)], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(values.view(np.int64))], names=["doc_id", "fp"])

    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).cast("binary").alias("text"))
    return shipped(rows).mapInArrow(mapped, "doc_id long, fp long")


def roots_of(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest member of each of 0..n-1's component under the links (i, j)."""
    label = np.arange(n)
    while len(i):
        a, b = label[i], label[j]
        if not (differ := a != b).any():
            break
        i, j, a, b = i[differ], j[differ], a[differ], b[differ]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(again := label[label], label):
            label = again
    return label


def trie_self_join(fps: np.ndarray, pairs: list[tuple[int, int, int, int]], budget: int = BUDGET, frontier: int = FRONTIER) -> np.ndarray:
    """Component roots of fps (uint64, or rows of several for longer fingerprints; ascending within each node given).

    pairs: trie roots to join, as ranges (lo, hi, lo, hi); equal ranges join a trie with itself.
    """
    n = len(fps)
    fps = fps.reshape(n, -1)
    bits = 64 * fps.shape[1]
    label, links_i, links_j, held = np.arange(n), [], [], 0
    ones: dict[int, np.ndarray] = {}

    def settle() -> None:
        nonlocal label, held
        if links_i:
            i, j = np.concatenate(links_i), np.concatenate(links_j)
            label = roots_of(n, np.concatenate((i, np.arange(n))), np.concatenate((j, label)))
            links_i.clear(), links_j.clear()
            held = 0

    # in order, many near-copies are neighbours: linked first, ranges of one component needn't be joined
    k = np.flatnonzero(np.bitwise_count(fps[1:] ^ fps[:-1]).sum(axis=1) <= budget)
    label = roots_of(n, k, k + 1)
    changes = np.concatenate(([0], np.cumsum(label[1:] != label[:-1])))
    kinds = np.concatenate(([0], np.cumsum((fps[1:] != fps[:-1]).any(axis=1))))  # a range of equal fingerprints is like one
    start = np.array(pairs, dtype=np.int64).reshape(-1, 4)
    stack = [(0, *start.T, np.zeros(len(start), dtype=np.int16))]
    while stack:
        depth, a0, a1, b0, b1, err = stack.pop()
        single = (kinds[a1 - 1] == kinds[a0]) & (kinds[b1 - 1] == kinds[b0])
        if single.any():
            i, j = a0[single], b0[single]
            near = np.bitwise_count(fps[i] ^ fps[j]).sum(axis=1) <= budget
            near &= label[i] != label[j]
            links_i.append(i[near]), links_j.append(j[near])
            held += int(near.sum())
            if held > frontier:
                settle()
            a0, a1, b0, b1, err = (x[~single] for x in (a0, a1, b0, b1, err))
        if not len(a0) or depth == bits:
            continue
        if len(a0) > frontier:
            half = len(a0) // 2
            stack += [(depth, *(x[half:] for x in (a0, a1, b0, b1, err))), (depth, *(x[:half] for x in (a0, a1, b0, b1, err)))]
            continue
        if depth not in ones:
            bit = (fps[:, depth // 64] >> np.uint64(63 - depth % 64)) & np.uint64(1)
            ones[depth] = np.concatenate(([0], np.cumsum(bit.astype(np.int32))))
        before = ones[depth]
        am, bm = a1 - (before[a1] - before[a0]), b1 - (before[b1] - before[b0])
        itself = (a0 == b0) & (a1 == b1)
        cross = ~itself
        parts = [
            (a0, am, b0, bm, err), (am, a1, bm, b1, err), (a0, am, bm, b1, err + 1),
            (am[cross], a1[cross], b0[cross], bm[cross], err[cross] + 1),
        ]
        a0, a1, b0, b1, err = (np.concatenate(x) for x in zip(*parts, strict=True))
        some = (a1 > a0) & (b1 > b0) & (err <= budget)
        a0, a1, b0, b1, err = (x[some] for x in (a0, a1, b0, b1, err))
        keep = ((a0 != b0) | (kinds[a1 - 1] != kinds[a0])) & ((changes[a1 - 1] != changes[a0]) | (changes[b1 - 1] != changes[b0]) | (label[a0] != label[b0]))
        stack.append((depth + 1, *(x[keep] for x in (a0, a1, b0, b1, err))))
    settle()
    return label


def blocks_for(count: int, budget: int = BUDGET) -> int:
    """Number of blocks so that a key is about ten bits short of telling the fingerprints apart, at most."""
    wanted = math.log2(max(count, 2)) - 10
    return next((m for m in range(budget + 1, 2 * budget + 8) if 64 * (m - budget) / m >= wanted), 2 * budget + 8)


def _masks(m: int, budget: int) -> list[int]:
    edges = [64 * k // m for k in range(m + 1)]
    blocks = [((1 << (hi - lo)) - 1) << lo for lo, hi in zip(edges, edges[1:], strict=False)]
    return [sum(c) for c in combinations(blocks, m - budget)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(nodes: DataFrame, count: int, budget: int = BUDGET, chunk: int = CHUNK) -> DataFrame:
    """Spanning links (a, b), a > b, between the nodes of distinct fingerprints. nodes: fp, node."""
    masks = _masks(blocks_for(count, budget), budget)
    keyed = nodes.select("fp", "node", F.explode(F.array(*(F.struct(F.lit(k).alias("mask"), F.col("fp").bitwiseAND(F.lit(_signed(m)).cast("long")).alias("key")) for k, m in enumerate(masks)))).alias("x")).select("fp", "node", "x.mask", "x.key")
    # keys that are too large for one task; there are at most len(masks) * count / chunk of them
    large = keyed.groupBy("mask", "key").agg(F.count("*").alias("size")).where(F.col("size") > chunk).withColumn("chunks", F.ceil(F.col("size") / chunk).cast("int"))
    dealt = keyed.join(large, ["mask", "key"], "left").withColumn("chunks", F.coalesce("chunks", F.lit(1)))
    mine = F.pmod(F.xxhash64("fp"), F.col("chunks")).cast("int")
    tasks = F.transform(F.sequence(F.lit(0), F.col("chunks") - 1), lambda other: F.struct(F.least(F.col("mine"), other).alias("lo"), F.greatest(F.col("mine"), other).alias("hi")))
    dealt = dealt.withColumn("mine", mine).withColumn("t", F.explode(tasks)).select("mask", "key", "t.lo", "t.hi", "mine", "fp", "node")

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches):
            yield join_groups(table, budget)

    by = ["mask", "key", "lo", "hi"]
    # descending order of sign-flipped values is the order of unsigned ones: sort by the flipped long
    flipped = F.col("fp").bitwiseXOR(F.lit(-(1 << 63)).cast("long"))
    ordered = dealt.repartition(*by).sortWithinPartitions(*by, "mine", flipped)
    return shipped(ordered).mapInArrow(joined, "a long, b long")


def whole_groups(batches: Iterator[pa.RecordBatch], rows: int = 1 << 17) -> Iterator[dict[str, np.ndarray]]:
    """Tables of complete groups; a group is never split between two of them."""
    held: list[dict[str, np.ndarray]] = []
    for batch in batches:
        part = {name: batch.column(name).to_numpy(zero_copy_only=False) for name in batch.schema.names}
        if not len(part["fp"]):
            continue
        held.append(part)
        if sum(len(p["fp"]) for p in held) >= rows:
            table = {name: np.concatenate([p[name] for p in held]) for name in part}
            new = np.flatnonzero(_starts(table))
            if (last := new[-1]) > 0:
                yield {name: x[:last] for name, x in table.items()}
            held = [{name: x[last:] for name, x in table.items()}]
    if held:
        yield {name: np.concatenate([p[name] for p in held]) for name in held[0]}


def _starts(table: dict[str, np.ndarray]) -> np.ndarray:
    new = np.ones(len(table["fp"]), dtype=bool)
    new[1:] = False
    for name in ("mask", "key", "lo", "hi"):
        new[1:] |= table[name][1:] != table[name][:-1]
    return new


def join_groups(table: dict[str, np.ndarray], budget: int, frontier: int = FRONTIER, join=trie_self_join) -> pa.RecordBatch:
    """Links of each node of the groups to its component's smallest. fp, fp1 and so on: words of the fingerprints."""
    fps = np.stack([x.view(np.uint64) for name, x in table.items() if name.startswith("fp")], axis=1)
    starts = np.flatnonzero(_starts(table))
    ends = np.append(starts[1:], len(fps))
    busy = ends - starts > 1
    pairs = []
    for lo, hi in zip(starts[busy].tolist(), ends[busy].tolist(), strict=True):
        if table["lo"][lo] == table["hi"][lo]:
            pairs.append((lo, hi, lo, hi))
        elif lo < (mid := lo + int(np.searchsorted(table["mine"][lo:hi], table["hi"][lo]))) < hi:
            pairs.append((lo, mid, mid, hi))
    label = join(fps, pairs, budget, frontier)
    node = table["node"]
    least = np.full(len(fps), np.iinfo(np.int64).max)
    np.minimum.at(least, label, node)
    root = least[label]
    moved = root != node
    return pa.RecordBatch.from_arrays([pa.array(node[moved]), pa.array(root[moved])], names=["a", "b"])


def components(edges: DataFrame) -> DataFrame:
    """node, component (its smallest member) for the nodes that have links, by alternating large and small stars.

    Each round replaces the links of a node by links to its smallest neighbour; the number of links never grows
    and rounds grow with the logarithm of the longest chain. A round shuffles its links six times, so what is written
    goes by their number: a task takes about DEALT of them, however many partitions the session shuffles into.
    """
    def ordered(df: DataFrame) -> DataFrame:
        return df.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()

    current = cut(ordered(edges))
    tasks = max(TASKS, -(-current.count() // DEALT))
    current = current.coalesce(tasks)
    state = None
    while True:
        both = current.unionByName(current.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = ordered(large.coalesce(tasks)).coalesce(tasks)
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        current = cut(ordered(small.coalesce(tasks)).coalesce(tasks))
        now = current.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if now == state or now[0] == 0:
            return current.select(F.col("a").alias("node"), F.col("b").alias("component"))
        state = now


def near_duplicates(docs: DataFrame, width: int = 4, budget: int = BUDGET, chunk: int = CHUNK) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable over links)."""
    own = cut(fingerprints(docs, width))
    nodes = cut(own.groupBy("fp").agg(F.min("doc_id").alias("least")))
    # fingerprints are the nodes, so those of rows without an id link others too
    linked = components(links(nodes.select("fp", F.col("fp").alias("node")), nodes.count(), budget, chunk))
    member = nodes.join(linked, nodes["fp"] == linked["node"], "left").select("fp", "least", F.coalesce("component", "fp").alias("component"))
    named = member.groupBy("component").agg(F.min("least").alias("component_id"))
    answer = member.join(named, "component").select("fp", "component_id")
    return own.join(answer, "fp", "left").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
