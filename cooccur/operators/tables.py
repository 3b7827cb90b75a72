"""2x2 tables: exact, and sampled from sketches or documents."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.operators.sketch import entries

#: Rows of a 0/1 matrix whose product with itself is taken at once.
PRODUCT = 256


def all_pairs(vocab: DataFrame) -> DataFrame:
    """x, y, fx, fy with x < y: a chosen vocabulary's pairs, which are the question asked (V(V-1)/2 rows)."""
    x, y = vocab.select(F.col("term").alias("x"), F.col("f").alias("fx")), vocab.select(F.col("term").alias("y"), F.col("f").alias("fy"))
    return x.join(y, F.col("x") < F.col("y")).select("x", "y", "fx", "fy")


def shared(rows: DataFrame, on: str, keys: tuple[str, ...] = ()) -> DataFrame:
    """x, y, a: how many values of `on` each pair of words shares; pairs that share none have no row."""
    left = rows.select(*keys, F.col("term").alias("x"), on)
    right = rows.select(*keys, F.col("term").alias("y"), on)
    return left.join(right, [*keys, on]).where("x < y").groupBy(*keys, "x", "y").agg(F.count("*").alias("a"))


def shared_products(rows: DataFrame, on: str, words: list[str], keys: tuple[str, ...] = (), chunks: int = 8) -> DataFrame:
    """What shared() gives for a listed vocabulary, without a row for each pair of words of each value of `on`.

    Rows of some values of `on` come together, in order; a task multiplies their matrices (values by words, how often)
    with themselves, a block of values at a time, and hands on one triangle of counts for each of `chunks` parts.
    """
    names = [*(f"_k{i}" for i in range(len(keys))), "_chunk"]
    spark, size = rows.sparkSession, len(words)
    places = spark.createDataFrame(list(zip(words, range(size), strict=True)), "term string, _w int")
    put = rows.join(F.broadcast(places), "term").select(*(F.col(k).alias(n) for k, n in zip(keys, names, strict=False)), F.pmod(F.xxhash64(on), F.lit(chunks)).alias("_chunk"), F.xxhash64(on).alias("_h"), F.col(on).alias("_on"), "_w")
    dealt = put.repartition(*names).sortWithinPartitions(*names, "_h", "_on").select(*names, "_on", "_w")

    def products(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, total, held = None, None, []

        def add(values: np.ndarray, w: np.ndarray) -> None:
            new = np.concatenate(([True], values[1:] != values[:-1]))
            row = np.cumsum(new) - 1
            for lo in range(0, int(row[-1]) + 1, PRODUCT):
                at = slice(*np.searchsorted(row, (lo, lo + PRODUCT)))
                high = min(PRODUCT, int(row[-1]) + 1 - lo)
                x = np.bincount((row[at] - lo) * size + w[at], minlength=high * size).reshape(high, size).astype(np.float32)
                total[...] += x.T @ x

        def settle(everything: bool) -> None:
            nonlocal held
            values, w = (np.concatenate(x) for x in zip(*held, strict=True))
            keep = len(values) if everything else int(np.flatnonzero(values != values[-1])[-1]) + 1 if (values != values[-1]).any() else 0
            if keep:  # the last value may go on in the next batch
                add(values[:keep], w[:keep])
            held = [(values[keep:], w[keep:])] if keep < len(values) else []

        def told() -> Iterator[pa.RecordBatch]:
            settle(True)
            x, y = np.nonzero(np.triu(total, 1))
            for k in range(0, len(x), 1 << 16):
                part = slice(k, k + (1 << 16))
                fixed = [pa.array([g] * len(x[part]), type=t) for g, t in zip(group[:-1], kinds, strict=True)]
                yield pa.RecordBatch.from_arrays([*fixed, pa.array(x[part].astype(np.int32)), pa.array(y[part].astype(np.int32)), pa.array(total[x[part], y[part]].astype(np.int64))], names=[*names[:-1], "_x", "_y", "_a"])

        for batch in batches:
            kinds = [batch.column(i).type for i in range(len(names) - 1)]
            own = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(len(names))]
            values, w = batch.column(len(names)).to_numpy(zero_copy_only=False), batch.column(len(names) + 1).to_numpy()
            cuts = [0, *(np.flatnonzero(np.any([c[1:] != c[:-1] for c in own], axis=0)) + 1).tolist(), len(w)]
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                if lo == hi:
                    continue
                if (now := tuple(c[lo].item() for c in own)) != group:
                    if group is not None:
                        yield from told()
                    group, total, held = now, np.zeros((size, size)), []
                held.append((values[lo:hi], w[lo:hi]))
                if sum(len(h[0]) for h in held) >= 1 << 16:
                    settle(False)
        if group is not None:
            yield from told()

    kinds = [f"{n} {put.schema[n].dataType.simpleString()}" for n in names[:-1]]
    counts = shipped(dealt).mapInArrow(products, ", ".join([*kinds, "_x int", "_y int", "_a long"])).groupBy(*names[:-1], "_x", "_y").agg(F.sum("_a").alias("a"))
    side = lambda c: F.broadcast(places.select(F.col("_w").alias(f"_{c}"), F.col("term").alias(c)))
    named = counts.join(side("x"), "_x").join(side("y"), "_y")
    return named.select(*(F.col(n).alias(k) for n, k in zip(names, keys, strict=False)), "x", "y", "a")


def complete(a: Column, fx: Column, fy: Column, documents: Column) -> dict[str, Column]:
    """The four cells that follow from one of them, the margins and D."""
    return {"a": a, "b": fx - a, "c": fy - a, "d_none": documents - fx - fy + a}


def complete_table(df: DataFrame, a_col: str) -> DataFrame:
    """Adds a, b, c, d_none (documents with neither word; names ignore case, so not d beside D). df has fx, fy, D."""
    cells = complete(F.col(a_col), F.col("fx"), F.col("fy"), F.col("D"))
    return df.withColumns(cells)


def exact_tables(inc: DataFrame, freq: DataFrame, documents: int, pairs: DataFrame | None = None, words: list[str] | None = None) -> DataFrame:
    """x, y, fx, fy, D, a, b, c, d_none of all pairs of the words in freq, or of the given pairs.

    inc is cut to these words before the self-join, which bounds the pairs of a document. words: those of freq, in order,
    where they are many; pairs are then counted by matrix products.
    """
    cut = inc.join(freq.select("term"), "term", "left_semi")
    asked = pairs if pairs is not None else all_pairs(freq)
    counted = shared_products(cut, "doc_id", words, chunks=32) if words else shared(cut, "doc_id")
    joined = asked.join(counted, ["x", "y"], "left").fillna({"a": 0}).withColumn("D", F.lit(documents).cast("long"))
    return complete_table(joined, "a").select("x", "y", "fx", "fy", "D", "a", "b", "c", "d_none")


def _cells(df: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    s11 = F.coalesce("a", F.lit(0)).cast("long")
    cells = {"s11": s11, "s10": F.col("nx") - s11, "s01": F.col("ny") - s11, "s00": F.col("n") - F.col("nx") - F.col("ny") + s11}
    return df.withColumns(cells).select(*keys, "x", "y", "fx", "fy", "D", "n", "nx", "ny", "s11", "s10", "s01", "s00")


def sample_tables(packed: DataFrame, documents: int, pairs: DataFrame | str = "all", keys: tuple[str, ...] = (), full_lists_reach_end: bool = False, words: list[str] | None = None) -> DataFrame:
    """Sample tables of pairs of sketches.

    The two sketches tell about every document up to the smaller of their last numbers, n. Shared entries are all up to
    n, so the join on the number needs no further condition. pairs: "all", "candidates" (some shared entry), or x, y.
    words: all words in order, where they are many; shared entries are then counted by matrix products.
    full_lists_reach_end: a list that is complete is known up to D.

    Pairs carry sizes only. The list that ends first counts in full; of the other one, the entries up to n are counted by
    merging its entries with the ns that are asked of it, in order.
    """
    reach = F.when(F.col("s") == F.col("f"), F.lit(documents)).otherwise(F.col("kmax")) if full_lists_reach_end else F.col("kmax")
    sides = packed.select(*keys, "term", "f", F.size("ids").cast("long").alias("held"), reach.cast("long").alias("reach"))
    x = sides.select(*keys, F.col("term").alias("x"), F.col("f").alias("fx"), F.col("held").alias("hx"), F.col("reach").alias("rx"))
    y = sides.select(*keys, F.col("term").alias("y"), F.col("f").alias("fy"), F.col("held").alias("hy"), F.col("reach").alias("ry"))
    listed = entries(packed, (*keys, "term"))
    counted = shared_products(listed, "rid", words, keys) if words else shared(listed, "rid", keys)
    if isinstance(pairs, DataFrame):
        both = pairs.select("x", "y").join(x, "x").join(y, [*keys, "y"]).join(counted, [*keys, "x", "y"], "left")
    elif pairs == "candidates":
        both = counted.join(x, [*keys, "x"]).join(y, [*keys, "y"])
    else:
        below = F.col("x") < F.col("y")
        joined = x.alias("l").join(y.alias("r"), below & F.lit(True)) if not keys else x.join(y, list(keys)).where(below)
        both = joined.join(counted, [*keys, "x", "y"], "left")
    first = F.col("rx") <= F.col("ry")
    asked = both.select(
        *keys, F.when(first, F.col("y")).otherwise(F.col("x")).alias("term"), F.least("rx", "ry").alias("rid"),
        F.struct("x", "y", "fx", "fy", "a", first.alias("first"), F.when(first, F.col("hx")).otherwise(F.col("hy")).alias("whole")).alias("pair"),
    )
    merged = listed.unionByName(asked, allowMissingColumns=True)
    # an entry comes before a question of the same number
    order = Window.partitionBy(*keys, "term").orderBy("rid", F.col("pair").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    seen = merged.withColumn("part", F.count(F.when(F.col("pair").isNull(), 1)).over(order)).where("pair is not null")
    sides_ = {"nx": F.when(F.col("first"), F.col("whole")).otherwise(F.col("part")), "ny": F.when(F.col("first"), F.col("part")).otherwise(F.col("whole"))}
    return _cells(seen.select(*keys, F.col("rid").alias("n"), "part", "pair.*").withColumns(sides_).withColumn("D", F.lit(documents).cast("long")), keys)


def sample_tables_enumerated(post: DataFrame, horizons: DataFrame, documents: int) -> DataFrame:
    """The same cells by looking at every document up to n. horizons: x, y, fx, fy, n."""
    long = horizons.select("x", "y", "n", F.explode(F.array(F.struct(F.col("x").alias("term"), F.lit(1).alias("w")), F.struct(F.col("y").alias("term"), F.lit(2).alias("w")))).alias("t")).select("x", "y", "n", "t.term", "t.w")
    rows = long.join(post, "term").where(F.col("rid") <= F.col("n")).groupBy("x", "y", "rid").agg(F.sum("w").alias("w"))
    counts = rows.groupBy("x", "y").agg(*(F.count(F.when(F.col("w").isin(*w), 1)).alias(c) for c, w in (("a", (3,)), ("nx", (1, 3)), ("ny", (2, 3)))))
    joined = horizons.join(counts, ["x", "y"], "left").fillna({"a": 0, "nx": 0, "ny": 0}).withColumn("D", F.lit(documents).cast("long"))
    return _cells(joined)


def sample_tables_from_documents(inc: DataFrame, ids: DataFrame, freq: DataFrame, n: int, documents: int) -> DataFrame:
    """Sample tables of an ordinary sample of n documents; every pair has the same n."""
    words = inc.join(freq.select("term"), "term", "left_semi").join(ids.where(F.col("rid") <= n), "doc_id")
    own = words.groupBy("term").agg(F.count("*").alias("k"))
    counts = shared(words, "doc_id")
    pairs = all_pairs(freq).join(own.select(F.col("term").alias("x"), F.col("k").alias("nx")), "x", "left").join(own.select(F.col("term").alias("y"), F.col("k").alias("ny")), "y", "left")
    joined = pairs.join(counts, ["x", "y"], "left").fillna({"a": 0, "nx": 0, "ny": 0}).withColumns({"n": F.lit(n).cast("long"), "D": F.lit(documents).cast("long")})
    return _cells(joined)
