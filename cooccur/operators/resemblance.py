"""Resemblance from equal-size sketches, and near-duplicate documents by it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cooccur.operators.tokens import words_of


def resemblance_of(x: Column, y: Column, s: Column | int) -> Column:
    """Share of the s smallest of the union that both sketches have."""
    union = F.slice(F.array_sort(F.array_union(x, y)), 1, s)
    return F.size(F.array_intersect(F.array_intersect(union, x), y)) / F.size(union)


def resemblance_sketch(packed: DataFrame, pairs: DataFrame, s: int) -> DataFrame:
    """x, y, fx, fy, r_s for the given pairs. packed has sketches of one size s."""
    x = packed.select(F.col("term").alias("x"), F.col("f").alias("fx"), F.col("ids").alias("ix"))
    y = packed.select(F.col("term").alias("y"), F.col("f").alias("fy"), F.col("ids").alias("iy"))
    joined = pairs.select("x", "y").join(x, "x").join(y, "y")
    return joined.select("x", "y", "fx", "fy", resemblance_of(F.col("ix"), F.col("iy"), s).alias("r_s"))


#: Longs of the bitmap that goes with a document's words, 64 bits each.
MAP = 4


def bitmap(ids: Column) -> Column:
    """One bit for each remainder that some number of the list leaves, as MAP longs."""
    long = lambda i: F.floor(F.pmod(i, F.lit(64 * MAP)) / 64)
    bit = lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(i, F.lit(64)).cast("int"))
    add = lambda k: lambda seen, i: F.when(long(i) == k, seen.bitwiseOR(bit(i))).otherwise(seen)
    return F.array(*(F.aggregate(ids, F.lit(0).cast("long"), add(k)) for k in range(MAP)))


def most_shared(nx: Column, x: Column, ny: Column, y: Column) -> Column:
    """Twice as many numbers as two lists share at most, from their sizes and bitmaps: bits that differ are numbers of one only."""
    apart = sum((F.bit_count(x[k].bitwiseXOR(y[k])) for k in range(1, MAP)), F.bit_count(x[0].bitwiseXOR(y[0])))
    return nx + ny - apart


def near_duplicates(docs: DataFrame, s: int = 64, threshold: float = 0.8, seed: int = 7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """x, y, resemblance of documents whose word sets look alike: words and documents change roles.

    A document's sketch is the s smallest hashes of its words. Documents with the same sketch are a class, known by its
    smallest id; classes are compared, and every other member is reported against its class. Two sketches with resemblance
    r share r s of s hashes, so with any common order they share one among the first (1 - threshold) s + 1; the order is
    rarest first, so what a very frequent word's hash would bring together hardly ever meets. Those that meet in a hash
    have their bitmaps compared there, so that sketches are only fetched for pairs that may share enough.
    """
    word = lambda w: F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), w).cast("binary")), 1, 15), 16, 10).cast("long")
    hashes = F.transform(words_of(F.col(text_col)), word)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.slice(F.array_sort(hashes), 1, s).alias("ids")).where(F.size("ids") > 0)
    named = rows.withColumn("sketch", F.md5(F.array_join(F.transform("ids", lambda i: i.cast("string")), ",").cast("binary")))
    named = named.persist()  # read twice; s hashes a document, spilled to disk where they don't fit
    classes = named.groupBy("sketch").agg(F.min("id").alias("rep"), F.count("*").alias("members"), F.first("ids").alias("ids")).persist()  # read five times
    members = named.select("id", "sketch").join(classes.where("members > 1").select("sketch", "rep"), "sketch").where("id > rep")
    copies = members.select(F.col("rep").alias("x"), F.col("id").alias("y"), F.lit(1.0).alias("resemblance"))
    reps = classes.select(F.col("rep").alias("id"), "ids")
    tokens = reps.select("id", F.size("ids").alias("n"), F.explode("ids").alias("h"))
    frequent = tokens.groupBy("h").agg(F.count("*").alias("df")).where("df > 1")
    # a hash that only one document has brings no two together, but takes its place in the order: before all others
    least = (F.col("n") - F.ceil(F.lit(threshold) * F.col("n")) + 1).alias("least")
    ranked = tokens.join(frequent, "h").withColumn("place", F.row_number().over(Window.partitionBy("id").orderBy("df", "h")))
    ranked = ranked.withColumn("alone", F.col("n") - F.count("*").over(Window.partitionBy("id")))
    prefix = ranked.where(F.col("place") + F.col("alone") <= least).select("id", "n", "h")
    prefix = prefix.join(reps.select("id", bitmap(F.col("ids")).alias("map")), "id").persist()  # both sides of the next join
    need = 2 * F.ceil(F.greatest("l.n", "r.n") * threshold - 1e-9)
    enough = most_shared(F.col("l.n"), F.col("l.map"), F.col("r.n"), F.col("r.map")) >= need
    met = prefix.alias("l").join(prefix.alias("r"), "h").where((F.col("l.id") < F.col("r.id")) & enough).select(F.col("l.id").alias("x"), F.col("r.id").alias("y")).distinct()
    both = met.join(reps.select(F.col("id").alias("x"), F.col("ids").alias("ix")), "x").join(reps.select(F.col("id").alias("y"), F.col("ids").alias("iy")), "y")
    scored = both.select("x", "y", resemblance_of(F.col("ix"), F.col("iy"), s).alias("resemblance")).where(F.col("resemblance") >= threshold)
    return scored.unionByName(copies)
