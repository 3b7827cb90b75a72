"""Random document numbers 1..D without gaps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Hex digits of the hash that name a bucket of the distributed ranking.
BUCKET_DIGITS = 3
#: Rounds, modulus and multiplier of the keyed bijection.
ROUNDS, MODULUS, FACTOR = 12, 2147483647, 48271


def dense_rank_distributed(df: DataFrame, bucket: Column, order: list[Column | str], out: str) -> DataFrame:
    """1..n in (bucket, order) without one task that sees all rows.

    bucket must grow with the order. Rows of a bucket are numbered together; the number of buckets, and so the
    broadcast table of their bases, is fixed by the caller.
    """
    rows = df.withColumn("_bucket", bucket)
    counts = rows.groupBy("_bucket").agg(F.count("*").alias("_n"))
    earlier = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select(F.col("_bucket").alias("_b"), F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_base"))
    place = F.row_number().over(Window.partitionBy("_bucket").orderBy(*order))
    numbered = rows.withColumn("_place", place).join(F.broadcast(bases), F.col("_bucket") == F.col("_b"))
    return numbered.select(*(F.col(c) for c in df.columns), (F.col("_base") + F.col("_place")).cast("long").alias(out))


def dense_rank_by_range(df: DataFrame, key: str, out: str, parts: int = 64) -> DataFrame:
    """1..n in order of any numeric key; buckets are ranges between its approximate quantiles."""
    edges = sorted(set(df.approxQuantile(key, [k / parts for k in range(1, parts)], 0.01)))
    bucket = F.size(F.filter(F.array(*map(F.lit, edges)), lambda e: e < F.col(key))) if edges else F.lit(0)
    return dense_rank_distributed(df, bucket, [key], out)


def hash_key(doc_id: Column, seed: int) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), doc_id.cast("string")).cast("binary"))


def _by_hash(docs: DataFrame, id_col: str, seed: int) -> DataFrame:
    keyed = docs.select(F.col(id_col).cast("long").alias("doc_id")).withColumn("_key", hash_key(F.col("doc_id"), seed))
    return dense_rank_distributed(keyed, F.substring("_key", 1, BUCKET_DIGITS), ["_key", "doc_id"], "rid").select("doc_id", "rid")


def bijection(x: Column, n: Column, seed: int) -> Column:
    """Image of x in 0..n-1 under a keyed permutation of that range: in each round x and its mirror change places or not.

    It is exact for every n, so no walk back into the range is needed.
    """

    def step(at: Column, r: Column) -> Column:
        k = F.pmod((F.lit(seed).cast("long") * 104729 + r * 7919 + 1) * FACTOR, F.lit(MODULUS))
        mirror = F.pmod(F.pmod(k * FACTOR, F.lit(MODULUS)) * 31 + k - at, n)
        top = F.greatest(at, mirror)
        v = F.pmod(F.pmod(top, F.lit(MODULUS)) * FACTOR + k, F.lit(MODULUS))
        return F.when(F.pmod(F.shiftright(F.pmod(v * v + top, F.lit(MODULUS)), 16), F.lit(2)) == 1, mirror).otherwise(at)

    return F.aggregate(F.sequence(F.lit(0).cast("long"), F.lit(ROUNDS - 1).cast("long")), x.cast("long"), step)


def assign_ids(docs: DataFrame, seed: int = 7, method: str = "hash_rank", id_col: str = "doc_id", size: int | None = None) -> DataFrame:
    """doc_id, rid: a random numbering 1..D of unique ids.

    hash_rank: the rank of a seeded hash; one small shuffle of (id, hash).
    bijection: a keyed permutation of ids that are already 0..D-1; no shuffle. size is D.
    given: ids are random numbers 1..D already.
    """
    if method == "hash_rank":
        return _by_hash(docs, id_col, seed)
    ids = docs.select(F.col(id_col).cast("long").alias("doc_id"))
    if method == "given":
        return ids.withColumn("rid", F.col("doc_id"))
    if method == "bijection":
        n = F.lit(size if size is not None else docs.count()).cast("long")
        return ids.withColumn("rid", bijection(F.col("doc_id"), n, seed) + 1)
    raise ValueError(f"no such method: {method}")
