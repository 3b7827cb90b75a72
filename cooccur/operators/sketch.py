"""Prefix sketches: the smallest random document numbers of each postings list."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FixedSize:
    """The same s for every word, or all of a shorter list."""

    s: int

    @property
    def most(self) -> int:
        return self.s

    def add(self, freq: DataFrame) -> DataFrame:
        return freq.withColumn("s", F.least(F.col("f"), F.lit(self.s)).cast("long"))


@dataclass(frozen=True)
class RateWithFloor:
    """A share of the list, but no less than a floor."""

    rate: float
    floor: int = 20
    most: int | None = None

    def add(self, freq: DataFrame) -> DataFrame:
        return freq.withColumn("s", F.least(F.col("f"), F.greatest(F.lit(self.floor), F.ceil(F.lit(self.rate) * F.col("f")))).cast("long"))


@dataclass(frozen=True)
class FullSize:
    """The whole list."""

    most: int | None = None

    def add(self, freq: DataFrame) -> DataFrame:
        return freq.withColumn("s", F.col("f").cast("long"))


@dataclass(frozen=True)
class ExplicitSizes:
    """A size for each word from a table (term, s)."""

    sizes: DataFrame
    most: int | None = None

    def add(self, freq: DataFrame) -> DataFrame:
        return freq.join(self.sizes.select("term", F.col("s").alias("_s")), "term").withColumn("s", F.least("f", F.col("_s")).cast("long")).drop("_s")


@dataclass(frozen=True)
class SizeForCv:
    """The size at which a pair of equally frequent words with joint share `share` has coefficient of variation cv."""

    cv: float
    documents: int
    share: float = 0.05
    most: int | None = None

    def add(self, freq: DataFrame) -> DataFrame:
        from cooccur.operators.theory import critical_rate

        a = F.lit(self.share) * F.col("f")
        rate = critical_rate(a, F.col("f"), F.col("f"), F.lit(self.documents), self.cv)
        return freq.withColumn("s", F.least(F.col("f"), F.greatest(F.lit(1), F.ceil(rate * F.col("f")))).cast("long"))


SizePolicy = FixedSize | RateWithFloor | FullSize | ExplicitSizes | SizeForCv


def sizes(freq: DataFrame, policy: SizePolicy) -> DataFrame:
    """term, f, s."""
    return policy.add(freq)


def prefixes(post: DataFrame, sized: DataFrame, most: int | None = None, keys: tuple[str, ...] = ("term",)) -> DataFrame:
    """Rows of post with f and s whose rank by rid is within s.

    A literal bound lets Spark cut each task's rows before the shuffle, so very frequent words send `most` rows per task.
    """
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy("rid"))
    ranked = post.withColumn("rn", rank)
    if most is not None:
        ranked = ranked.where(F.col("rn") <= most)
    return ranked.join(sized, list(keys)).where(F.col("rn") <= F.col("s"))


def pack(rows: DataFrame, keys: tuple[str, ...] = ("term",)) -> DataFrame:
    """term, f, s, kmax, ids."""
    packed = rows.groupBy(*keys).agg(F.max("f").alias("f"), F.max("s").alias("s"), F.max("rid").alias("kmax"), F.sort_array(F.collect_list("rid")).alias("ids"))
    return packed.select(*keys, "f", "s", "kmax", "ids")


def sketch(post: DataFrame, freq: DataFrame, policy: SizePolicy) -> DataFrame:
    """term, f, s, kmax, ids: bottom-s of each word."""
    return pack(prefixes(post, sizes(freq, policy), policy.most))


def prefiltered_sketch(post: DataFrame, freq: DataFrame, policy: SizePolicy, documents: int, slack: float = 0.5) -> DataFrame:
    """The same sketch from far fewer shuffled rows.

    Only numbers up to (s/f)(1+slack)D plus a margin are ranked; words that then lack entries, which is rare, are
    sketched again from their whole lists.
    """
    sized = sizes(freq, policy)
    share = F.col("s") / F.col("f")
    limit = F.when(F.col("s") == F.col("f"), F.lit(documents)).otherwise(F.least(F.lit(documents), F.ceil(documents * (share * (1 + slack) + 3 * F.sqrt(share / F.col("f"))))))
    bounded = sized.withColumn("_limit", limit)
    near = post.join(bounded, "term").where(F.col("rid") <= F.col("_limit")).withColumn("rn", F.row_number().over(Window.partitionBy("term").orderBy("rid"))).where(F.col("rn") <= F.col("s"))
    first = pack(near)
    whole = first.where(F.size("ids") == F.col("s"))
    missing = sized.join(whole, "term", "left_anti")
    return whole.unionByName(pack(prefixes(post.join(missing.select("term"), "term", "left_semi"), missing, policy.most)))


def merge_sketches(left: DataFrame, right: DataFrame, s: int) -> DataFrame:
    """Sketch of two disjoint parts of a collection under one numbering: the s smallest of both, frequencies added."""
    both = left.select("term", "f", "ids").unionByName(right.select("term", "f", "ids"))
    joined = both.groupBy("term").agg(F.sum("f").alias("f"), F.flatten(F.collect_list("ids")).alias("_ids"))
    ids = F.slice(F.array_sort(F.array_distinct("_ids")), 1, s)
    return joined.select("term", "f", F.size(ids).cast("long").alias("s"), F.element_at(ids, -1).alias("kmax"), ids.alias("ids"))


def entries(packed: DataFrame, keys: tuple[str, ...] = ("term",)) -> DataFrame:
    """term, rid, one row per entry."""
    return packed.select(*keys, F.explode("ids").alias("rid"))


def up_to(ids: Column, n: Column) -> Column:
    """How many entries are at most n."""
    return F.size(F.filter(ids, lambda i: i <= n)).cast("long")
