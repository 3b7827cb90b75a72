"""What the operators of this subpackage share."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The white space of the contracts: the ASCII blanks only. bytes.split() without arguments cuts at the same six.
BLANKS = "\x20\x09\x0a\x0b\x0c\x0d"
WORD = r"[^\x20\x09-\x0D]+"
#: The session's rows of a batch that Python gets, and how many they are where memory is short.
BATCHES, BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch", 1000


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_of(df: DataFrame, col: str = "text") -> Column:
    """The text, a null counting as empty."""
    return F.coalesce(df[col].cast("string"), F.lit(""))


def remainder(doc_id: Column, divisor: int) -> Column:
    """crc32 of the id as text, modulo divisor; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(divisor))


def words_in(text: Column) -> Column:
    """How many maximal runs of non-blank characters the text has."""
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def without_blanks(text: Column) -> Column:
    for blank in BLANKS:
        text = F.replace(text, F.lit(blank), F.lit(""))
    return text


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the shared folder of spark.checkpoint.dir. Only a local session without one gets a folder of its own."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isDefined():
        return
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        shared = "/tmp/checkpoints"
    context.setCheckpointDir(shared)


def small_batches(spark: SparkSession, rows: int = BATCH) -> None:
    """From now on the session hands Python at most so many rows at once.

    A batch is held several times: in the executor's memory outside its heap, on both ways, and by its worker.
    """
    if not 0 < int(spark.conf.get(BATCHES)) <= rows:
        spark.conf.set(BATCHES, str(rows))


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder of whatever file system its path names."""
    name = spark._jvm.org.apache.hadoop.fs.Path(path)
    name.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(name, True)


def cut(df: DataFrame) -> DataFrame:
    """The same rows, written to the shared checkpoint folder: what follows no longer depends on any executor."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def running_before(df: DataFrame, keys: Sequence[str], group: str, order: Sequence[str], value: str, out: str) -> DataFrame:
    """Sum of `value` over the rows of the same keys that come earlier in (group, *order).

    Two levels, so that no key's rows meet in one task: sums per (keys, group) run first, then rows within a group.
    """
    per_group = df.groupBy(*keys, group).agg(F.sum(value).alias("_sum"))
    by_group = Window.partitionBy(*keys).orderBy(group).rowsBetween(Window.unboundedPreceding, -1)
    bases = per_group.select(*(F.col(k).alias(f"_{k}") for k in keys), F.col(group).alias("_group"), F.coalesce(F.sum("_sum").over(by_group), F.lit(0)).alias("_base"))
    match = df[group] == bases["_group"]
    for k in keys:
        match &= df[k].eqNullSafe(bases[f"_{k}"])
    within = Window.partitionBy(*keys, group).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("_within", F.coalesce(F.sum(value).over(within), F.lit(0))).join(bases, match).withColumn(out, F.col("_base") + F.col("_within")).select(*df.columns, out)


def lowest_hashes(df: DataFrame, key: str, id_col: str, count: int) -> DataFrame:
    """The rows of each key (no nulls) whose ids hash among the `count` lowest of that key's rows.

    Rows of a key are counted first, by partial sums; the count gives a threshold that about `count` of its rows stay
    below, and only those are ranked. What is ranked fixes the exact cut of each key, by which the rows are filtered
    where they are. So nothing but counts and about `count` ids of a key is ever shuffled, however many rows it has.
    """
    h = F.shiftrightunsigned(F.xxhash64(F.col(id_col), F.lit(17)), 1)
    keys = cut(df.groupBy(F.col(key).alias("_key")).agg(F.count("*").alias("_n")))
    # more than `count` by eight standard deviations, so that no key falls short
    limit = (F.lit(count + 8 * count**0.5 + 64) / F.col("_n") * float(1 << 63)).alias("_limit")
    near = df.select(F.col(key).alias("_own"), h.alias("_h")).join(_small(keys.select("_key", limit)), F.col("_own") == F.col("_key")).where(F.col("_h").cast("double") <= F.col("_limit"))
    ranked = near.withColumn("_rank", F.row_number().over(Window.partitionBy("_key").orderBy("_h"))).where(F.col("_rank") <= count)
    cuts = cut(ranked.groupBy("_key").agg(F.max("_h").alias("_cut")))
    return df.join(_small(cuts), df[key] == cuts["_key"]).where(h <= F.col("_cut")).select(*df.columns)


def _small(df: DataFrame, most: int = 1 << 14) -> DataFrame:
    """A written table, to be broadcast if it has few rows and else joined as Spark sees fit."""
    return F.broadcast(df) if df.count() <= most else df


def one_row_each(docs: DataFrame, digest: Column, kept: DataFrame) -> DataFrame:
    """A row of docs, with all its columns, for each row of kept: _id and _digest, the id and the digest of its text.

    Null ids are equal. Of repeated rows the longest text stays: first in each task, so that many of them never meet,
    then among what is left. Rows meet by one name made of id and digest, and the join uses the same exchange.
    """
    repeated = Window.partitionBy("_name").orderBy(F.length("text").desc_nulls_last())
    named = docs.withColumn("_name", _name(docs["doc_id"].cast("long"), digest)).withColumn("_place", F.row_number().over(repeated)).where("_place = 1")
    return named.join(kept.select(_name(F.col("_id"), F.col("_digest")).alias("_name")), "_name", "left_semi").select(*docs.columns)


def _name(doc_id: Column, digest: Column) -> Column:
    """A digest, all of one length, then the id: empty for none."""
    none = F.lit("").cast("binary")  # neither part is ever null for the plan, so it isn't worked out again to see
    return F.concat(F.coalesce(digest.cast("binary"), none), F.coalesce(doc_id.cast("string").cast("binary"), none))
