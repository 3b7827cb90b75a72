"""Mixing sources to target weights (operator 2), in DataFrame operations only.

The words of a source form one stream, its documents in an order drawn by a
hash; the stream is cut into blocks of `block` words. The output is a number of
shards with a fixed number of slots, each slot taking one block. Every slot
draws its source from the target shares, which gives multinomial source counts
for each shard. The counts are turned into ranks within the source by a running
sum over shards; what exceeds a source's quota is dealt anew to the sources that
came short, so every source ends at its target to the word. A rank names a pass
over the source and, through a keyed pseudorandom permutation of that pass
(swap-or-not, exact for any number of blocks), a block index. Joining the blocks
by index with the documents that overlap them gives the words taken.

A source that takes part in a pass in full repeats no block of it; no target is
over twice the source, so no document is taken more than twice.

Defined cases: null and blank texts have size 0 and nothing is taken of them; a
null source is a source of its own, last in order; if all texts are empty all
targets are 0; repeated rows are rows of their own (op2), while
mixed_documents(), which hands out texts, needs unique ids; other columns pass
through untouched.

Sources are a dimension: the table of sources is the only thing that is ordered
in one task, and it has one row per source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cooccur.llm.common import WORD, cut, running_before, text_of, words_in

#: Weights of the sources in order, repeating; words taken for each word there is; times a source may be taken.
WEIGHTS, SHARE, REPEATS = (5, 2, 1), 1.5, 2
#: Words of a block, and slots of a shard.
BLOCK, SLOTS = 512, 1024
SEED = 42
#: Rounds of the permutation, its modulus and multiplier (a Lehmer generator's).
ROUNDS, MODULUS, FACTOR = 24, 2147483647, 48271
#: Shards whose counts are summed together in the running sum.
SHARD_GROUP = 4096
#: Slots whose blocks a task computes.
SLOTS_OF_A_TASK = 1 << 14


def sizes(docs: DataFrame) -> DataFrame:
    """doc_id, source, size: the one pass over the texts."""
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["source"].cast("string").alias("source"), words_in(text_of(docs)).alias("size"))


def targets(sized: DataFrame) -> DataFrame:
    """source, rn (order), weight, source_size, target.

    Resharing an excess by weight until nothing is above its limit ends where one level times the weight, cut at the
    limit, uses up all words; the level comes from running sums over the sources in order of limit to weight.
    """
    by_source = sized.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"))
    named = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = by_source.withColumn("rn", F.row_number().over(named)).withColumn("weight", F.element_at(F.array(*map(F.lit, WEIGHTS)), F.pmod(F.col("rn") - 1, F.lit(len(WEIGHTS))) + 1))
    limit = REPEATS * F.col("source_size")
    before = Window.orderBy("ratio", "rn").rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.orderBy("ratio", "rn").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    levels = ranked.withColumn("ratio", limit / F.col("weight")).withColumn(
        "level", (F.sum("source_size").over(everything) * SHARE - F.coalesce(F.sum(limit).over(before), F.lit(0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
    )
    level = F.max(F.when(F.col("level") < F.col("ratio"), F.col("level"))).over(everything)
    target = F.least(limit.cast("double"), F.coalesce(level * F.col("weight"), limit.cast("double")))
    return levels.select("source", "rn", "weight", "source_size", target.alias("target"))


def quotas(plan: DataFrame, block: int = BLOCK) -> DataFrame:
    """Adds words, passes, rest, full, tail, blocks and slots of each source."""
    out = plan.withColumn("words", F.floor(F.col("target") + 0.5).cast("long"))
    size = F.greatest("source_size", F.lit(1))
    out = out.withColumn("passes", F.expr("words div greatest(source_size, 1)")).withColumn("rest", F.col("words") % size)
    out = out.withColumn("full", F.expr(f"source_size div {block}")).withColumn("tail", F.col("source_size") % block)
    out = out.withColumn("blocks", F.col("full") + F.when(F.col("tail") > 0, 1).otherwise(0))
    return out.withColumn("slots", F.col("passes") * F.col("blocks") + F.expr(f"(rest + {block - 1}) div {block}"))


def permuted(x: Column, n: Column, key: Column) -> Column:
    """Image of x under a pseudorandom permutation of 0..n-1: each round swaps x with its mirror or not."""

    def step(at: Column, r: Column) -> Column:
        k = F.pmod((key + r * 7919) * FACTOR, F.lit(MODULUS))
        mirror = F.pmod(F.pmod(k * FACTOR, F.lit(MODULUS)) - at, n)
        top = F.greatest(at, mirror)
        v = F.pmod(F.pmod(top, F.lit(MODULUS)) * FACTOR + k, F.lit(MODULUS))
        v = F.pmod(v * v + top, F.lit(MODULUS))
        return F.when(F.pmod(F.shiftright(v, 16), F.lit(2)) == 1, mirror).otherwise(at)

    return F.aggregate(F.sequence(F.lit(0).cast("long"), F.lit(ROUNDS - 1).cast("long")), x, step)


def draws(plan: DataFrame, slots: int = SLOTS, seed: int = SEED) -> DataFrame:
    """rn, rank, shard: one row per slot of the output. plan: quotas(), which is read several times."""
    spark = plan.sparkSession
    total = plan.agg(F.coalesce(F.sum("slots"), F.lit(0))).first()[0]
    cell = max(1, total >> 16)
    first = F.coalesce(F.sum("slots").over(Window.orderBy("rn").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ranges = plan.where("slots > 0").select("rn", "slots", first.alias("lo")).withColumn("hi", F.col("lo") + F.col("slots") - 1)
    cells = ranges.withColumn("cell", F.explode(F.sequence(F.expr(f"lo div {cell}"), F.expr(f"hi div {cell}"))))
    drawn = spark.range(total).select(F.expr(f"id div {slots}").alias("shard"), F.pmod(F.xxhash64(F.lit(seed), "id"), F.lit(max(total, 1))).alias("u")).withColumn("cell", F.expr(f"u div {cell}"))
    counts = drawn.join(cells, "cell").where("u between lo and hi").groupBy("shard", "rn").agg(F.count("*").alias("c"))
    counts = running_before(cut(counts.withColumn("part", F.expr(f"shard div {SHARD_GROUP}"))), ["rn"], "part", ["shard"], "c", "start").join(plan.select("rn", "slots"), "rn")
    counts = cut(counts.withColumn("kept", F.greatest(F.lit(0), F.least("c", F.col("slots") - F.col("start")))))
    within = counts.where("kept > 0").select("rn", F.explode(F.expr("sequence(start, start + kept - 1)")).alias("rank"), "shard")
    # what exceeded a quota takes, in order of shards, the ranks that no shard has drawn
    over = counts.groupBy("shard", "part").agg(F.sum(F.col("c") - F.col("kept")).alias("over")).where("over > 0")
    free = running_before(over, [], "part", ["shard"], "over", "q").select("shard", F.explode(F.expr("sequence(q, q + over - 1)")).alias("q"))
    short = plan.join(counts.groupBy("rn").agg(F.sum("kept").alias("had")), "rn", "left").select("rn", "slots", F.coalesce("had", F.lit(0)).alias("had")).where("slots > had")
    base = F.coalesce(F.sum(F.col("slots") - F.col("had")).over(Window.orderBy("rn").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    missing = short.withColumn("base", base).select("rn", "had", "base", F.explode(F.expr("sequence(had, slots - 1)")).alias("rank")).withColumn("q", F.col("base") + F.col("rank") - F.col("had"))
    return within.unionByName(missing.join(free, "q").select("rn", "rank", "shard"))


def slot_blocks(plan: DataFrame, drawn: DataFrame, block: int = BLOCK, seed: int = SEED) -> DataFrame:
    """rn, shard, pass, block, take: the block of each slot and how many of its words, from the first, are taken."""
    # ranks come from few, small rows of counts: deal them out before the permutation is computed
    tasks = 1 + plan.agg(F.coalesce(F.sum("slots"), F.lit(0))).first()[0] // SLOTS_OF_A_TASK
    slots = drawn.repartition(int(tasks), "rn", "rank").join(F.broadcast(plan.select("rn", "passes", "rest", "full", "tail", "blocks")), "rn")
    slots = slots.withColumn("pass", F.expr("rank div blocks")).withColumn("j", F.col("rank") % F.col("blocks"))
    key = F.col("rn").cast("long") * 104729 + F.col("pass") * 1299709 + seed
    image = F.when(F.col("j") < F.col("full"), permuted(F.col("j"), F.col("full"), key)).otherwise(F.col("full"))
    length = F.when(F.col("j") < F.col("full"), F.lit(block)).otherwise(F.col("tail"))
    take = F.when(F.col("pass") < F.col("passes"), length).otherwise(F.least(length, F.col("rest") - F.col("j") * block))
    return slots.select("rn", "shard", "pass", image.alias("block"), take.alias("take"))


def positions(sized: DataFrame, plan: DataFrame) -> DataFrame:
    """Adds rn, source_size, target and off, the place of a document's first word in its source's stream."""
    named = plan.select(F.col("source").alias("_source"), "rn", "source_size", "target")
    keyed = sized.join(named, sized["source"].eqNullSafe(named["_source"])).drop("_source")
    keyed = keyed.withColumn("key", F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))).withColumn("part", F.substring("key", 1, 3))
    order = ["key", "doc_id", "size", *(c for c in ("digest",) if c in sized.columns)]
    return running_before(keyed, ["rn"], "part", order, "size", "off")


def takes(sized: DataFrame, block: int = BLOCK, slots: int = SLOTS, seed: int = SEED) -> DataFrame:
    """Documents that overlap a taken block, one row per slot: doc_id, rn, off, size, ..., shard, pass, start, n (words of the document from `start`)."""
    plan = cut(quotas(targets(sized), block))
    taken = slot_blocks(plan, draws(plan, slots, seed), block, seed)
    pieces = positions(sized, plan).where("size > 0").withColumn("block", F.explode(F.expr(f"sequence(off div {block}, (off + size - 1) div {block})")))
    lo, hi = F.greatest(F.col("off") - F.col("block") * block, F.lit(0)), F.least(F.col("off") + F.col("size") - F.col("block") * block, F.lit(block))
    joined = pieces.join(taken, ["rn", "block"]).withColumn("n", F.greatest(F.lit(0), F.least(hi, F.col("take")) - lo)).withColumn("start", F.col("block") * block + lo - F.col("off"))
    return joined.where("n > 0").select("doc_id", "source", "rn", "off", "size", "shard", "pass", "block", "start", "n", *(c for c in ("digest",) if c in sized.columns))


def mix(docs: DataFrame, block: int = BLOCK, slots: int = SLOTS, seed: int = SEED) -> DataFrame:
    """doc_id, size, source_size, target, taken: one row per document."""
    sized = cut(sizes(docs))
    words = takes(sized, block, slots, seed).groupBy("rn", F.col("off").alias("_off")).agg(F.sum("n").alias("_taken"))
    placed = positions(sized, targets(sized)).withColumn("_off", F.when(F.col("size") > 0, F.col("off")))
    return placed.join(words, ["rn", "_off"], "left").select("doc_id", "size", "source_size", "target", F.coalesce("_taken", F.lit(0)).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, block: int = BLOCK, slots: int = SLOTS, seed: int = SEED) -> DataFrame:
    """The mix as documents: for each pass that takes words of a document, a row with those words.

    A pass that takes the whole document repeats its text as it is; one that takes part of it joins the taken words by a
    space, in order, and n_chars follows. All other columns stay. A document is known by id, source and text; of rows that
    repeat all three, each has its place in the stream and its passes, and the other columns come from one of them.
    """
    digest = F.unhex(F.md5(text_of(docs).cast("binary")))
    sized = cut(docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["source"].cast("string").alias("source"), words_in(text_of(docs)).alias("size"), digest.alias("digest")))
    parts = takes(sized, block, slots, seed)
    by_pass = parts.groupBy("digest", "rn", "off", "pass", "size").agg(F.first("doc_id").alias("_id"), F.first("source").alias("_source"), F.sum("n").alias("_n"), F.array_sort(F.collect_list(F.struct("start", "n"))).alias("_cuts"))
    by_pass = by_pass.select("_id", "_source", "digest", "size", "_n", "_cuts", F.xxhash64("_id", "_source", "digest").alias("_asked"))
    keyed = docs.withColumn("_own", F.struct(docs["doc_id"].cast("long").alias("id"), docs["source"].cast("string").alias("source"), digest.alias("digest")))
    keyed = keyed.withColumn("_key", F.xxhash64("_own.id", "_own.source", "_own.digest"))
    one = keyed.withColumn("_place", F.row_number().over(Window.partitionBy("_key", "_own").orderBy(F.lit(1)))).where("_place = 1")
    same = (F.col("_key") == F.col("_asked")) & F.col("_own.id").eqNullSafe(F.col("_id")) & F.col("_own.source").eqNullSafe(F.col("_source")) & (F.col("_own.digest") == by_pass["digest"])
    joined = one.join(by_pass, same)
    words = F.regexp_extract_all(F.col("text"), F.lit(WORD), F.lit(0))
    some = F.array_join(F.flatten(F.transform("_cuts", lambda c: F.slice(words, (c["start"] + 1).cast("int"), c["n"].cast("int")))), " ")
    done = joined.withColumn("_text", F.when(F.col("_n") == F.col("size"), F.col("text")).otherwise(some))
    out = {"text": F.col("_text").alias("text"), "n_chars": F.length("_text").cast(dict(docs.dtypes).get("n_chars", "bigint")).alias("n_chars")}
    return done.select(*(out.get(c, F.col(c)) for c in docs.columns))
