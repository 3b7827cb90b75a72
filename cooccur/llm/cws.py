"""Document fingerprints by consistent weighted sampling (operator 4), in DataFrame operations only.

A text is a bag of lower-cased words, weighted by how often each occurs. For
each of `samples` seeds, every word draws two gamma variables and a uniform one
from its hash, which quantise its weight and give it a value that falls as the
weight grows; the word with the least value, with its quantised weight, is the
sample. Two bags agree in a sample with probability equal to their generalised
Jaccard similarity, so the share of equal samples estimates it.

A minimum is
over a long whose upper half is the value's logarithm in fixed point and whose
lower half is the hash of the sample, so ties are broken alike everywhere.

For the comparison with edited texts, documents are dealt once by ranges of the
id; a range's first document is sent to the range before it as well, and the
rest (next document, words, samples) stays within the range. No window spans
more than a range, and ranges come from approximate quantiles of the ids.

Defined cases: null and blank texts have no words and a fingerprint of zeros;
two of them are alike with 1, one of them and any other text with 0; a null id
is before all others; repeated ids follow one another in order of their text's
hash; a single document is its own next; an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cooccur.llm.common import BLANKS, text_of

#: Samples of a fingerprint, and seeds whose minima share a row; documents of a range.
SAMPLES, GROUP, RANGE = 32, 4, 1024
#: Ranges, and so tasks, at most. With more documents than RANGE times this, ranges hold more and aggregations spill.
MOST_RANGES = 1 << 16
#: Fixed point of the value's logarithm: zero at -OFFSET, steps of 1 / SCALE; and bits of the sample's hash.
OFFSET, SCALE, HASH_BITS = 96.0, float(1 << 24), 32
_LOW = (1 << HASH_BITS) - 1


def words(text: Column) -> Column:
    """The lower-cased words of a text as an array, with repeats; blanks in a row leave empty words."""
    text = F.lower(text)
    for blank in BLANKS[1:]:
        text = F.replace(text, F.lit(blank), F.lit(" "))
    return F.split(text, " ")


def _uniform(bits: Column, low: int, width: int) -> Column:
    """A number in (0, 1) from `width` bits of a long, from bit `low` on."""
    part = F.shiftrightunsigned(bits, low).bitwiseAND(F.lit((1 << width) - 1).cast("long"))
    return (part.cast("double") + 0.5) * (1.0 / (1 << width))


def _value(term: Column, seed: Column, log_weight: Column) -> Column:
    """The long whose minimum over a bag is the sample of that seed; null without a weight.

    A gamma variable of shape 2 is minus the logarithm of the product of two uniform ones.
    """
    h = F.xxhash64(term, seed)
    g = F.xxhash64(h)
    r = -F.ln(_uniform(h, 32, 32) * _uniform(h, 0, 32))
    c = F.ln(-F.ln(_uniform(g, 40, 24) * _uniform(g, 16, 24)))
    b = _uniform(g, 0, 16)
    t = F.floor(log_weight / r + b)
    # beyond the offset lie values that no bag can have in its minimum's place but by a chance of 1e-40
    fixed = ((c - r * (t - b + 1) + OFFSET) * SCALE).cast("long")
    return F.shiftleft(fixed, HASH_BITS).bitwiseOR(F.xxhash64(term, t).bitwiseAND(F.lit(_LOW).cast("long")))


def samples(bags: DataFrame, keys: list[str], weights: dict[str, str], carried: list[str] = [], count: int = SAMPLES) -> DataFrame:  # noqa: B006
    """keys, the carried columns and an array of sample hashes for each bag, null if it is empty.

    bags: keys, carried, term (hash) and the weights, one column for each of the bags that a key has; weights: column
    -> name of its samples. A term's random variables are drawn once for all its weights. `GROUP` seeds are folded into
    minima in one row, and keys decide how rows are clustered, so nothing is shuffled if the input is.
    """
    logs = [F.when(F.col(w) > 0, F.ln(F.col(w).cast("double"))).alias(f"_l{i}") for i, w in enumerate(weights)]
    groups = F.sequence(F.lit(0), F.lit(-(-count // GROUP) - 1))
    rows = bags.select(*keys, *carried, "term", *logs, F.explode(groups).alias("_g"))
    minima = [F.min(_value(F.col("term"), F.col("_g") * GROUP + j, F.col(f"_l{i}"))).alias(f"_m{i}_{j}") for j in range(GROUP) for i in range(len(weights))]
    kept = [F.max(c).alias(c) for c in carried]
    by_group = rows.groupBy(*keys, "_g").agg(*minima, *kept)
    arrays = [F.array(*(f"_m{i}_{j}" for j in range(GROUP))).alias(f"_a{i}") for i in range(len(weights))]
    listed = by_group.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("_g", *arrays))).alias("_s"), *kept)

    def hashes(i: int) -> Column:
        found = F.slice(F.flatten(F.transform("_s", lambda x: x[f"_a{i}"])), 1, count)
        return F.when(F.element_at(found, 1).isNotNull(), F.transform(found, lambda m: m.bitwiseAND(F.lit(_LOW).cast("long"))))

    return listed.select(*keys, *carried, *(hashes(i).alias(name) for i, name in enumerate(weights.values())))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal samples; null samples are those of an empty bag."""
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda e: e)) / F.size(a)
    return F.when(a.isNull() & b.isNull(), F.lit(1.0)).when(a.isNull() | b.isNull(), F.lit(0.0)).otherwise(same)


def as_text(a: Column, count: int = SAMPLES) -> Column:
    """Eight hexadecimal digits a sample."""
    digits = F.array_join(F.transform(a, lambda x: F.lpad(F.lower(F.hex(x)), 8, "0")), "")
    return F.coalesce(digits, F.lit("0" * 8 * count))


def fingerprints(docs: DataFrame, count: int = SAMPLES) -> DataFrame:
    """doc_id, fingerprint of every row; equal texts have equal ones. For ids that are unique."""
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    found = rows.select("doc_id", F.explode(words(F.col("text"))).alias("_w")).where("_w <> ''").select("doc_id", F.xxhash64("_w").alias("term"))
    bags = found.groupBy("doc_id", "term").agg(F.count("*").alias("weight"))
    sampled = samples(bags, ["doc_id"], {"weight": "samples"}, count=count)
    return rows.select("doc_id").join(sampled, "doc_id", "left").select("doc_id", as_text(F.col("samples"), count).alias("fingerprint"))


def _range_of(doc_id: Column, edges: list[int]) -> tuple[Column, Column]:
    """Index of the range an id is in, by halving the table of edges that column _edges has; and that table."""
    table = F.split(F.lit(",".join(map(str, edges))), ",").cast("array<bigint>")
    start = F.struct(F.lit(0).alias("lo"), F.lit(len(edges)).alias("hi"))

    def halve(at: Column, _: Column) -> Column:
        middle = F.floor((at["lo"] + at["hi"]) / 2).cast("int")
        open_ = at["lo"] < at["hi"]
        right = open_ & (F.get(F.col("_edges"), middle) <= doc_id)
        return F.struct(F.when(right, middle + 1).otherwise(at["lo"]).alias("lo"), F.when(open_ & ~right, middle).otherwise(at["hi"]).alias("hi"))

    steps = math.ceil(math.log2(len(edges) + 1)) + 1
    return F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, halve, lambda at: at["lo"]), table


def _parts(docs: DataFrame, size: int) -> int:
    return min(MOST_RANGES, max(1, -(-docs.count() // size)))


def ranged(docs: DataFrame, parts: int) -> DataFrame:
    """doc_id, text, tie, range, later: every document in its range, and a range's first in the one before it, later."""
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    edges = sorted({int(e) for e in rows.select("doc_id").approxQuantile("doc_id", [k / parts for k in range(1, parts)], 0.25 / parts)}) if parts > 1 else []
    rows = rows.withColumn("tie", F.xxhash64("text"))
    if edges:
        place, table = _range_of(F.col("doc_id"), edges)
        rows = rows.withColumn("_edges", table).withColumn("range", F.coalesce(F.when(F.col("doc_id").isNotNull(), place), F.lit(0))).drop("_edges")
    else:
        rows = rows.withColumn("range", F.lit(0))
    firsts = rows.groupBy("range").agg(F.min(F.struct("doc_id", "tie")).alias("first"))
    # one row per range: a table of MOST_RANGES rows at most
    in_order = Window.orderBy("range")
    everything = in_order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    targets = firsts.select(F.col("first.doc_id").alias("_id"), F.col("first.tie").alias("_tie"), F.coalesce(F.lag("range").over(in_order), F.max("range").over(everything), F.lit(0)).alias("to"))
    starts = rows.join(F.broadcast(targets), rows["doc_id"].eqNullSafe(F.col("_id")) & (rows["tie"] == F.col("_tie")))
    copies = starts.select("doc_id", "text", "tie", F.col("to").alias("range"), F.lit(True).alias("later")).dropDuplicates(["range"])
    return rows.select("doc_id", "text", "tie", "range", F.lit(False).alias("later")).unionByName(copies)


def edited_fingerprints(docs: DataFrame, count: int = SAMPLES, size: int = RANGE) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    The edited text has the last half of its characters replaced by as many of the next document's first. Texts are
    shuffled once: what the answer needs besides the words goes with them as numbers, and comes out of the same
    aggregations.
    """
    order = Window.partitionBy("range").orderBy("later", "doc_id", "tie")
    parts = _parts(docs, size)
    # as many tasks as ranges, so that the words of a task's documents fit its memory
    dealt = ranged(docs, parts).repartition(parts, "range")
    rows = dealt.withColumn("seq", F.row_number().over(order)).withColumn("_next", F.lead("text").over(order)).withColumn("n_chars", F.length("text").cast("long"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), (F.col("n_chars") - half).cast("int")), F.substring(F.col("_next"), F.lit(1), half))
    rows = rows.withColumn("_edited", F.when(~F.col("later"), edited))
    digest = F.sha2(F.col("_edited").cast("binary"), 256)
    quarters = [f"_q{k}" for k in range(4)]
    rows = rows.withColumns({q: F.conv(F.substring(digest, 16 * k + 1, 16), 16, -10).cast("long") for k, q in enumerate(quarters)})
    keys, carried = ["range", "seq"], ["doc_id", "later", "n_chars", *quarters]
    # kind 2 is a row without a word, so that a text without words has a row too
    both = F.array(*(F.struct(F.lit(k).alias("kind"), t.alias("text")) for k, t in enumerate((F.col("text"), F.col("_edited"), F.lit(None).cast("string")))))
    texts = rows.select(*keys, *carried, F.explode(both).alias("_b"))
    found = texts.select(*keys, *carried, F.col("_b.kind").alias("_kind"), F.explode_outer(words(F.col("_b.text"))).alias("_w")).where("_kind = 2 or _w <> ''")
    found = found.withColumn("term", F.when(F.col("_w").isNotNull(), F.xxhash64("_w")))
    bags = found.groupBy(*keys, "term").agg(*(F.count(F.when((F.col("_kind") == k) & F.col("_w").isNotNull(), 1)).alias(f"_n{k}") for k in (0, 1)), *(F.max(c).alias(c) for c in carried))
    sampled = samples(bags, keys, {"_n0": "own", "_n1": "changed"}, carried, count)
    out = sampled.withColumn("following", F.lead("own").over(Window.partitionBy("range").orderBy("seq"))).where(~F.col("later"))
    return out.select(
        "doc_id", "n_chars", F.concat(*(F.lpad(F.lower(F.hex(q)), 16, "0") for q in quarters)).alias("edited_sha256"), as_text(F.col("own"), count).alias("fingerprint"), as_text(F.col("changed"), count).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("changed")).alias("near_edited"), likeness(F.col("own"), F.col("following")).alias("near_next"),
    )
