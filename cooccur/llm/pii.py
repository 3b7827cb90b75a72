"""Personal data by candidate gradient boosting (operator 1), in DataFrame operations only.

Four strict patterns with checks (addresses of mail and of hosts, card and phone
numbers) give the base spans, which always stay. Generators with high recall
propose further spans, which may overlap one another and the base. Each
candidate has features of its format (generator, length, digits, letters,
separators) and of its context (words and quotes before it). Boosted trees are
fitted to the candidates' feature histogram, whose size is the product of the
feature's bins however large the input is. Labels come from signals that no
feature has: an address written with "at" must be a mail address once that is
replaced, and end in letters; a number must pass check digits, be an
international number, or be grouped as national ones are; a secret must go to
and fro between digits and letters. So the trees learn which formats and
contexts such candidates have, and find others alike. The threshold is
calibrated on a fifth of the documents, by a hash of the id, that the trees
weren't fitted on: the lowest at which the share of positives among those
selected reaches `precision`.
Selected candidates that overlap no base span and no earlier, longer selection
are added. The trees become one expression, so both passes are projections.

Spans count code points, their ends are exclusive. Texts are marked by a
replacement with control characters, which are first replaced in the text by
another one, so lengths and matches stay as they are.

Defined cases: a null text is empty and has no spans; without candidates, or
with labels of one kind only, nothing is added; repeated rows are rows of their
own; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cooccur.llm.common import cut, text_of

#: Kinds in order, with patterns (fixed formats). Runs are possessive and begin at their first character, or where the last match ended.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9]++(?:[ -][0-9]++)*+",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
GENERATORS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++ ?[\[(]at[\])] ?[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "number": r"(?<![0-9A-Za-z.+-])\+?\(?[0-9][0-9 ().-]{6,28}[0-9](?![0-9A-Za-z])",
    "secret": r"(?<![A-Za-z0-9_/+=-])[A-Za-z0-9_/+=-]{16,}+",
}
SECRET_NAME = r"(?i)(?:token|secret|password|passwd|pwd|api[_ -]?key|access[_ -]?key|key)[\"']? ?[=:] ?[\"']?$"
CONTACT_NAME = r"(?i)(?:phone|tel|call|fax|mobile|card|visa|iban|account|ssn|mail|ip)[^A-Za-z0-9]{0,4}$"
#: What labels look for: a mail address's written form of @, groups of a national number, changes between digits and letters.
WRITTEN_AT, NATIONAL, CHANGES = r" ?[\[(]at[\])] ?", r"^\(?0?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}$", 6
#: Characters before a candidate that are its context, boosting rounds, learning rate, share of positives to reach.
CONTEXT, ROUNDS, LEARNING, PRECISION = 24, 30, 0.3, 0.98
OPEN, CLOSE, SPARE = "\x01", "\x02", "\x03"
#: One document in so many calibrates the threshold.
FOLDS = 5
FEATURES = ("generator", "length", "digits", "letters", "hex", "separators", "context", "quoted")


def marked(text: Column, pattern: str) -> Column:
    return F.regexp_replace(text, f"({pattern})", f"{OPEN}$1{CLOSE}")


def spans(marks: Column) -> Column:
    """start, end, text of the marked parts, in order."""
    parts = F.split(marks, OPEN)
    kind = "array<struct<start:int,end:int,text:string>>"
    start = F.struct(F.length(F.element_at(parts, 1)).alias("pos"), F.array().cast(kind).alias("out"))

    def add(acc: Column, part: Column) -> Column:
        found = F.substring_index(part, CLOSE, 1)
        own = F.struct(acc["pos"].alias("start"), (acc["pos"] + F.length(found)).alias("end"), found.alias("text"))
        return F.struct((acc["pos"] + F.length(part) - 1).alias("pos"), F.concat(acc["out"], F.array(own)).alias("out"))

    return F.when(F.contains(marks, F.lit(OPEN)), F.aggregate(F.slice(parts, 2, F.size(parts)), start, add, lambda acc: acc["out"])).otherwise(F.array().cast(kind))


def digits_of(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    def add(total: Column, k: Column) -> Column:
        d = F.substring(F.reverse(digits), k, F.lit(1)).cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return total + F.when(k % 2 == 0, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add) % 10 == 0


def holds(kind: str, text: Column) -> Column:
    """The check of a base kind."""
    digits = digits_of(text)
    if kind == "ip":
        return text.rlike(r"^(?:0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])(?:\.|$)){4}$")
    if kind == "card":
        return F.length(digits).between(14, 19) & luhn(digits)
    if kind == "phone":
        return F.length(digits).between(10, 15)
    return F.lit(True)


def _label(kind: int, text: Column) -> Column:
    """Whether a candidate shows, by what no feature has, that it is personal."""
    if kind == 0:
        return F.regexp_replace(text, WRITTEN_AT, "@").rlike(r"^[A-Za-z0-9._%+-]{2,}@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,24}$")
    if kind == 1:
        return holds("card", text) | (F.startswith(text, F.lit("+")) & holds("phone", text)) | text.rlike(NATIONAL)
    return F.regexp_count(text, F.lit("(?<=[0-9])(?=[A-Za-z])|(?<=[A-Za-z])(?=[0-9])")) >= CHANGES


def _candidate(kind: int, text: Column, span: Column, base: Column) -> Column:
    own, digits = span["text"], digits_of(span["text"])
    n = F.length(own)
    before = F.substring(text, F.greatest(F.lit(1), span["start"] - CONTEXT + 1), F.least(F.lit(CONTEXT), span["start"]))
    share = F.floor(4 * F.length(digits) / n).cast("int")
    return F.struct(
        span["start"].alias("start"), span["end"].alias("end"), F.lit(list(GENERATORS)[kind]).alias("kind"),
        F.lit(kind).alias("generator"), F.least(F.lit(7), F.floor(n / 6)).cast("int").alias("length"), share.alias("digits"), own.rlike("[A-Za-z]").cast("int").alias("letters"), own.rlike("^[0-9a-f]+$").cast("int").alias("hex"),
        F.least(F.lit(3), n - F.length(F.regexp_replace(own, "[ ().-]", ""))).cast("int").alias("separators"), F.when(before.rlike(SECRET_NAME), 1).when(before.rlike(CONTACT_NAME), 2).otherwise(0).alias("context"), before.rlike("[\"']$").cast("int").alias("quoted"),
        _label(kind, own).cast("int").alias("label"), F.exists(base, lambda b: (b["start"] < span["end"]) & (span["start"] < b["end"])).alias("taken"),
    )


def detected(docs: DataFrame, keep_text: bool = False) -> DataFrame:
    """doc_id, fold, base (spans with kind), candidates (spans with features, label and whether base spans overlap) and, if asked for, text.

    One pass over the texts.
    """
    text = F.translate(text_of(docs), OPEN + CLOSE, SPARE * 2)
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text.alias("text"))
    marks = rows.select("*", *(marked(F.col("text"), p).alias(f"b_{k}") for k, p in BASE.items()), *(marked(F.col("text"), p).alias(f"g_{k}") for k, p in GENERATORS.items()))
    found = marks.select("doc_id", "text", *(spans(F.col(f"b_{k}")).alias(f"b_{k}") for k in BASE), *(spans(F.col(f"g_{k}")).alias(f"g_{k}") for k in GENERATORS))

    def kept(order: int, kind: str) -> Column:
        good = F.filter(F.col(f"b_{kind}"), lambda s: holds(kind, s["text"]))
        return F.transform(good, lambda s: F.struct(s["start"].alias("start"), F.lit(order).alias("order"), s["end"].alias("end"), F.lit(kind).alias("kind")))

    based = found.withColumn("base", F.array_sort(F.concat(*(kept(k, kind) for k, kind in enumerate(BASE)))))

    def proposed(order: int, kind: str) -> Column:
        return F.transform(F.col(f"g_{kind}"), lambda s: _candidate(order, F.col("text"), s, F.col("base")))

    proposals = [proposed(k, kind) for k, kind in enumerate(GENERATORS)]
    fold = F.when(F.pmod(F.xxhash64("doc_id"), F.lit(FOLDS)) == 0, 1).otherwise(0).alias("fold")
    return based.select("doc_id", fold, "base", F.concat(*proposals).alias("candidates"), *(["text"] if keep_text else []))


@dataclass(frozen=True)
class Tree:
    """A split on two features: left and right leaves of each half."""

    feature: str
    at: int
    low: tuple[str, int, float, float]
    high: tuple[str, int, float, float]

    def value(self, row: dict) -> float:
        feature, at, left, right = self.low if row[self.feature] <= self.at else self.high
        return left if row[feature] <= at else right

    def expression(self, c: Column) -> Column:
        half = lambda h: F.when(c[h[0]] <= h[1], F.lit(h[2])).otherwise(F.lit(h[3]))
        return F.when(c[self.feature] <= self.at, half(self.low)).otherwise(half(self.high))


def _stump(rows: list[dict], grads: list[tuple[float, float]]) -> tuple[float, tuple[str, int, float, float]]:
    """Best split by second-order gain."""
    g, h = sum(x for x, _ in grads), sum(x for _, x in grads)
    best = (0.0, (FEATURES[0], 10**6, LEARNING * g / (h + 1), 0.0))
    for feature in FEATURES:
        by: dict[int, list[float]] = {}
        for row, (a, b) in zip(rows, grads, strict=True):
            own = by.setdefault(row[feature], [0.0, 0.0])
            own[0] += a
            own[1] += b
        left = [0.0, 0.0]
        for at in sorted(by)[:-1]:
            left = [left[0] + by[at][0], left[1] + by[at][1]]
            right = [g - left[0], h - left[1]]
            gain = left[0] ** 2 / (left[1] + 1) + right[0] ** 2 / (right[1] + 1) - g * g / (h + 1)
            if gain > best[0]:
                best = (gain, (feature, at, LEARNING * left[0] / (left[1] + 1), LEARNING * right[0] / (right[1] + 1)))
    return best


def boost(histogram: list[dict], rounds: int = ROUNDS) -> tuple[list[Tree], float]:
    """Trees of depth two fitted on the histogram's fold 0 (features, n, positives), and the threshold of their sum calibrated on fold 1."""
    ordered = sorted(histogram, key=lambda r: (r["fold"], *(r[f] for f in FEATURES)))
    rows, others = ([r for r in ordered if r["fold"] == k] for k in (0, 1))
    if not any(r["positives"] for r in rows) or all(r["positives"] == r["n"] for r in rows):
        return [], math.inf
    sums, trees = [0.0] * len(rows), []
    for _ in range(rounds):
        p = [1 / (1 + math.exp(-max(-30.0, min(30.0, s)))) for s in sums]
        grads = [(r["positives"] - r["n"] * q, r["n"] * q * (1 - q)) for r, q in zip(rows, p, strict=True)]
        _, (feature, at, _, _) = _stump(rows, grads)
        halves = []
        for low in (True, False):
            own = [k for k, r in enumerate(rows) if (r[feature] <= at) == low]
            halves.append(_stump([rows[k] for k in own], [grads[k] for k in own])[1])
        trees.append(Tree(feature, at, *halves))
        sums = [s + trees[-1].value(r) for s, r in zip(sums, rows, strict=True)]
    threshold, n, good = math.inf, 0, 0
    for s, r in sorted(((sum(t.value(r) for t in trees), r) for r in others), key=lambda x: -x[0]):
        n, good = n + r["n"], good + r["positives"]
        if good >= PRECISION * n and s > 0:
            threshold = s
    return trees, threshold - 1e-9


def histogram(found: DataFrame) -> list[dict]:
    """Distinct feature vectors of both folds with counts: at most twice the product of the features' bins."""
    c = found.select("fold", F.explode("candidates").alias("c"))
    rows = c.groupBy("fold", *(F.col(f"c.{f}").alias(f) for f in FEATURES)).agg(F.count("*").alias("n"), F.sum("c.label").alias("positives"))
    return [r.asDict() for r in rows.collect()]


def redactions(docs: DataFrame, trees: tuple[list[Tree], float] | None = None, keep_text: bool = False) -> DataFrame:
    """doc_id, base, spans (and text): base spans, and all spans with those that the trees select."""
    found = detected(docs, keep_text)
    if trees is None:
        found = cut(found)
        trees = boost(histogram(found))
    ensemble, threshold = trees

    def chosen(c: Column) -> Column:
        total = F.lit(0.0)
        for tree in ensemble:
            total = total + tree.expression(c)
        return ~c["taken"] & (total >= F.lit(threshold if math.isfinite(threshold) else 1e300))

    kind = "array<struct<start:int,order:int,end:int,kind:string>>"
    picked = F.transform(F.filter("candidates", chosen), lambda c: F.struct(c["start"].alias("start"), (c["generator"] + len(BASE)).alias("order"), c["end"].alias("end"), c["kind"].alias("kind")))

    def apart(acc: Column, s: Column) -> Column:
        free = (F.size(acc) == 0) | (F.element_at(acc, -1)["end"] <= s["start"])
        return F.when(free, F.concat(acc, F.array(s))).otherwise(acc)

    longest = F.array_sort(picked, lambda a, b: F.when(a["start"] != b["start"], a["start"] - b["start"]).otherwise(b["end"] - a["end"]))
    added = F.when(F.size(picked) == 0, F.array().cast(kind)).otherwise(F.aggregate(longest, F.array().cast(kind), apart))
    return found.select("doc_id", "base", F.array_sort(F.concat(F.col("base"), added)).alias("spans"), *(["text"] if keep_text else []))


def listed(spans_: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(spans_, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def summary(docs: DataFrame) -> DataFrame:
    """doc_id, number of base spans of each kind, the base spans' digest, all spans and their number."""
    out = redactions(docs)

    def count(kind: str) -> Column:
        return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return out.select("doc_id", *map(count, BASE), F.sha2(listed(F.col("base")).cast("binary"), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"), F.size("spans").cast("long").alias("n_spans"))


def redacted(docs: DataFrame, mask: str = "[{}]") -> DataFrame:
    """doc_id, text with every span replaced by its kind; a row for each row."""
    out = redactions(docs, keep_text=True)
    start = F.struct(F.lit(0).alias("pos"), F.lit("").alias("out"))

    def add(acc: Column, s: Column) -> Column:
        kept = F.substring(F.col("text"), acc["pos"] + 1, F.greatest(F.lit(0), s["start"] - acc["pos"]))
        masked = F.when(s["start"] >= acc["pos"], F.concat(acc["out"], kept, F.format_string(mask.replace("{}", "%s"), s["kind"]))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["pos"], s["end"]).alias("pos"), masked.alias("out"))

    text = F.aggregate("spans", start, add, lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["pos"] + 1, F.length("text"))))
    return out.select("doc_id", text.alias("text"))
