"""Small published inputs, as frames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Two postings lists over 36 documents, of which the first seven numbers are the sketches (fixed values).
WORKED_X = [3, 4, 7, 9, 10, 15, 18, 19, 24, 25, 28]
WORKED_Y = [2, 4, 5, 8, 15, 19, 21, 24, 27, 28, 31]
WORKED_DOCUMENTS, WORKED_SIZE = 36, 7

#: Hits of four query words and of their pairs (fixed values).
HITS = {"wA": 88_200_000, "wB": 37_300_000, "wC": 4_030_000, "wD": 3_480_000}
PAIR_HITS = {("wB", "wC"): 1_220_000, ("wA", "wB"): 708_000, ("wC", "wD"): 504_000, ("wA", "wD"): 171_000, ("wB", "wD"): 132_000, ("wA", "wC"): 120_000}

#: Document frequencies of four words among 65,536 pages, and their joint frequencies (fixed values).
FOUR_DOCUMENTS = 65_536
FOUR_MARGINS = {"w1": 27_633, "w2": 17_396, "w3": 10_791, "w4": 5_327}
FOUR_JOINTS = {("w1", "w2"): 13_517, ("w1", "w3"): 7_221, ("w1", "w4"): 3_682, ("w2", "w3"): 5_781, ("w2", "w4"): 3_029, ("w3", "w4"): 1_949}
FOUR_SHARES = [f / FOUR_DOCUMENTS for f in FOUR_MARGINS.values()]


def worked_postings(spark: SparkSession) -> DataFrame:
    """term, rid."""
    return spark.createDataFrame([("x", i) for i in WORKED_X] + [("y", i) for i in WORKED_Y], "term string, rid long")


def hits_table(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """(term, f) and (x, y, a)."""
    pairs = [(*sorted(p), a) for p, a in PAIR_HITS.items()]
    return spark.createDataFrame(list(HITS.items()), "term string, f long"), spark.createDataFrame(pairs, "x string, y string, a long")


def four_words(spark: SparkSession) -> DataFrame:
    """x, y, fx, fy, D, a."""
    rows = [(x, y, FOUR_MARGINS[x], FOUR_MARGINS[y], FOUR_DOCUMENTS, a) for (x, y), a in FOUR_JOINTS.items()]
    return spark.createDataFrame(rows, "x string, y string, fx long, fy long, D long, a long")


def rate_curve(spark: SparkSession) -> DataFrame:
    """x, D, fx, fy, a of the analysis of rates: three frequencies relative to D, at five sizes of the collection."""
    rows = [(f"D/{k}", d, d / k, d / k / 10, d / k / 200) for d in (10**6, 10**7, 10**8, 10**9, 10**10) for k in (100, 1000, 10_000)]
    return spark.createDataFrame(rows, "setting string, D long, fx double, fy double, a double")
