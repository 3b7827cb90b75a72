"""Near-duplicates by sketches: bounds from bitmaps hold, and pairs that only share rare words aren't fetched."""

import random

import duckdb
from pyspark.sql import functions as F

import __spark_entry__ as driver
from cooccur.operators import resemblance


def test_bitmaps_never_rule_out_what_is_shared(spark):
    random.seed(5)
    rows = []
    for k in range(400):
        x = random.sample(range(1 << 60), random.randrange(1, 65))
        y = random.sample(x, random.randrange(len(x) + 1)) + random.sample(range(1 << 60), random.randrange(1, 30))
        rows.append((x, y[:64]))
    both = spark.createDataFrame(rows, "x array<long>, y array<long>")
    bound = resemblance.most_shared(F.size("x"), resemblance.bitmap(F.col("x")), F.size("y"), resemblance.bitmap(F.col("y")))
    found = both.select("x", "y", bound.alias("b")).collect()
    assert all(r.b >= 2 * len({*r.x} & {*r.y}) for r in found)
    assert sum(r.b <= 2 * len({*r.x} & {*r.y}) + 30 for r in found) > 300


def _docs(folder) -> str:
    random.seed(9)
    words = ["".join(random.choices("abcdefghij", k=7)) for _ in range(3000)]
    texts = [" ".join(random.choices(words, k=120)) for _ in range(150)]
    texts += [t + " " + " ".join(random.choices(words, k=random.randrange(30))) for t in texts[:60]] + texts[:9] + texts[:4] + ["", " ", "one", "one", "one two"]
    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?)", list(enumerate(texts)))
    con.execute(f"COPY documents TO '{folder}/documents.parquet' (FORMAT parquet)")
    return con


def test_pairs_are_those_of_the_sql(spark, tmp_path):
    con = _docs(tmp_path)
    wanted = sorted(con.execute(driver.oracle_sql()["near_duplicates"]).fetchall())
    found = sorted(map(tuple, driver.queries()["near_duplicates"](spark, str(tmp_path)).collect()))
    assert found == wanted and len(found) > 50


def test_sketches_are_fetched_for_few_pairs(spark, tmp_path, monkeypatch):
    """Texts of one vocabulary meet in many hashes; what is scored is hardly more than what is found."""
    _docs(tmp_path)
    docs, scored = spark.read.parquet(f"{tmp_path}/documents.parquet"), spark.sparkContext.accumulator(0)
    count = F.udf(lambda v: (scored.add(1), v)[1], "double").asNondeterministic()
    monkeypatch.setattr(resemblance, "resemblance_of", lambda x, y, s, f=resemblance.resemblance_of: count(f(x, y, s)))
    found = resemblance.near_duplicates(docs).collect()
    assert scored.value <= 2 * len(found)
