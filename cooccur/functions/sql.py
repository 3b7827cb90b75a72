"""Functions for SQL users, and the few places where Python is needed."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: name(arguments) -> body; Spark inlines these into the plan of the calling query.
SQL_FUNCTIONS = {
    "assoc_cosine(a DOUBLE, fx BIGINT, fy BIGINT)": "a / sqrt(CAST(fx AS DOUBLE) * fy)",
    "assoc_resemblance(a DOUBLE, fx BIGINT, fy BIGINT)": "a / (fx + fy - a)",
    "assoc_independence(fx BIGINT, fy BIGINT, d BIGINT)": "CAST(fx AS DOUBLE) * fy / d",
    "assoc_margin_free(s11 BIGINT, n BIGINT, d BIGINT)": "CAST(d AS DOUBLE) / n * s11",
    "assoc_mle_approx(s11 BIGINT, s10 BIGINT, s01 BIGINT, fx BIGINT, fy BIGINT)": """
        CASE WHEN 2 * s11 + s10 + s01 = 0 THEN NULL WHEN s11 = 0 THEN 0D ELSE
        4D * s11 * fx * fy / ((CAST(fx AS DOUBLE) * (2 * s11 + s01) + CAST(fy AS DOUBLE) * (2 * s11 + s10))
            + sqrt(greatest(0D, power(CAST(fx AS DOUBLE) * (2 * s11 + s01) + CAST(fy AS DOUBLE) * (2 * s11 + s10), 2) - 8D * (2 * s11 + s10 + s01) * s11 * fx * fy))) END""",
}


def register(spark: SparkSession) -> None:
    """Create the functions for this session."""
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS DOUBLE RETURN {body}")


def bottom_s_udaf(s: int):
    """Grouped aggregate in Arrow batches: the s smallest numbers, joined by commas."""

    @F.pandas_udf(T.StringType())
    def bottom(rid: pd.Series) -> str:
        return ",".join(map(str, np.sort(rid.to_numpy())[:s]))

    return bottom


def bottom_s_native(post: DataFrame, s: int, salts: int = 16) -> DataFrame:
    """term, ids: the same natively on two levels, so no task ever holds a whole list of a frequent word."""
    salted = post.withColumn("_salt", F.pmod(F.xxhash64("rid"), F.lit(salts)))
    local = salted.withColumn("rn", F.row_number().over(Window.partitionBy("term", "_salt").orderBy("rid"))).where(F.col("rn") <= s)
    return local.groupBy("term").agg(F.slice(F.sort_array(F.collect_list("rid")), 1, s).alias("ids"))


@F.udtf(returnType="n bigint, nx bigint, ny bigint, s11 bigint, s10 bigint, s01 bigint, s00 bigint")
class SampleTable:
    """The sample table of two sketches as a table function: SELECT * FROM pairs, LATERAL sample_table(ix, iy)."""

    def eval(self, ix: list, iy: list):
        if not ix or not iy:
            return
        n = min(max(ix), max(iy))
        x, y = {i for i in ix if i <= n}, {i for i in iy if i <= n}
        s11 = len(x & y)
        yield n, len(x), len(y), s11, len(x) - s11, len(y) - s11, n - len(x) - len(y) + s11
