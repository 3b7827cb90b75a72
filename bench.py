"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINES = (
    "margins_docs", "doc_ids_hash", "sketch_rate_floor", "sketch_prefiltered", "exact_tables_docs", "sample_tables_docs", "candidate_pairs", "est_mle", "est_mle_approx",
    "estimate_all_methods", "assoc_from_sketch", "top_pairs", "topk_agreement", "precision_recall", "mc_mse", "large_mae", "large_experiment", "large_topk_agreement", "mc_many_replicates", "assoc_basket", "near_duplicates", "plans_executed",
)


def accuracy(spark: SparkSession) -> dict:
    """What the experiments report, beside the times: gains of the likelihood estimate and agreement of rankings."""
    from pyspark.sql import functions as F

    from cooccur.plans import evaluation

    errors = evaluation.mc_many_replicates(spark, SF_DIR).where("rate in (0.01, 0.02, 0.1)")
    rows = errors.groupBy("rate", "method").agg(F.avg("rmse_over_a").alias("e")).collect()
    by = {(r.rate, r.method): r.e for r in rows}
    out = {f"gain_mle_over_mf_at_{rate}": round(1 - by[rate, "mle"] / by[rate, "mf"], 3) for rate in (0.01, 0.02, 0.1)}
    out["approx_over_exact_at_0.1"] = round(by[0.1, "mle_approx"] / by[0.1, "mle"], 3)
    pick = evaluation.topk_agreement(spark, SF_DIR).where("k in (20, 200)").collect()
    return out | {f"top{r.k}_agreement": r.agreement for r in pick}


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from cooccur import catalogue

    queries, times = catalogue.queries(), {}
    queries["margins_docs"](spark, SF_DIR).write.format("noop").mode("overwrite").save()  # starts the executors
    for name in HEADLINES:
        began = time.perf_counter()
        queries[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - began, 3)
    out = {"metric": "total seconds of headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("sf", 1)[-1], "accuracy": accuracy(spark)}
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
