"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

``queries`` holds the median of the warm runs of each query in seconds, ``work`` rows and
characters a second of the same runs.
"""

import json
import os
import statistics
import time

from pyspark.sql import SparkSession

from groupreview.plans.workloads import ENTRIES

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
QUERIES = (
    "sig_vectors", "sig_vectors_native64", "near_duplicate_groups_90", "near_duplicate_groups_50", "exact_groups", "documents_census", "cluster_precision_light_j16_50", "regroup_seed", "mail_segments",
    "thread_members", "thread_tree", "thread_prf_near_100", "thread_prf_subject_100", "concepts_consolidated", "naive_bayes_prf", "keyword_candidates", "search_boolean",
)
RUNS = int(os.environ.get("BENCH_RUNS", "1"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("groupreview-bench").config("spark.driver.memory", "12g")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS))).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    n, chars = spark.read.parquet(f"{SF_DIR}/documents.parquet").selectExpr("count(*)", "sum(n_chars)").first()
    seconds = {}
    for name in QUERIES:
        took = []
        for _ in range(1 + RUNS):
            began = time.time()
            ENTRIES[name][0](spark, SF_DIR).write.format("noop").mode("overwrite").save()
            took.append(time.time() - began)
        seconds[name] = round(statistics.median(took[1:]), 3)
    work = {q: {"docs_per_s": round(n / seconds[q]), "chars_per_s": round(chars / seconds[q])} for q in ("sig_vectors", "sig_vectors_native64", "near_duplicate_groups_50")}
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf"), "work": work}))


if __name__ == "__main__":
    main()
