"""Headline timings: prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the data and the cores."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = (
    "distinct_by_flag", "threshold_count_by_flag", "distinct_threshold", "bottom_k_prefiltered", "halving_distinct", "frequency_bottom_k",
    "setops_threshold", "jaccard_segments", "cosample_join", "trajectory_events", "median_distinct_mulmodprime", "median_distinct_permtab",
)


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from tallysieve import lab, workloads
    from tallysieve.sources.tables import key_set

    seconds = {}
    for name in HEADLINE:
        workloads.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        began = time.perf_counter()
        workloads.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    # time of one experiment by family, net of the scan, as a ratio to one tabulation sketch; and the worst error over seeds beside it
    least, runs = int(os.environ.get("BENCH_KEYS", "5000000")), int(os.environ.get("BENCH_RUNS", "10"))
    families, n = {}, 0
    plans = (
        ("bottom_k", False, lab.SINGLE, lambda n: 3500), ("bottom_k_random", True, (lab.Setting("permtab"), lab.Setting("mulshift", 5), lab.Setting("mulmodprime", 5)), lambda n: 3500),
        ("threshold", False, lab.SINGLE, lambda n: 8e-4), ("threshold_random", True, (lab.Setting("permtab"), lab.Setting("mulshift", 5), lab.Setting("mulmodprime", 5)), lambda n: 0.16),
    )
    for label, random_keys, settings, size in plans:
        rows = workloads._times(spark, SF_DIR, label.removesuffix("_random"), random_keys, settings, size, least, runs).collect()
        base = max(rows[0].net, 1e-9)
        for r in rows:
            n = r["keys"]
            families[f"{label}/{r.family}"] = {"seconds": round(r.seconds, 3), "net": round(r.net, 3), "ns_per_key": round(r.ns_per_key, 2), "to_permtab": round(r.net / base, 2)}
    held = key_set(spark, SF_DIR, "customers")
    worst = {r.family: round(r.max_abs, 4) for r in lab.error_stats(lab.trials(spark, held, "threshold", 0.548, 1000, lab.SINGLE)).collect()}
    print(json.dumps({"metric": "headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF_DIR.rstrip("/")), "keys": n, "runs": runs, "families": families, "worst_error_1000_seeds": worst}))


if __name__ == "__main__":
    main()
