"""Times the experiment's questions by every method compared; prints one JSON line.

BENCH_SF_DIR (data), BENCH_CPUS (local cores), BENCH_RUNS (runs of each query, the mean counts).
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

PAIRS = {  # slower method / faster method, as ratios
    "w01 document": ("w01_document", "w01"), "w02 document": ("w02_document", "w02"),
    "w03 ledger over snapshot": ("w03", "w03_snapshot"), "w03 row versions": ("w03_rowversion", "w03"), "w03 document": ("w03_document", "w03"), "w03 xml": ("w03_xml", "w03"),
    "w04 ledger over snapshot": ("w04", "w04_snapshot"), "w04 row versions": ("w04_rowversion", "w04"), "w04 document": ("w04_document", "w04"),
    "w05 row versions": ("w05_rowversion", "w05"), "w06 row versions": ("w06_rowversion", "w06"),
    "w07 scan": ("w07_scan", "w07"), "w08 scan": ("w08_scan", "w08"), "w09 scan": ("w09_scan", "w09"), "w10 scan": ("w10_scan", "w10"), "w10 all pairs": ("w10_allpairs", "w10_tips"),
    "w11 scan": ("w11_scan", "w11"), "w12 scan": ("w12_scan", "w12"), "w13 scan": ("w13_scan", "w13_none"), "w13 tips": ("w13", "w13_none"), "w14 scan": ("w14_scan", "w14_none"), "w14 tips": ("w14", "w14_none"),
    "w15 unpruned": ("w15_opt_none", "w15"), "w15 constraints": ("w15_opt_none", "w15_opt_constraints"), "w16 unpruned": ("w16_opt_none", "w16"), "w16 constraints": ("w16_opt_none", "w16_opt_constraints"),
    "w22 scan": ("w22_scan", "w22"),
}


def main() -> None:
    cpus, folder = os.environ.get("BENCH_CPUS", "8"), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    runs = int(os.environ.get("BENCH_RUNS", "3"))
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.driver.memory", "6g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from schemahist import registry
    from schemahist.workloads import fixtures, measure

    began = time.perf_counter()
    fixtures.archive(spark, folder)
    built = time.perf_counter() - began
    names = list(dict.fromkeys(n for pair in PAIRS.values() for n in pair))
    for n in names:  # stores are built and code is compiled before anything is timed
        measure.run(registry.QUERIES[n](spark, folder))
    times = {n: measure.timed(lambda: registry.QUERIES[n](spark, folder), runs) for n in names}  # noqa: B023
    latency = measure.rewrite_latency(measure.long_chain())
    slow = measure.rewrite_latency(measure.long_chain(), compose=False, distances=[170])
    print(
        json.dumps(
            {
                "metric": "mean time of all workload queries, summed",
                "value": round(sum(t.mean for t in times.values()), 3),
                "unit": "sec",
                "queries": {n: round(t.mean, 4) for n, t in times.items()},
                "std": {n: round(t.std, 4) for n, t in times.items()},
                "ratios": {n: round(measure.ratio(times[a], times[b]), 2) for n, (a, b) in PAIRS.items()},
                "rewrite_ms_worst": round(max(ms for _, ms in latency), 3),
                "rewrite_ms_replayed_170": round(slow[0][1], 3),
                "archive_build_s": round(built, 1),
                "sf": folder.rstrip("/").rsplit("sf", 1)[-1],
            }
        )
    )


if __name__ == "__main__":
    main()
