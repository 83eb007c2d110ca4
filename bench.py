"""Headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os

from pyspark.sql import SparkSession

from sharedclust import workloads as W

HEADLINE = ("w4_records_2", "w8_records_2", "w3_tasks_2", "w3_tasks_5", "w4_mixedk_2", "w4_mixedk_5", "w5_k_40_60", "w5_k_40_200", "w5_k_100_200", "w6_manyk_5", "w8_attrs_2", "w8_attrs_6")


def main() -> None:
    folder, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.files.maxPartitionBytes", "2m")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    chosen = [w for w in W.all_workloads() if w.name in HEADLINE]
    W.run(spark, folder, chosen[2])  # code is compiled and workers are started before anything is timed
    seconds, gains = {}, {}
    for w in chosen:
        found = W.run(spark, folder, w)
        seconds |= {f"{w.name}.{m}": s for m, s in found["seconds"].items()}
        gains[w.name] = {k: v for k, v in found.items() if k not in ("workload", "seconds")}
    total = sum(s for k, s in seconds.items() if k.endswith((".joint", ".hybrid", ".joint_records")))
    # Eight times the points: more work than overhead. It stands beside the total, which keeps its meaning.
    for name, runs in W.size_series(spark, folder, 1, (8,), ("isolated", "scan_merged", "joint", "hybrid", "scan_merged_records", "joint_records"))["runs"].items():
        seconds |= {f"{name}.{m}": s for m, s in runs.items()}
        for end, shared in (("", min(runs["joint"], runs["hybrid"])), ("_records", runs["joint_records"])):
            gains.setdefault(name, {})[f"gain_over_scan_merged{end}"] = round(1 - shared / runs[f"scan_merged{end}"], 3)
        gains[name]["gain_over_isolated"] = round(1 - min(runs["joint"], runs["hybrid"]) / runs["isolated"], 3)
    print(json.dumps({"metric": "shared k-means, three iterations, joint and hybrid modes", "value": round(total, 3), "unit": "sec", "queries": seconds, "gains": gains, "sf": os.path.basename(folder.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
