"""Headline queries, timed: prints one JSON line.  BENCH_SF_DIR and BENCH_CPUS choose the tables and the cores."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from gridrules import catalogue  # noqa: E402

HEADLINE = [
    "basket_mixed",
    "item_support",
    "pair_support",
    "frequent_itemsets",
    "rules_closure",
    "local_votes_conf",
    "scan_votes_step",
    "tree_vote_verdict",
    "kernel_vote_verdict",
    "gated_vote_verdict",
    "sealed_vote_verdict",
    "sealed_vote_encrypted",
    "plain_miner_solution",
    "sealed_miner_solution",
    "gate_answered_only",
    "k_ttp_nested",
    "baseline_perturbed",
    "scalability_sweep",
    "k_sweep",
]


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    seconds = {}
    for name in HEADLINE:
        began = time.time()
        catalogue.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 2)
    began = time.time()
    scans = {r["method"]: r["scans"] for r in catalogue.QUERIES["steps_to_recall"](spark, sf_dir).collect()}
    seconds["steps_to_recall"] = round(time.time() - began, 2)
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")), "scans_to_90": scans}))


if __name__ == "__main__":
    main()
