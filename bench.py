"""Headline queries, timed.  Prints one JSON line; ``--experiments`` prints the experiment rows instead.

BENCH_SF_DIR (default /root/testdata/sf0.1) names the tables, BENCH_CPUS the cores."""

from __future__ import annotations

import json
import os
import sys
import time
from dataclasses import replace

from pyspark.sql import SparkSession

HEADLINE = (
    "pair_rule_matrix", "focus_occ_star", "focus_occ_coitem", "focus_occ_path", "focus_occ_static", "focus_occ_cycle", "match_words", "match_runs",
    "minimal_occurrences", "minimal_by_theta", "case_shift_rule", "case_trend_rule", "trade_rule_quarter", "attack_rule", "social_rule",
    "mine_b1", "mine_unpruned_b1", "mine_pairwise_b1", "mine_isolated_b1", "mine_ship_b1", "prediction_rate",
)


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    directory = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    from eventrules import catalog, experiments

    if "--experiments" in sys.argv:
        for name, rows in experiments.all_experiments(spark, directory):
            for row in rows:
                print(json.dumps({"experiment": name} | row), flush=True)
        return
    queries, took = catalog.queries(), {}
    catalog.entry(spark, directory).count()  # starts the JVM's compilers
    for name in HEADLINE:
        began = time.monotonic()
        queries[name](spark, directory).write.format("noop").mode("overwrite").save()
        took[name] = round(time.monotonic() - began, 3)
    found = experiments.problems(spark, directory)
    activity, trade = found["activity"], found["trade"]
    cases = {
        "activity_b3": (activity, ("interleaved", "unpruned", "mine-then-pair", "isolated, parallel")),
        "trade_b3": (trade, ("interleaved", "unpruned", "mine-then-pair")),
        # a job per snapshot and batch: one small problem shows it
        "trade_b1": (replace(trade, b=1), ("interleaved", "isolated", "isolated, parallel")),
    }
    verified = {}
    for dataset, (problem, names) in cases.items():
        experiments.MINERS["interleaved"](replace(problem, b=1))  # warms what all miners share
        for name in names:
            seconds, out = experiments.timed(lambda m=experiments.MINERS[name], p=problem: m(p))
            took[f"{dataset}_{name}"] = round(seconds, 3)
            verified[f"{dataset}_{name}"] = [out.stats.events_verified, out.stats.rules_validated, len(out.rules)]
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(directory.rstrip("/")), "verified_validated_rules": verified}))


if __name__ == "__main__":
    main()
