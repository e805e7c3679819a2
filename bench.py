"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import contextlib
import json
import os
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = (
    "explained_answers",
    "explained_inherited",
    "explained_independent",
    "answers_two_keywords",
    "answers_ambiguous",
    "answers_self_relation",
    "answers_long_path",
    "explained_suppliers",
    "projected_level_rank",
    "topk_running",
    "pruning_counts",
    "profile_from_orders",
    "growth_joins",
    "greedy_against_exact",
    "pruning_and_overhead",
)


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    with contextlib.redirect_stdout(sys.stderr):
        spark = (
            SparkSession.builder.master(f"local[{cpus}]")
            .config("spark.sql.shuffle.partitions", cpus)
            .config("spark.ui.enabled", "false")
            .config("spark.sql.session.timeZone", "UTC")
            .config("spark.driver.memory", "8g")
            .getOrCreate()
        )
        spark.sparkContext.setLogLevel("ERROR")
        from prefsearch.queries import QUERIES

        QUERIES["fk_orphans"](spark, sf_dir).collect()  # warms the JVM
        took, growth = {}, []
        for name in HEADLINE:
            began = time.perf_counter()
            df = QUERIES[name](spark, sf_dir)
            if name == "growth_joins":
                growth = [r.asDict() for r in df.collect()]
            else:
                df.write.format("noop").mode("overwrite").save()
            took[name] = round(time.perf_counter() - began, 3)
        spark.stop()
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1], "growth": growth}))


if __name__ == "__main__":
    main()
