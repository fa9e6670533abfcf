"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from inferguard.plans.workloads import run_point
from inferguard.plans.queries import REGISTRY

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")


def main() -> None:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times, losses = {}, {}
    for method in ("hide", "suppress", "specialize", "inject"):
        row = run_point("bench", spark, SF, methods=(method,), max_len=5 if method != "inject" else 3)[0]
        times[f"w_{method}"], losses[method] = round(row[10], 3), row[6]
        print(method, times[f"w_{method}"], row[6], file=sys.stderr, flush=True)
    for name in ("m_item_support", "m_sar_k2", "m_sar_k3", "m_profile", "op_rollup_support", "r_keep"):
        began = time.perf_counter()
        REGISTRY[name](spark, SF).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - began, 3)
        print(name, times[name], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "losses": losses, "sf": SF.rpartition("sf")[2]}))


if __name__ == "__main__":
    main()
