"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

#: No query is begun after so many seconds; those left out are listed.
BUDGET_S = float(os.environ.get("BENCH_BUDGET_S", "600"))
ONLY = os.environ.get("BENCH_ONLY", "").split()
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.driver.memory", "16g")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from inclusion_engine import queries as engine
    from inclusion_engine import workloads as w
    from inclusion_engine.plans.baselines.hyperclique import hyperclique

    runs = {name: engine.QUERIES[name] for name in ("unary_all_tables", "max_lineitem_orders", "max_denorm_orders", "refine_supplier_customer", "max_customer_supplier", "max_labels_documents", "self_lineitem", "dense_small", "dense_denser", "single9", "single10", "nearmiss9", "nearmiss10", "stream_events")}
    try:
        from inclusion_engine.llm import queries as llm

        runs |= llm.QUERIES
    except ImportError:
        pass
    runs["hyperclique_single9"] = engine.by_baseline(lambda s, d: w.single(s, d, 9), hyperclique)
    runs["hyperclique_nearmiss4"] = engine.by_baseline(lambda s, d: w.near_miss(s, d, 4), hyperclique)
    for t in ("lineitem", "orders"):
        spark.read.parquet(f"{SF_DIR}/{t}.parquet").count()
    took: dict[str, float] = {}
    left_out: list[str] = []
    start = time.perf_counter()
    for name, run in runs.items():
        began = time.perf_counter()
        if began - start > BUDGET_S or ONLY and name not in ONLY:
            left_out.append(name)
            continue
        run(spark, SF_DIR).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "left_out": left_out, "sf": SF_DIR}))


if __name__ == "__main__":
    main()
