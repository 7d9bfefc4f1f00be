"""Headline queries and single evaluation phases at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line with seconds a query."""

from __future__ import annotations

import json
import os
import time
from collections import defaultdict

os.environ.setdefault("PYTHONPATH", os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import Observation, SparkSession
    from pyspark.sql import functions as F

    # The registry first: it loads the modules of the queries.
    from tagsurge.operators.registry import QUERIES  # isort: skip
    from tagsurge.operators.detector_queries import STREAM
    from tagsurge.operators.phases import Phases

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    names = [
        *(f"psd_{s}_seed{p}" for s in ("events", "orders") for p in (10, 20, 40, 70, 100)),
        "psd_events_rho2", "psd_orders_rho2", "psd_events_w6h", "psd_events_w24h_slide6h", "psd_orders_sweep", "bg_events", "bg_orders", "related_pairs_orders", "diversify_documents_jaccard",
    ]
    QUERIES["psd_events_seed100"](spark, sf_dir).write.format("noop").mode("overwrite").save()  # compile once
    seconds, per_evaluation = {}, {}
    for name in names:
        began = time.perf_counter()
        seen = Observation()
        QUERIES[name](spark, sf_dir).observe(seen, F.size(F.collect_set("e")).alias("evaluations")).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
        per_evaluation[name] = round(seconds[name] / max(1, seen.get["evaluations"]), 4)
    # Phases one by one, with merging and without tagging: what the published runtimes are. One evaluation each.
    phases = defaultdict(list)
    for stream in ("events", "documents"):
        adapter, cfg = STREAM[stream]
        for variant, rho, _, _, _, took in Phases(adapter(spark, sf_dir), cfg).timed((10, 100, None), (4,), 1):
            phases[f"{stream}_{variant}_rho{rho}"].append(took)
    means = {k: round(sum(v) / len(v), 3) for k, v in phases.items()}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "per_evaluation": per_evaluation, "seconds_a_phase": means, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
