"""Headline queries and the split comparison at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = (
    "flight_audit_flagship", "audit_flights", "audit_rollup", "lineage_flights", "detection_quality", "anomalies_sigma_value", "anomalies_dup_documents_hash64", "anomalies_dup_lineitem",
    "shape_profile_url", "parse_date", "split_ambiguous", "log_parse", "t_split_example_payroll", "t_fold", "t_unfold", "t_name_cleanup", "sorted_view_buckets", "rel_agg_partial",
)
SAMPLE = 60


def split_comparison(spark: SparkSession) -> dict:
    """Per row: microseconds a value by the regular expression over the table and by each search on a sample, with the search's counts."""
    from shapeclean.plans.baselines import native_seconds, search_costs
    from shapeclean.queries.splits import SPEED, speed_values

    out = {}
    for name, df in speed_values(spark, SF_DIR).items():
        df = df.cache()
        n = df.count()
        native_seconds(df, "v", SPEED[name])
        seconds = native_seconds(df, "v", SPEED[name])
        values = [r["v"] for r in df.orderBy(F.md5(F.col("event_id").cast("string"))).limit(SAMPLE).collect()]
        costs = search_costs(values, SPEED[name], budget=20_000)
        out[name] = {"native_us": round(seconds * 1e6 / n, 3), "native_values_per_s": round(n / seconds)}
        for order, c in costs.items():
            out[name][order] = {k: round(v, 2) for k, v in c.items()}
        best = costs["most_specific"]["us"]
        for order, ratio in (("left_right", "left_right_over_most"), ("least_specific", "least_over_most")):
            # Times of values that ran out of budget are no times of splits.
            out[name][ratio] = round(costs[order]["us"] / best, 2) if not costs[order]["stopped"] and not costs["most_specific"]["stopped"] else None
        df.unpersist()
    return out


def pipelines(spark: SparkSession) -> dict:
    """Eager against compiled time, and the bytes that each way to undo keeps."""
    from shapeclean.plans.baselines import compiled_seconds, eager_seconds, undo_bytes
    from shapeclean.plans.pipeline import Pipeline
    from shapeclean.queries.detection import SHEET_STEPS
    from shapeclean.sources import fixture

    flights, p = fixture(spark, SF_DIR, "flights_like").cache(), Pipeline(SHEET_STEPS)
    flights.count()
    with tempfile.TemporaryDirectory() as folder:
        eager, compiled = eager_seconds(flights, p, folder), compiled_seconds(flights, p, folder)
        sizes = [sum(os.path.getsize(os.path.join(d, f)) for d, _, fs in os.walk(folder) if "version-" in d for f in fs)]
        logical, physical = undo_bytes(p, sizes)
    began = time.perf_counter()
    p.preview(fixture(spark, SF_DIR, "flights_like")).collect()
    return {"eager_s": round(eager, 2), "compiled_s": round(compiled, 2), "undo_bytes_logical": logical, "undo_bytes_physical": physical, "first_screen_s": round(time.perf_counter() - began, 2)}


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from shapeclean.queries import QUERIES

    times = {}
    QUERIES["rel_agg_partial"](spark, SF_DIR).write.format("noop").mode("overwrite").save()
    for name in HEADLINE:
        began = time.perf_counter()
        QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "headline_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("sf", 1)[-1], "split": split_comparison(spark), "pipeline": pipelines(spark)}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
