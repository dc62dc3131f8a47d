"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

python bench.py            headline queries, the driver's measure
python bench.py sweep      buckets 1 to 64 for COUNT and MAX, with shares of partitioning
python bench.py scaleup    rows grow with processors (1, 2, 4); speedup: rows stay
python bench.py sizes      multiplied rows with the bucket counts of the published size sweep
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = HERE + os.pathsep + os.environ.get("PYTHONPATH", "")

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))

HEADLINE = [
    "hold_by_flag", "hold_count", "ship_all_aggs", "syn10_count_tally", "syn30_count_tally", "syn10_count_sort", "syn10_sum_tally", "syn10_count_bucket8",
    "syn10_count_bucket64", "syn10_count_parallel_p4", "syn10_max_paint", "syn30_max_paint", "syn10_max_stepmerge", "syn10_max_parallel_p4", "syn10_max_dyadic", "syn10_dense",
    "sorted10_count_tally", "gauss30_count_fixed", "gauss30_count_adaptive", "baseline_aggregation_tree_count", "baseline_aggregation_tree_max", "baseline_k_ordered_count",
    "baseline_presorted_balanced_count", "baseline_point_tree_count", "state_by_segment", "ship_by_region", "events_by_type", "hold_span_month", "temporal_intersect", "asof_event_load",
]


def session(cpus: int = CPUS) -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{cpus}]").appName("chronoagg-bench").config("spark.sql.shuffle.partitions", str(cpus)).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )


def headline(spark: SparkSession) -> None:
    from chronoagg import metrics, registry

    took = {}
    metrics.drain(registry.QUERIES["hold_count"](spark, SF_DIR))  # first use compiles and starts workers
    for name in HEADLINE:
        t = time.perf_counter()
        metrics.drain(registry.QUERIES[name](spark, SF_DIR))
        took[name] = round(time.perf_counter() - t, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rsplit("sf", 1)[-1]}), flush=True)


def normal(spark, aggs, times=1, ll=10):
    from chronoagg.operators.model import normalise
    from chronoagg.sources.load import view

    return normalise(view(spark, SF_DIR, "syn", ll=ll, times=times), "s", "e", aggs)


def sweep(spark: SparkSession) -> None:
    from chronoagg import metrics
    from chronoagg.operators import bounds, buckets
    from chronoagg.operators.model import count, max_

    for aggs, label in (([count(name="n")], "count"), ([max_("v", "hi")], "max")):
        for n in (1, 2, 3, 4, 8, 15, 16, 32, 64):
            rows, spec = normal(spark, aggs)
            edges = buckets.Edges(bounds.fixed(0, 1_000_000, n), 0, 1_000_000)
            parts = lambda: buckets.bucketize(rows, edges)[0].repartition("_b")  # noqa: B023, E731
            whole = lambda: buckets.bucket_counters(rows, spec, edges) if label == "count" else buckets.bucket_extreme(rows, spec, edges, 0, "max", "paint")  # noqa: B023, E731
            got = metrics.stage_split(parts, whole, 3)
            r = metrics.replication(rows, edges).first()
            print(json.dumps({"aggregate": label, "buckets": n, "replication": round(r.pieces / r.rows, 4), **{k: round(v, 3) for k, v in got.items()}}), flush=True)


def scale(fixed: bool) -> None:
    from chronoagg import metrics
    from chronoagg.operators import bounds, buckets
    from chronoagg.operators.model import count

    base = None
    for p in (1, 2, 4):
        spark = session(p)
        rows, spec = normal(spark, [count(name="n")], 4 if fixed else p)
        edges = buckets.Edges(bounds.fixed(0, 1_000_000, 8 * p), 0, 1_000_000)
        n = rows.count()
        t = metrics.timed(lambda: buckets.parallel_counters(rows, spec, edges, p, 8), 3, 1)  # noqa: B023
        base = base or t
        print(json.dumps({"processors": p, "rows": n, "seconds": round(t, 3), "rows_a_second": round(n / t), "speed_up" if fixed else "efficiency": round(base / t, 3)}), flush=True)
        spark.stop()


def sizes(spark: SparkSession) -> None:
    from chronoagg import metrics
    from chronoagg.operators import bounds, buckets
    from chronoagg.operators.model import count

    for times, n in ((1, 2), (4, 8), (8, 16), (12, 24), (17, 32)):
        rows, spec = normal(spark, [count(name="n")], times)
        edges = buckets.Edges(bounds.fixed(0, 1_000_000, n), 0, 1_000_000)
        t = metrics.timed(lambda: buckets.bucket_counters(rows, spec, edges), 3, 1)  # noqa: B023
        k = rows.count()
        print(json.dumps({"rows": k, "megabytes_at_20_bytes": round(k * 20 / 1e6), "buckets": n, "seconds": round(t, 3), "rows_a_second": round(k / t)}), flush=True)


if __name__ == "__main__":
    what = sys.argv[1] if len(sys.argv) > 1 else "headline"
    if what in ("scaleup", "speedup"):
        scale(what == "speedup")
    else:
        s = session()
        s.sparkContext.setLogLevel("ERROR")
        {"headline": headline, "sweep": sweep, "sizes": sizes}[what](s)
