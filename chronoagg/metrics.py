"""Cost measures: replication, balance, meta arrays, shipped rows, data reduction, times."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.operators import buckets


def drain(df: DataFrame) -> None:
    """Run a plan and throw the rows away."""
    df.write.format("noop").mode("overwrite").save()


def timed(make, runs: int = 5, trim: int = 1) -> float:
    """Mean seconds of runs without the extremes; `make` builds a fresh plan each time."""
    took = []
    for _ in range(runs):
        t = time.perf_counter()
        drain(make())
        took.append(time.perf_counter() - t)
    took.sort()
    kept = took[trim : len(took) - trim] or took
    return sum(kept) / len(kept)


def stage_split(partition, whole, runs: int = 3) -> dict:
    """Seconds and shares of partitioning (pieces and meta array alone) and of the rest."""
    p, w = timed(partition, runs, 1 if runs > 2 else 0), timed(whole, runs, 1 if runs > 2 else 0)
    return {"partition_s": p, "aggregate_s": max(w - p, 0.0), "partition_share": min(p / w, 1.0) if w else 0.0}


def replication(rows: DataFrame, edges: buckets.Edges, absorb: bool = False) -> DataFrame:
    """(rows, pieces, all_pieces): end pieces and full replication."""
    p = buckets.bucketize(rows, edges, "ends", absorb)[0].agg(F.count("*").alias("pieces"))
    a = buckets.located(rows, edges).agg(F.count("*").alias("rows"), F.sum(F.col("_eb") - F.col("_sb") + 1).cast("long").alias("all_pieces"))
    return a.crossJoin(p).select("rows", "pieces", "all_pieces")


def bucket_sizes(rows: DataFrame, edges: buckets.Edges, absorb: bool = False) -> DataFrame:
    """(bucket, pieces)."""
    p = buckets.bucketize(rows, edges, "ends", absorb)[0]
    return p.groupBy(F.col("_b").cast("long").alias("bucket")).agg(F.count("*").alias("pieces"))


def imbalance(sizes: DataFrame, n: int) -> float:
    """Largest over mean load; buckets without pieces count."""
    r = sizes.agg(F.max("pieces"), F.sum("pieces")).first()
    return r[0] / (r[1] / n) if r[1] else 1.0


def long_lived(rows: DataFrame, width: int) -> DataFrame:
    """(rows, longer): rows that live longer than a bucket."""
    return rows.agg(F.count("*").alias("rows"), F.sum((F.col("_e") - F.col("_s") > width).cast("long")).alias("longer"))


def shipped(rows: DataFrame, edges: buckets.Edges, local: int, owner) -> DataFrame:
    """(pieces, moved): pieces whose processor is not the one that owns their row."""
    p = buckets.bucketize(rows.withColumn("_own", owner), edges)[0]
    return p.agg(F.count("*").alias("pieces"), F.sum((F.floor(F.col("_b") / local) != F.col("_own")).cast("long")).alias("moved"))


def reduction(rows_in: DataFrame, rows_out: DataFrame) -> float:
    n = rows_in.count()
    return rows_out.count() / n if n else 0.0


def passes(df: DataFrame) -> dict:
    """Scans of files and exchanges in a plan: how often the data is read and moved."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {"scans": plan.count("FileScan"), "exchanges": plan.count("Exchange ")}
