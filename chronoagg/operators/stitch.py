"""Merging neighbours: touching result rows of equal values become one.

Inside a bucket neighbours are found by one window. Across buckets only each bucket's first and last
runs matter: a table of one row a bucket says which of them continue each other, and a chain may pass
through buckets that are one single run. No window spans the whole line of time.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.operators.model import joined


def _same(a, b, values):
    return reduce(lambda x, y: x & y, [a(v).eqNullSafe(b(v)) for v in values])


def coalesced(rows: DataFrame, by, values, bucketed: bool = True) -> DataFrame:
    """(by, begin, end, values) of rows (by, _b, begin, end, values), no two touching rows alike."""
    by, values = list(by), list(values)
    if "_b" not in rows.columns:
        rows = rows.withColumn("_b", F.lit(0))
    key = [*by, "_b"]
    w = Window.partitionBy(*key).orderBy("begin")
    goes_on = F.lag("end").over(w).eqNullSafe(F.col("begin")) & _same(lambda v: F.lag(v).over(w), F.col, values)
    marked = rows.withColumn("_new", F.when(goes_on, 0).otherwise(1))
    numbered = marked.withColumn("_run", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    runs = numbered.groupBy(*key, "_run").agg(F.min("begin").alias("begin"), F.max("end").alias("end"), *(F.first(v).alias(v) for v in values))
    if not bucketed:
        return runs.select(*by, "begin", "end", *values)
    body = F.struct("begin", "end", *values)
    edge = runs.groupBy(*key).agg(F.max("_run").alias("_runs"), F.min_by(body, "_run").alias("_a"), F.max_by(body, "_run").alias("_z"))
    across = Window.partitionBy(*by).orderBy("_b")
    prev = F.lag("_z").over(across)
    edge = edge.withColumn("_prev", prev)
    joins = F.coalesce((F.col("_prev.end") == F.col("_a.begin")) & _same(lambda v: F.col(f"_prev.{v}"), lambda v: F.col(f"_a.{v}"), values), F.lit(False))
    own = F.when(F.col("_runs") > 1, 1).otherwise(0)
    edge = edge.withColumn("_own", own).withColumn("_n", F.when(joins, 0).otherwise(1) + own)
    edge = edge.withColumn("_last", F.sum("_n").over(across.rowsBetween(Window.unboundedPreceding, 0)))
    edge = edge.select(*key, "_runs", (F.col("_last") - F.col("_own")).alias("_first"), "_last")
    placed = joined(runs, edge, key).withColumn("_island", F.when(F.col("_run") == 1, F.col("_first")).when(F.col("_run") == F.col("_runs"), F.col("_last")))
    inner = placed.filter("_island is null").select(*by, "begin", "end", *values)
    ends = placed.filter("_island is not null").groupBy(*by, "_island").agg(F.min("begin").alias("begin"), F.max("end").alias("end"), *(F.first(v).alias(v) for v in values))
    return inner.unionByName(ends.select(*by, "begin", "end", *values))
