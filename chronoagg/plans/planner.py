"""The facade: which plan computes a temporal aggregate, and the advice behind the choice."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.operators import bounds, buckets, dense, dyadic, stepfn, stitch, sweep
from chronoagg.operators.model import INVERTIBLE, Agg, Spec, joined, normalise, restored

#: Rows of a group from which its line of time is cut.
LARGE = 2_000_000
METHODS = ("auto", "tally", "sort", "bucket", "parallel", "dense", "dense_array", "dyadic", "step_merge")


@dataclass
class Stats:
    """What a choice is made from: rows, distinct endpoints, extent, mean life, share of rows longer than a bucket."""

    rows: int
    ticks: int
    lo: int
    hi: int
    mean_life: float
    long_share: float
    groups: int = 1
    largest: int = 0


#: Buckets at most in a plan that was not asked for more: cuts are part of the plan.
MOST_BUCKETS = 4096


def quick_stats(rows: DataFrame, by=()) -> Stats:
    """What the default plan is chosen from: rows, extent, groups and the largest one, in one pass without sketches."""
    by = list(by)
    each = rows.groupBy(*by).agg(F.count("*").alias("c"), F.min("_s").alias("lo"), F.max("_e").alias("hi"))
    r = each.agg(F.coalesce(F.sum("c"), F.lit(0)), F.coalesce(F.min("lo"), F.lit(0)), F.coalesce(F.max("hi"), F.lit(0)), F.count("*"), F.coalesce(F.max("c"), F.lit(0))).first()
    return Stats(r[0], 2 * r[0], r[1], r[2], 0.0, 0.0, r[3], r[4])


def collect_stats(rows: DataFrame, by=(), width: int | None = None) -> Stats:
    """One pass of mergeable sketches."""
    life = F.col("_e") - F.col("_s")
    w = F.lit(width) if width else F.lit(1 << 62)
    r = rows.agg(
        F.count("*"), F.approx_count_distinct("_s") + F.approx_count_distinct("_e"), F.coalesce(F.min("_s"), F.lit(0)), F.coalesce(F.max("_e"), F.lit(0)),
        F.coalesce(F.avg(life), F.lit(0.0)), F.coalesce(F.avg((life > w).cast("double")), F.lit(0.0)), F.approx_count_distinct(F.struct(*by)) if by else F.lit(1),
    ).first()
    return Stats(*r)


def choose_method(stats: Stats, aggs, fused: bool = True) -> str:
    """By type of aggregate and shape of the data.

    count/sum/avg: dense counters where instants are few and rows many, else the tally (always, where stretches
    are not merged: not fused). max/min: step merging, or the dyadic plan where groups are too many for kernels.
    """
    if all(a.kind in INVERTIBLE for a in aggs):
        return "dense" if fused and 0 < stats.hi - stats.lo <= 1_000_000 and stats.rows > 20 * (stats.hi - stats.lo) and stats.groups == 1 else "tally"
    return "dyadic" if fused and stats.groups > 100_000 else "step_merge"


def advise_buckets(stats: Stats, max_bucket_rows: int = 2_000_000, invertible: bool = True) -> int:
    """Enough buckets that one fits its task; fewer when many rows outlive a bucket (each such row is stored twice).

    There is no analytic optimum; the sweep in bench.py shows the curve.
    """
    pieces = stats.rows * (1 if invertible else 1 + stats.long_share)
    n = max(1, -(-int(pieces) // max_bucket_rows))
    if not invertible and stats.mean_life > 0 and stats.hi > stats.lo:
        # A bucket shorter than the mean life replicates most rows and gains nothing but smaller sorts.
        n = max(1, min(n, max(1, int(2 * (stats.hi - stats.lo) / stats.mean_life)) if stats.long_share > 0.5 else n))
    return n


def planned_buckets(spark, rows: int, max_bucket_rows: int = 2_000_000) -> int:
    """As many buckets as there are shuffle partitions, more where they would hold too many rows."""
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // max_bucket_rows))
    return min(n, max(MOST_BUCKETS, int(spark.conf.get("spark.sql.shuffle.partitions"))))


def _edges(rows: DataFrame, n: int, partitioning: str, domain=None) -> buckets.Edges | None:
    if domain is None and partitioning != "fixed":
        got = bounds.measured(rows, n)
        return None if got is None else buckets.Edges(got[2], got[0], got[1])
    span = domain or bounds.extent(rows)
    if span is None:
        return None
    return buckets.Edges(bounds.fixed(*span, n) if partitioning == "fixed" else bounds.adaptive(rows, n), *span)


def _extremes(rows: DataFrame, spec: Spec, aggs, method, edges, inner, absorb, replicate, processors, local, fuse):
    """One frame (by, [_p], _b, begin, end, <name>) for each distinct max or min."""
    out = []
    for a in aggs:
        i = spec.value_of(a)
        if method == "parallel":
            got = buckets.parallel_extreme(rows, spec, edges, processors, local, i, a.kind, inner, fuse)
        else:
            got = buckets.bucket_extreme(rows, spec, edges, i, a.kind, inner, fuse, absorb, replicate)
        out.append((a, got))
    return out


def temporal_aggregate(
    df: DataFrame, start: str, end: str, aggs, by=(), *, method: str = "auto", closed: bool = False, coalesce: bool = True, emit_empty: bool = False,
    open_end=None, period=None, n_buckets: int | None = None, partitioning: str = "adaptive", inner: str = "auto", domain=None,
    absorb: bool = False, replicate: str = "ends", processors: int = 4, having: str | None = None, large: int | None = LARGE,
) -> DataFrame:
    """(by, begin, end, aggregates): the aggregates as functions of time, for each group.

    method: "tally" (netted endpoints, counters carried across cuts), "sort" (all endpoints sorted),
    "bucket" (end pieces and meta array), "parallel" (two levels; `processors` with n_buckets each),
    "dense" / "dense_array" (a place for each instant of `domain`), "dyadic", "step_merge" (max, min), or
    "auto": what `choose_method` says of the rows. inner: what runs in a bucket, for max and min a
    kernel of stepfn.KERNELS ("auto": one in arrays), for counters with "bucket" one of stepfn.ADDING ("auto": a
    sweep of tallies); "step_merge" merges step functions in either case.
    coalesce=False returns every constant interval. emit_empty also returns stretches between a
    group's first begin and last end in which no row is alive.

    Without n_buckets, one line of time is cut in as many buckets as there are shuffle partitions or as rows call
    for, and with `by` groups of over `large` rows are cut like that while the others are each swept whole (None: all are).
    """
    free = n_buckets is None
    stats = None
    if free and method == "auto" or by and free and large is not None and method in ("tally", "sort", "step_merge"):
        rows, spec = normalise(df, start, end, aggs, by, closed=closed, open_end=open_end, period=period)
        stats = quick_stats(rows, spec.by)
        if method == "auto":
            method = choose_method(stats, spec.aggs, fused=coalesce and not emit_empty)
        if by and large is not None and stats.largest > large and method in ("tally", "sort", "step_merge"):
            n = planned_buckets(df.sparkSession, stats.largest)
            kw = {"method": method, "closed": closed, "coalesce": coalesce, "emit_empty": emit_empty, "open_end": open_end, "period": period, "partitioning": partitioning}
            return grouped_by_size(df, start, end, aggs, by, large=large, n_buckets=n, inner=inner, domain=domain, absorb=absorb, replicate=replicate, having=having, **kw)
    if stats is None:
        rows, spec = normalise(df, start, end, aggs, by, closed=closed, open_end=open_end, period=period)
    elif method == "dense" and domain is None and stats.rows:
        domain = (stats.lo, stats.hi)
    down = [a for a in spec.aggs if a.kind in INVERTIBLE]
    up = [a for a in spec.aggs if a.kind not in INVERTIBLE]
    if method == "auto":
        method = "step_merge" if up else "tally"
    adding = "step_merge" if method == "step_merge" else inner if method == "bucket" and inner in stepfn.ADDING else "sweep"
    if inner == "auto":
        inner = "step_merge" if method in ("bucket", "parallel") else "paint"
    if free and not by and method in ("tally", "sort", "step_merge"):
        n_buckets = planned_buckets(df.sparkSession, stats.rows if stats else 0)
    fuse = coalesce and not emit_empty
    values = [a.out for a in spec.aggs]

    if method == "dyadic":
        out = _dyadic(rows, spec, domain, emit_empty)
    elif not up:
        out = _counters(rows, spec, method, n_buckets, partitioning, domain, absorb, replicate, processors, emit_empty, coalesce, adding)
    else:
        edges = _edges(rows, (n_buckets or 1) * (processors if method == "parallel" else 1), partitioning, domain)
        if edges is None:
            return restored(_empty(df.sparkSession, rows, spec), spec, closed)
        if down or emit_empty:
            out = _zipped(rows, spec, down, up, method, edges, inner, absorb, replicate, processors, n_buckets or 1, emit_empty)
        else:
            parts = _extremes(rows, spec, up, method, edges, inner, absorb, replicate, processors, n_buckets or 1, fuse and len(up) == 1)
            named = [(a.out, p) for a, p in parts]
            if not coalesce:
                out = _on_grid(sweep.constant_intervals(rows, spec.by, edges.cuts), named, spec, edges.cuts)
            else:
                out = _aligned(named, spec, edges.cuts) if len(parts) > 1 else parts[0][1].withColumnRenamed("v", up[0].out)
    if having:
        out = out.filter(having)
    if coalesce:
        wide = "_b" in out.columns
        out = stitch.coalesced(out.drop("_p"), spec.by, values, bucketed=wide)
    return restored(out.select(*spec.by, "begin", "end", *values), spec, closed)


def _empty(spark, rows: DataFrame, spec: Spec) -> DataFrame:
    kinds = dict(rows.dtypes)
    cols = [f"`{c}` {kinds[c]}" for c in spec.by] + ["begin long", "end long"]
    cols += [f"`{a.out}` {'double' if a.kind == 'avg' else 'long' if a.kind == 'count' else kinds[f'_v{spec.value_of(a)}']}" for a in spec.aggs]
    return spark.createDataFrame([], ", ".join(cols))


def _counters(rows, spec, method, n, partitioning, domain, absorb, replicate, processors, emit_empty, coalesce=True, adding="sweep"):
    if method in ("dense", "dense_array"):
        span = domain or bounds.extent(rows)
        if span is None:
            return _empty(rows.sparkSession, rows, spec)
        return sweep.finished(dense.dense_counters(rows, spec, span, kernel=method == "dense_array"), spec, emit_empty)
    if method in ("bucket", "parallel") or method == "step_merge" and not emit_empty:
        edges = _edges(rows, (n or 1) * (processors if method == "parallel" else 1), partitioning, domain)
        if edges is None:
            return _empty(rows.sparkSession, rows, spec)
        if method != "parallel":
            return sweep.finished(buckets.bucket_counters(rows, spec, edges, replicate, absorb, adding), spec, emit_empty)
        return sweep.finished(buckets.parallel_counters(rows, spec, edges, processors, n or 1), spec, emit_empty)
    # Many groups spread by themselves; one long line of time is cut.
    n = n if n is not None else (1 if spec.by else int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    cuts = []
    if n > 1:
        cuts = bounds.adaptive(rows, n) if partitioning == "adaptive" else bounds.fixed(*(domain or bounds.extent(rows) or (0, 1)), n)
    if method == "sort":
        return sweep.finished(sweep.endpoint_sort(rows, spec, cuts), spec, emit_empty)
    t = sweep.tally(sweep.to_deltas(rows, spec), spec)
    if coalesce and not emit_empty:
        t = sweep.changed(t, spec)  # what changes nothing still parts two constant intervals
    return sweep.finished(sweep.swept(t, spec, cuts), spec, emit_empty)


def _on_grid(grid: DataFrame, parts, spec: Spec, cuts, anything: bool = True) -> DataFrame:
    """Step functions (by, _b, begin, end, v) read on a finer grid (by, begin, end, more) of endpoints.

    Functions are cut at bucket edges, so a stretch finds its values in the bucket its begin lies in, and
    each bucket is a window of its own. anything: leave out stretches on which no function has a value.
    """
    keys = [*spec.by, "_b"]
    more = [c for c in grid.columns if c not in (*keys, "begin", "end")]
    kinds = dict(grid.dtypes)
    of = {n: f"struct<e:long,v:{p.schema['v'].dataType.simpleString()}>" for n, p in parts}
    none = {n: F.lit(None).cast(kind) for n, kind in of.items()}
    out = grid.withColumn("_b", sweep.locate(F.col("begin"), cuts)).select(*keys, "begin", "end", *more, F.lit(1).alias("_k"), *(none[n].alias(f"_x_{n}") for n, _ in parts))
    for n, p in parts:
        steps = [(F.struct(F.col("end").cast("long").alias("e"), F.col("v").alias("v")) if m == n else none[m]).alias(f"_x_{m}") for m, _ in parts]
        p = p.withColumn("_b", F.col("_b").cast("int")) if "_b" in p.columns else p.withColumn("_b", F.lit(0))
        out = out.unionByName(p.select(*keys, "begin", F.lit(None).cast("long").alias("end"), *(F.lit(None).cast(kinds[c]).alias(c) for c in more), F.lit(0).alias("_k"), *steps))
    w = Window.partitionBy(*keys).orderBy("begin", "_k").rowsBetween(Window.unboundedPreceding, 0)
    out = out.select(*keys, "begin", "end", *more, "_k", *(F.last(f"_x_{n}", ignorenulls=True).over(w).alias(f"_y_{n}") for n, _ in parts)).filter("_k = 1")
    out = out.select(*keys, "begin", "end", *more, *(F.when(F.col(f"_y_{n}.e") > F.col("begin"), F.col(f"_y_{n}.v")).alias(n) for n, _ in parts))
    return out.filter(reduce(lambda a, b: a | b, [F.col(n).isNotNull() for n, _ in parts])) if anything else out


def _aligned(parts, spec: Spec, cuts) -> DataFrame:
    """Several step functions on the union of their own ticks."""
    ticks = reduce(DataFrame.unionByName, [p.select(*spec.by, F.col("begin").alias("_s"), F.col("end").alias("_e")) for _, p in parts])
    return _on_grid(sweep.constant_intervals(ticks, spec.by, cuts), parts, spec, cuts)


def _zipped(rows, spec, down, up, method, edges, inner, absorb, replicate, processors, local, emit_empty):
    """Counters and extremes together: counters are swept on every endpoint, extremes are read on that grid."""
    only = Spec(spec.by, tuple(down), spec.values, spec.kind, spec.raw)
    if method == "parallel":
        base = buckets.parallel_counters(rows, spec, edges, processors, local)
    elif method == "bucket":
        base = buckets.bucket_counters(rows, spec, edges, replicate, absorb)
    else:
        base = sweep.swept(sweep.tally(sweep.to_deltas(rows, spec), spec), spec, edges.cuts)
    base = sweep.finished(base, only, emit_empty).drop("_p", "_b")
    parts = [(a.out, p) for a, p in _extremes(rows, spec, up, method, edges, inner, absorb, replicate, processors, local, True)]
    return _on_grid(base, parts, spec, edges.cuts, anything=False)


def _dyadic(rows, spec: Spec, domain, emit_empty):
    span = domain or bounds.extent(rows)
    if span is None:
        return _empty(rows.sparkSession, rows, spec)
    values = {}
    for a in spec.aggs:
        i = spec.value_of(a)
        if a.kind in ("max", "min", "sum"):
            values[a.out] = (f"_v{i}", a.kind)
        elif a.kind == "avg":
            values[f"_s_{a.out}"] = (f"_v{i}", "sum")
    for a in spec.aggs:
        if a.kind == "avg" or (a.kind == "count" and (a.column is not None or a.where)):
            i = spec.value_of(a)
            rows = rows.withColumn(f"_o{i}", F.col(f"_v{i}").isNotNull().cast("long"))
            values[f"_c_{a.out}"] = (f"_o{i}", "sum")
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cuts = [] if spec.by else bounds.fixed(*span, n)
    got = dyadic.dyadic_aggregate(rows, spec.by, values, span, cuts)
    out = []
    for a in spec.aggs:
        if a.kind == "count":
            out.append((F.col(f"_c_{a.out}") if f"_c_{a.out}" in got.columns else F.col("n")).alias(a.out))
        elif a.kind == "avg":
            out.append(F.round(F.col(f"_s_{a.out}").cast("double") / F.col(f"_c_{a.out}"), 6).alias(a.out))
        else:
            out.append(F.col(a.out))
    return got.select(*spec.by, sweep.locate(F.col("begin"), cuts).alias("_b"), "begin", "end", *out)


def grouped_by_size(df: DataFrame, start: str, end: str, aggs, by, *, large: int, n_buckets: int, **kw) -> DataFrame:
    """Groups of over `large` rows are cut along time, the others are swept whole: two plans, one result.

    The sizes of groups are one aggregation; the list of large ones holds at most rows / large groups.
    """
    by = list(by)
    sizes = df.groupBy(*by).agg(F.count("*").alias("_size")).filter(F.col("_size") > large).select(*by)
    heavy = joined(df, sizes, by, "left_semi")
    light = joined(df, sizes, by, "left_anti")
    a = temporal_aggregate(heavy, start, end, aggs, by, n_buckets=n_buckets, **kw)
    b = temporal_aggregate(light, start, end, aggs, by, n_buckets=1, **kw)
    return a.unionByName(b)


def group_by_strategy(df: DataFrame, start: str, end: str, aggs, by, strategy: str) -> DataFrame:
    """GROUP BY by hashing (tallies netted in a hash aggregate by group and tick) or by sorting
    (rows of a group brought together and swept in order, every endpoint kept)."""
    return temporal_aggregate(df, start, end, aggs, by, method="tally" if strategy == "hash" else "sort", n_buckets=1)


def explain_choice(rows: DataFrame, aggs: list[Agg], by=()) -> dict:
    s = collect_stats(rows, by)
    m = choose_method(quick_stats(rows, by), aggs)
    return {"method": m, "n_buckets": advise_buckets(s, invertible=all(a.kind in INVERTIBLE for a in aggs)), "stats": s}


__all__ = ["METHODS", "Stats", "advise_buckets", "choose_method", "collect_stats", "explain_choice", "group_by_strategy", "grouped_by_size", "temporal_aggregate"]
