"""Relational operators over time: slices, joins, set operations, gaps, roll-ups.

Frames here have BIGINT `s` and `e`; results over time have `begin` and `end`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.functions.allen import intersects
from chronoagg.operators import bounds, stitch, sweep
from chronoagg.operators.model import Spec, count, joined, normalise


def slice_at(rows: DataFrame, t: int) -> DataFrame:
    """Rows alive at an instant."""
    return rows.filter((F.col("s") <= t) & (F.col("e") > t))


def clip(rows: DataFrame, lo: int, hi: int) -> DataFrame:
    return rows.filter((F.col("s") < hi) & (F.col("e") > lo)).withColumns({"s": F.greatest("s", F.lit(lo)), "e": F.least("e", F.lit(hi))})


def split_at(rows: DataFrame, cuts) -> DataFrame:
    """Each row cut at the given instants; aggregates over time do not change."""
    inner = F.filter(F.array(*(F.lit(c).cast("long") for c in sorted(cuts))), lambda c: (c > F.col("s")) & (c < F.col("e")))
    marks = F.concat(F.array("s"), inner, F.array("e"))
    parts = F.transform(F.sequence(F.lit(0), F.size("_m") - 2), lambda i: F.struct(F.get("_m", i).alias("s"), F.get("_m", i + 1).alias("e")))
    rest = [c for c in rows.columns if c not in ("s", "e")]
    return rows.withColumn("_m", marks).select(*rest, F.inline(parts))


def overlap_join(a: DataFrame, b: DataFrame, width: int, on=()) -> DataFrame:
    """Pairs of rows that share an instant: both sides are spread over slots of `width` ticks and meet by
    equi-join; a pair is reported only in the slot that holds the later of its begins. Columns of b get _r."""
    slot = lambda c: F.floor(c / width).cast("long")
    b = b.withColumnsRenamed({c: f"{c}_r" for c in b.columns})
    left = a.withColumn("_slot", F.explode(F.sequence(slot(F.col("s")), slot(F.col("e") - 1))))
    right = b.withColumn("_slot_r", F.explode(F.sequence(slot(F.col("s_r")), slot(F.col("e_r") - 1))))
    cond = F.col("_slot") == F.col("_slot_r")
    for c in on:
        cond = cond & (F.col(c) == F.col(f"{c}_r"))
    hit = left.join(right, cond).filter(intersects(F.col("s"), F.col("e"), F.col("s_r"), F.col("e_r")))
    return hit.filter(F.col("_slot") == slot(F.greatest("s", "s_r"))).drop("_slot", "_slot_r")


def point_join(points: DataFrame, t: str, rows: DataFrame, width: int, on=()) -> DataFrame:
    """Points and the rows alive at them: rows are spread over slots, points are in one."""
    slot = lambda c: F.floor(c / width).cast("long")
    right = rows.withColumnsRenamed({c: f"{c}_r" for c in rows.columns})
    right = right.withColumn("_slot_r", F.explode(F.sequence(slot(F.col("s_r")), slot(F.col("e_r") - 1))))
    cond = slot(F.col(t)) == F.col("_slot_r")
    for c in on:
        cond = cond & (F.col(c) == F.col(f"{c}_r"))
    return points.join(right, cond).filter((F.col(t) >= F.col("s_r")) & (F.col(t) < F.col("e_r"))).drop("_slot_r")


def asof_join(points: DataFrame, t: str, steps: DataFrame, at: str, values, by=(), cuts=()) -> DataFrame:
    """Each point with the values of the last step at or before it; no window spans more than a cut."""
    by, values = list(by), list(values)
    kinds = dict(steps.dtypes)
    rest = [c for c in points.columns if c not in by]
    p = points.withColumns({"_t": F.col(t), "_k": F.lit(1), **{f"_v_{v}": F.lit(None).cast(kinds[v]) for v in values}})
    q = steps.select(*by, *(F.lit(None).cast(dict(points.dtypes)[c]).alias(c) for c in rest), F.col(at).alias("_t"), F.lit(0).alias("_k"), *(F.col(v).alias(f"_v_{v}") for v in values))
    both = p.unionByName(q).withColumn("_b", sweep.locate(F.col("_t"), cuts))
    both = both.withColumn("_x", F.when(F.col("_k") == 0, F.struct(*(F.col(f"_v_{v}").alias(v) for v in values))))
    w = Window.partitionBy(*by, "_b").orderBy("_t", "_k").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("_y", F.last("_x", ignorenulls=True).over(w))
    if cuts:
        ends = both.filter("_k = 0").groupBy(*by, "_b").agg(F.max_by("_x", "_t").alias("_z"))
        grid = both.select(*by, "_b").distinct()
        across = Window.partitionBy(*by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
        carry = joined(grid, ends, [*by, "_b"], "left").select(*by, "_b", F.last("_z", ignorenulls=True).over(across).alias("_c"))
        out = joined(out, carry, [*by, "_b"]).withColumn("_y", F.coalesce("_y", "_c"))
    return out.filter("_k = 1").select(*points.columns, *(F.col(f"_y.{v}").alias(v) for v in values))


def coalesce_rows(rows: DataFrame, by) -> DataFrame:
    """Union of overlapping and touching intervals of each key."""
    got, spec = normalise(rows, "s", "e", [count()], by)
    t = sweep.changed(sweep.tally(sweep.to_deltas(got, spec), spec), spec)
    alive = sweep.swept(t, spec).filter("n > 0").select(*by, "_b", "begin", "end", F.lit(1).alias("on"))
    return stitch.coalesced(alive, by, ["on"], bucketed=False).select(*by, F.col("begin").alias("s"), F.col("end").alias("e"))


def gaps(rows: DataFrame, by) -> DataFrame:
    """Stretches between a key's first begin and last end in which nothing is alive."""
    got, spec = normalise(rows, "s", "e", [count()], by)
    t = sweep.changed(sweep.tally(sweep.to_deltas(got, spec), spec), spec)
    return sweep.swept(t, spec).filter("n = 0").select(*by, "begin", "end")


def distinct_alive(rows: DataFrame, value: str, by=()) -> DataFrame:
    """Number of distinct values alive over time: each value's rows are united first."""
    from chronoagg.plans.planner import temporal_aggregate

    return temporal_aggregate(coalesce_rows(rows, [*by, value]), "s", "e", [count(name="n")], by)


def set_operation(a: DataFrame, b: DataFrame, kind: str, by=()) -> DataFrame:
    """Instants (by, begin, end) at which a key is in a or b (union), both (intersect), a only (except)."""
    parts = []
    for k, rows in enumerate((a, b)):
        parts.append(rows.select(*by, F.col("s").alias("_s"), F.col("e").alias("_e"), *(F.when(F.lit(j == k), F.lit(1).cast("long")).alias(f"_v{j}") for j in (0, 1))))
    rows = parts[0].unionByName(parts[1]).filter("_s < _e")
    spec = Spec(tuple(by), (), (("a", None), ("b", None)))
    t = sweep.changed(sweep.tally(sweep.to_deltas(rows, spec), spec), spec)
    n = 1 if by else int(a.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    on = {"union": "c0 > 0 OR c1 > 0", "intersect": "c0 > 0 AND c1 > 0", "except": "c0 > 0 AND c1 = 0"}[kind]
    got = sweep.swept(t, spec, bounds.adaptive(rows, n) if n > 1 else ()).filter(on)
    return stitch.coalesced(got.select(*by, "_b", "begin", "end", F.lit(1).alias("on")), by, ["on"], bucketed=not by).drop("on")


def align_results(a: DataFrame, b: DataFrame, va: str, vb: str, by=()) -> DataFrame:
    """Two step functions on their common grid: (by, begin, end, left, right), NULL where one is not there."""
    ends = a.select(*by, F.col("begin").alias("_s"), F.col("end").alias("_e")).union(b.select(*by, "begin", "end"))
    n = 1 if by else int(a.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cuts = bounds.adaptive(ends, n) if n > 1 else []
    grid = sweep.constant_intervals(ends, by, cuts).select(*by, "begin", "end", F.lit(1).alias("_k"))
    names = ("left", "right")
    for name, f, v in (("left", a, va), ("right", b, vb)):
        step = F.struct(F.col("end").alias("until"), F.col(v).alias("v")).alias(f"_{name}")
        grid = grid.unionByName(f.select(*by, "begin", F.lit(0).alias("_k"), step), allowMissingColumns=True)
    grid = grid.withColumn("_b", sweep.locate(F.col("begin"), cuts))
    w = Window.partitionBy(*by, "_b").orderBy("begin", "_k").rowsBetween(Window.unboundedPreceding, 0)
    out = grid.select(*by, "_b", "begin", "end", "_k", *(F.last(f"_{n}", ignorenulls=True).over(w).alias(n) for n in names)).filter("_k = 1")
    if cuts:
        last = grid.groupBy(*by, "_b").agg(*(F.max_by(f"_{n}", F.when(F.col(f"_{n}").isNotNull(), F.col("begin"))).alias(n) for n in names))
        before = Window.partitionBy(*by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
        carry = last.select(*by, "_b", *(F.last(n, ignorenulls=True).over(before).alias(f"_c_{n}") for n in names))
        out = joined(out, F.broadcast(carry) if not by else carry, [*by, "_b"]).withColumns({n: F.coalesce(n, f"_c_{n}") for n in names})
    out = out.select(*by, "begin", "end", *(F.when(F.col(f"{n}.until") > F.col("begin"), F.col(f"{n}.v")).alias(n) for n in names))
    return out.filter("left is not null or right is not null")


def same_function(a: DataFrame, b: DataFrame, va: str, vb: str, by=()) -> DataFrame:
    """Stretches on which two results differ; empty if they are the same function of time."""
    return align_results(a, b, va, vb, by).filter(~F.col("left").eqNullSafe(F.col("right")))


def grouping_sets(rows: DataFrame, by, aggs, sets) -> DataFrame:
    """Several groupings in one pass: tallies are expanded by grouping set, then each is swept by itself."""
    got, spec = normalise(rows, "s", "e", aggs, by)
    d = sweep.to_deltas(got, spec)
    names = sweep.counters(spec)
    expanded = d.groupingSets([[*(F.col(c) for c in x), F.col("tick")] for x in sets], *by, "tick").agg(F.grouping_id().alias("_gid"), *(F.sum(f"d_{c}").alias(f"d_{c}") for c in names))
    # The tick is in every set, so its bit is always 0.
    expanded = expanded.withColumn("gid", F.call_function("shiftright", F.col("_gid"), F.lit(1)).cast("long")).drop("_gid")
    wide = Spec((*by, "gid"), spec.aggs, spec.values, spec.kind, spec.raw)
    out = sweep.finished(sweep.swept(sweep.changed(expanded, wide), wide), wide)
    return stitch.coalesced(out, wide.by, [a.out for a in spec.aggs], bucketed=False)


def time_weighted(result: DataFrame, value: str, by=()) -> DataFrame:
    """(by, covered, weighted): ticks covered by a result and the sum of value x ticks."""
    life = F.col("end") - F.col("begin")
    out = result.groupBy(*by) if by else result.groupBy()
    return out.agg(F.sum(life).alias("covered"), F.sum(F.col(value) * life).alias("weighted"))


def rolled_up(result: DataFrame, value: str, slot_of: Column, edges, by=()) -> DataFrame:
    """(by, slot, peak, weighted): a result cut at slot edges; slot_of(tick) numbers slots, edges(slot) bounds them."""
    r = result.withColumn("slot", F.explode(F.sequence(slot_of(F.col("begin")), slot_of(F.col("end") - 1))))
    lo, hi = edges(F.col("slot"))
    r = r.withColumn("_t", F.least("end", hi) - F.greatest("begin", lo))
    return r.groupBy(*by, "slot").agg(F.max(value).alias("peak"), F.sum(F.col(value) * F.col("_t")).alias("weighted"))


def top_k(result: DataFrame, value: str, k: int, by=()) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(F.col(value).desc(), "begin")
    if not by:
        return result.orderBy(F.col(value).desc(), "begin").limit(k).withColumn("rank", F.row_number().over(w))
    return result.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def alive_within(rows: DataFrame, ticks: int) -> DataFrame:
    """Rows that count for `ticks` longer: the moving-window aggregate."""
    return rows.withColumn("e", F.col("e") + ticks)
