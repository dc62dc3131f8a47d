"""Endpoint tallies and their sweep: count, sum and average as functions of time.

`tally` nets all changes at one instant in one partial and one final hash aggregation: this is the balanced
tree's map from instant to (starts, ends), held in a shuffle instead of in memory. `swept` turns tallies into
running values. A single ordered window would pull a group into one task, so the line of time is cut
at given instants: each (group, cut) is a window of its own, and what is alive at a cut's left edge
comes from the totals of the cuts before it (a table of one row a group and cut).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.operators.model import Spec, joined


def counters(spec: Spec) -> list[str]:
    """Names of the running counters: rows alive, and for each value its sum and its non-null count."""
    out = ["n"]
    for i, (c, where) in enumerate(spec.values):
        if (c is not None or where) and i not in spec.raw:
            out += [f"s{i}", f"c{i}"]
    return out


def to_deltas(rows: DataFrame, spec: Spec) -> DataFrame:
    """Two rows (by, tick, d_<counter>) for each row: what it adds where it begins and takes where it ends.

    A frame with a column _n holds rows that stand for many (n rows, sums and counts in _s<i>, _c<i>).
    """
    merged = "_n" in rows.columns

    def side(tick, sign):
        cols = [F.col(tick).alias("tick"), ((F.col("_n") if merged else F.lit(1).cast("long")) * sign).alias("d_n")]
        for c in counters(spec)[1:]:
            i = c[1:]
            if merged:
                v = F.coalesce(F.col(f"_{c}"), F.lit(0))
            else:
                v = F.coalesce(F.col(f"_v{i}"), F.lit(0)) if c[0] == "s" else F.when(F.col(f"_v{i}").isNotNull(), F.lit(1)).otherwise(F.lit(0)).cast("long")
            cols.append((v * sign).alias(f"d_{c}"))
        return F.struct(*cols)

    extra = [c for c in ("_p", "_b") if c in rows.columns]
    return rows.select(*spec.by, *extra, F.inline(F.array(side("_s", 1), side("_e", -1))))


def tally(deltas: DataFrame, spec: Spec, keys=None) -> DataFrame:
    """One row for each (group, tick) with the net change of every counter."""
    keys = [*spec.by, "tick"] if keys is None else keys
    return deltas.groupBy(*keys).agg(*(F.sum(f"d_{c}").alias(f"d_{c}") for c in counters(spec)))


def changed(tallies: DataFrame, spec: Spec) -> DataFrame:
    """Tallies that change something; the others only repeat a value."""
    cond = None
    for c in counters(spec):
        x = F.col(f"d_{c}") != 0
        cond = x if cond is None else cond | x
    return tallies.filter(cond)


def locate(tick: Column, cuts) -> Column:
    """Number of cuts at or before a tick: by division where cuts are evenly spaced, else by halving, in
    nested conditions where cuts are few and over a constant array beyond (they would outgrow generated code)."""
    cuts = list(cuts)
    if len(cuts) > 2 and len({b - a for a, b in zip(cuts, cuts[1:])}) == 1:
        at = F.floor((tick - F.lit(cuts[0])) / F.lit(cuts[1] - cuts[0])) + 1
        return F.greatest(F.lit(0), F.least(at, F.lit(len(cuts)))).cast("int")
    if len(cuts) > 64:
        line = F.array(*(F.lit(c).cast("long") for c in cuts))
        steps = F.array(*(F.lit(1 << k) for k in reversed(range(len(cuts).bit_length()))))
        return F.aggregate(steps, F.lit(0), lambda at, step: F.when((at + step <= len(cuts)) & (F.get(line, at + step - 1) <= tick), at + step).otherwise(at))

    def half(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(tick < F.lit(cuts[mid]), half(lo, mid)).otherwise(half(mid + 1, hi))

    return half(0, len(cuts)).cast("int")


def swept(tallies: DataFrame, spec: Spec, cuts=()) -> DataFrame:
    """(by, _b, begin, end, counters): one row from each tick to the group's next."""
    names = counters(spec)
    t = tallies.withColumn("_b", locate(F.col("tick"), cuts))
    w = Window.partitionBy(*spec.by, "_b").orderBy("tick")
    running = w.rowsBetween(Window.unboundedPreceding, 0)
    rows = t.select(*spec.by, "_b", F.col("tick").alias("begin"), F.lead("tick").over(w).alias("end"), *(F.sum(f"d_{c}").over(running).alias(c) for c in names))
    if cuts:
        totals = t.groupBy(*spec.by, "_b").agg(F.min("tick").alias("_first"), *(F.sum(f"d_{c}").alias(f"t_{c}") for c in names))
        across = Window.partitionBy(*spec.by).orderBy("_b")
        before = across.rowsBetween(Window.unboundedPreceding, -1)
        carry = totals.select(*spec.by, "_b", F.lead("_first").over(across).alias("_next"), *(F.coalesce(F.sum(f"t_{c}").over(before), F.lit(0)).alias(f"t_{c}") for c in names))
        if not spec.by:
            carry = F.broadcast(carry)  # one row a cut
        rows = joined(rows, carry, [*spec.by, "_b"])
        rows = rows.select(*spec.by, "_b", "begin", F.coalesce("end", "_next").alias("end"), *((F.col(c) + F.col(f"t_{c}")).alias(c) for c in names))
    return rows.filter("end is not null")


def finished(rows: DataFrame, spec: Spec, emit_empty: bool = False) -> DataFrame:
    """Counters to the aggregates asked for."""
    if not emit_empty:
        rows = rows.filter("n > 0")
    out = []
    for a in spec.aggs:
        i = spec.value_of(a)
        plain = a.column is None and not a.where
        c = F.col("n") if plain else F.col(f"c{i}")
        if a.kind == "count":
            v = c
        elif a.kind == "sum":
            v = F.when(c > 0, F.col(f"s{i}"))
        elif a.kind == "avg":
            v = F.when(c > 0, F.round(F.col(f"s{i}").cast("double") / c, 6))
        else:
            raise ValueError(f"{a.kind} has no counters")
        out.append(v.alias(a.out))
    keep = ["_p"] if "_p" in rows.columns else []
    return rows.select(*spec.by, *keep, *(["_b"] if "_b" in rows.columns else []), "begin", "end", *out)


def endpoint_sort(rows: DataFrame, spec: Spec, cuts=()) -> DataFrame:
    """Timestamp sort: all endpoints are kept and sorted, none is netted; the last of a tick holds its value.

    2N entries are shuffled and sorted whatever repeats, which is what the tally saves.
    """
    names = counters(spec)
    d = to_deltas(rows, spec).withColumn("_b", locate(F.col("tick"), cuts))
    w = Window.partitionBy(*spec.by, "_b").orderBy("tick", F.col("d_n").desc())
    running = w.rowsBetween(Window.unboundedPreceding, 0)
    r = d.select(*spec.by, "_b", F.col("tick").alias("begin"), F.lead("tick").over(w).alias("end"), *(F.sum(f"d_{c}").over(running).alias(c) for c in names))
    if cuts:
        totals = d.groupBy(*spec.by, "_b").agg(F.min("tick").alias("_first"), *(F.sum(f"d_{c}").alias(f"t_{c}") for c in names))
        across = Window.partitionBy(*spec.by).orderBy("_b")
        before = across.rowsBetween(Window.unboundedPreceding, -1)
        carry = totals.select(*spec.by, "_b", F.lead("_first").over(across).alias("_next"), *(F.coalesce(F.sum(f"t_{c}").over(before), F.lit(0)).alias(f"t_{c}") for c in names))
        r = joined(r, F.broadcast(carry) if not spec.by else carry, [*spec.by, "_b"])
        r = r.select(*spec.by, "_b", "begin", F.coalesce("end", "_next").alias("end"), *((F.col(c) + F.col(f"t_{c}")).alias(c) for c in names))
    return r.filter("begin < end")


def constant_intervals(rows: DataFrame, by=(), cuts=()) -> DataFrame:
    """The grid of a group: each distinct endpoint to the next."""
    ticks = rows.select(*by, F.explode(F.array("_s", "_e")).alias("tick")).distinct().withColumn("_b", locate(F.col("tick"), cuts))
    w = Window.partitionBy(*by, "_b").orderBy("tick")
    out = ticks.select(*by, "_b", F.col("tick").alias("begin"), F.lead("tick").over(w).alias("end"))
    if cuts:
        across = Window.partitionBy(*by).orderBy("_b")
        nxt = ticks.groupBy(*by, "_b").agg(F.min("tick").alias("_f")).select(*by, "_b", F.lead("_f").over(across).alias("_next"))
        out = joined(out, F.broadcast(nxt) if not by else nxt, [*by, "_b"]).withColumn("end", F.coalesce("end", "_next"))
    return out.filter("end is not null").select(*by, "begin", "end")
