"""Dense, bounded domains: one place for each instant. Spans: slots of fixed length."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.operators.model import Spec
from chronoagg.operators.sweep import counters, tally, to_deltas

MOST_INSTANTS = 20_000_000


def _guard(domain, most=MOST_INSTANTS):
    lo, hi = domain
    if hi - lo > most:
        raise ValueError(f"a domain of {hi - lo} instants is not dense enough for counters (at most {most})")


def dense_counters(rows: DataFrame, spec: Spec, domain: tuple[int, int], kernel: bool = False, chunk: int = 1 << 16) -> DataFrame:
    """(by, begin, end, counters) with one stretch an instant of [lo, hi).

    A task adds up changes in arrays as long as the domain (kernel) or the endpoints are netted by hash
    aggregation; the line of instants is cut in chunks so that no window spans it whole.
    """
    _guard(domain)
    lo, hi = domain
    names = counters(spec)
    if kernel and not spec.by:
        t = _array_deltas(rows, spec, lo, hi)
    else:
        t = tally(to_deltas(rows, spec), spec)
    t = t.filter(F.col("tick").between(lo, hi))
    line = rows.sparkSession.range(lo, hi + 1).withColumnRenamed("id", "tick")
    if spec.by:
        groups = rows.select(*spec.by).distinct()
        n = groups.count()
        if n * (hi - lo) > MOST_INSTANTS:
            raise ValueError(f"{n} groups of {hi - lo} instants are not dense enough for counters (at most {MOST_INSTANTS} together)")
        line = groups.crossJoin(line)  # groups x instants, bounded above
        t = t.withColumnsRenamed({c: f"_r_{c}" for c in [*spec.by, "tick"]})
        cond = F.col("tick") == F.col("_r_tick")
        for c in spec.by:
            cond = cond & F.col(c).eqNullSafe(F.col(f"_r_{c}"))
        full = line.join(t, cond, "left")
    else:
        full = line.join(t, "tick", "left")
    full = full.select(*spec.by, "tick", F.floor((F.col("tick") - lo) / chunk).cast("int").alias("_b"), *(F.coalesce(f"d_{c}", F.lit(0)).alias(f"d_{c}") for c in names))
    across = Window.partitionBy(*spec.by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    totals = full.groupBy(*spec.by, "_b").agg(*(F.sum(f"d_{c}").alias(f"t_{c}") for c in names))
    carry = totals.select(*spec.by, "_b", *(F.coalesce(F.sum(f"t_{c}").over(across), F.lit(0)).alias(f"t_{c}") for c in names))
    from chronoagg.operators.model import joined

    w = Window.partitionBy(*spec.by, "_b").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    run = full.select(*spec.by, "_b", "tick", *(F.sum(f"d_{c}").over(w).alias(c) for c in names))
    out = joined(run, carry if spec.by else F.broadcast(carry), [*spec.by, "_b"])
    return out.filter(F.col("tick") < hi).select(*spec.by, "_b", F.col("tick").alias("begin"), (F.col("tick") + 1).alias("end"), *((F.col(c) + F.col(f"t_{c}")).alias(c) for c in names))


def _array_deltas(rows: DataFrame, spec: Spec, lo: int, hi: int) -> DataFrame:
    """Two counters an instant (and one more word a sum), filled in one scan of a task's rows."""
    names = counters(spec)

    def fill(batches):
        import pyarrow as pa

        acc = np.zeros((len(names), hi - lo + 2), np.int64)
        seen = False
        for batch in batches:
            seen = True
            s = np.clip(batch.column("_s").to_numpy(), lo, hi + 1) - lo
            e = np.clip(batch.column("_e").to_numpy(), lo, hi + 1) - lo
            for k, c in enumerate(names):
                if c == "n":
                    v = np.ones(len(s), np.int64)
                else:
                    col = batch.column(f"_v{c[1:]}")
                    there = ~np.asarray(col.is_null())
                    v = there.astype(np.int64) if c[0] == "c" else np.where(there, np.asarray(col.fill_null(0)), 0).astype(np.int64)
                np.add.at(acc[k], s, v)
                np.add.at(acc[k], e, -v)
        if seen:
            at = np.flatnonzero((acc != 0).any(0))
            yield pa.RecordBatch.from_arrays([pa.array(at + lo), *(pa.array(acc[k][at]) for k in range(len(names)))], ["tick", *(f"d_{c}" for c in names)])

    got = rows.select("_s", "_e", *(c for c in rows.columns if c.startswith("_v"))).mapInArrow(fill, "tick long, " + ", ".join(f"d_{c} long" for c in names))
    return got.groupBy("tick").agg(*(F.sum(f"d_{c}").alias(f"d_{c}") for c in names))


def dense_extreme(rows: DataFrame, by, column: str, kind: str) -> DataFrame:
    """(by, begin, end, v): every covered instant is touched, once for all rows of one span."""
    f = F.max if kind == "max" else F.min
    spans = rows.groupBy(*by, "_s", "_e").agg(f(column).alias("_x"))
    each = spans.select(*by, "_x", F.explode(F.sequence("_s", F.col("_e") - 1)).alias("begin"))
    return each.groupBy(*by, "begin").agg(f("_x").alias("v")).select(*by, "begin", (F.col("begin") + 1).alias("end"), "v")


def span_slots(rows: DataFrame, width: int, origin: int = 0) -> DataFrame:
    """_slot: every slot of `width` ticks a row overlaps."""
    slot = lambda c: F.floor((c - origin) / width).cast("long")
    return rows.withColumn("_slot", F.explode(F.sequence(slot(F.col("_s")), slot(F.col("_e") - 1))))


def span_aggregate(rows: DataFrame, spec: Spec, width: int, origin: int = 0) -> DataFrame:
    """(by, begin, end, aggregates): a row counts in each slot it overlaps."""
    return aggregated(span_slots(rows, width, origin), spec, F.col("_slot"), lambda s: (s * width + origin, (s + 1) * width + origin))


def calendar_aggregate(rows: DataFrame, spec: Spec, unit: str) -> DataFrame:
    """Spans of the calendar (week, month, quarter, year) over day ticks."""
    day = lambda c: F.date_add(F.lit("1970-01-01").cast("date"), c.cast("int"))
    first = lambda c: F.date_trunc(unit, day(c)).cast("date")
    step = {"week": "INTERVAL 7 DAY", "month": "INTERVAL 1 MONTH", "quarter": "INTERVAL 3 MONTH", "year": "INTERVAL 1 YEAR"}[unit]
    slots = rows.withColumn("_slot", F.explode(F.sequence(first(F.col("_s")), first(F.col("_e") - 1), F.expr(step))))
    tick = lambda d: F.datediff(d, F.lit("1970-01-01").cast("date")).cast("long")
    return aggregated(slots, spec, F.col("_slot"), lambda s: (tick(s), tick((s + F.expr(step)).cast("date"))))


def aggregated(slots: DataFrame, spec: Spec, slot, edges) -> DataFrame:
    out = []
    for a in spec.aggs:
        v = f"_v{spec.value_of(a)}"
        f = {"count": F.count, "sum": F.sum, "max": F.max, "min": F.min}
        out.append((F.round(F.avg(v), 6) if a.kind == "avg" else f[a.kind](v)).alias(a.out))
    got = slots.groupBy(*spec.by, slot.alias("_slot")).agg(*out)
    b, e = edges(F.col("_slot"))
    return got.select(*spec.by, b.alias("begin"), e.alias("end"), *(a.out for a in spec.aggs))
