"""Buckets of time: end pieces, meta arrays, their combination, and the two-level distributed form.

A row that reaches over several buckets is stored in the first and the last of them only; the buckets
between are covered wholly and get its value through the meta array, one entry a bucket. So at most
two pieces a row are moved, however long rows live. With `absorb`, an end piece that fills its bucket
goes to the meta array too.

The meta entry of a bucket takes part as one more row [left edge, right edge): whatever method then
runs inside a bucket combines it with the pieces, buckets without pieces still yield their stretch, and buckets
without either are gaps.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.operators.model import Spec, joined
from chronoagg.operators.sweep import counters, finished, locate, tally, to_deltas


class Edges:
    """Buckets [edge i, edge i+1) over [lo, hi)."""

    def __init__(self, cuts, lo: int, hi: int):
        self.cuts = [c for c in cuts if lo < c < hi]
        self.all = [lo, *self.cuts, hi]

    def __len__(self) -> int:
        return len(self.all) - 1

    def left(self, b):
        return F.element_at(F.array(*(F.lit(x).cast("long") for x in self.all)), (b + 1).cast("int"))

    def right(self, b):
        return F.element_at(F.array(*(F.lit(x).cast("long") for x in self.all)), (b + 2).cast("int"))


def located(rows: DataFrame, edges: Edges) -> DataFrame:
    """_sb, _eb: buckets of the first and last covered tick."""
    found = F.struct(locate(F.col("_s"), edges.cuts).alias("_sb"), locate(F.col("_e") - 1, edges.cuts).alias("_eb"))
    # Through a generator, so that the optimiser computes them once instead of in every expression they are used in.
    return rows.select("*", F.inline(F.array(found)))


def bucketize(rows: DataFrame, edges: Edges, replicate: str = "ends", absorb: bool = False) -> tuple[DataFrame, DataFrame]:
    """(pieces with _b, covers with _fc and _lc: first and last bucket covered wholly).

    replicate: "ends" or "all" (a piece in every overlapped bucket, no covers).
    """
    r = located(rows, edges)
    keep = [c for c in rows.columns if c not in ("_s", "_e")]
    if replicate == "all":
        p = r.withColumn("_b", F.explode(F.sequence("_sb", "_eb")))
        p = p.select(*keep, "_b", F.greatest("_s", edges.left(F.col("_b"))).alias("_s"), F.least("_e", edges.right(F.col("_b"))).alias("_e"))
        return p, r.filter(F.lit(False)).select(*keep, F.col("_sb").alias("_fc"), F.col("_eb").alias("_lc"))
    r = r.withColumns({"_le": edges.left(F.col("_sb")), "_re": edges.right(F.col("_eb"))})
    one = F.col("_sb") == F.col("_eb")
    fills_head = (F.col("_s") == F.col("_le")) & ((~one) | (F.col("_e") == F.col("_re"))) if absorb else F.lit(False)
    fills_tail = (F.col("_e") == F.col("_re")) & ((~one) | (F.col("_s") == F.col("_le"))) if absorb else F.lit(False)
    r = r.withColumns({"_ch": fills_head, "_ct": fills_tail})
    head = F.struct(F.col("_sb").alias("_b"), F.col("_s").alias("_s"), F.when(one, F.col("_e")).otherwise(edges.right(F.col("_sb"))).alias("_e"), (~F.col("_ch")).alias("_ok"))
    tail = F.struct(F.col("_eb").alias("_b"), F.when(one, F.col("_s")).otherwise(edges.left(F.col("_eb"))).alias("_s"), F.col("_e").alias("_e"), (~one & ~F.col("_ct")).alias("_ok"))
    pieces = r.select(*keep, F.inline(F.filter(F.array(head, tail), lambda x: x["_ok"]))).drop("_ok")
    fc = F.when(F.col("_ch"), F.col("_sb")).otherwise(F.col("_sb") + 1)
    lc = F.when(F.col("_ct"), F.col("_eb")).otherwise(F.col("_eb") - 1)
    covers = r.select(*keep, fc.alias("_fc"), lc.alias("_lc")).filter("_fc <= _lc")
    return pieces, covers


def summed(rows: DataFrame, spec: Spec, keys) -> DataFrame:
    """Rows merged by keys: _n, _s<i>, _c<i> of counters, and _hi<i>, _lo<i>."""
    aggs = [F.count(F.lit(1)).alias("_n")]
    for c in counters(spec)[1:]:
        v = f"_v{c[1:]}"
        aggs.append((F.sum(v) if c[0] == "s" else F.count(v)).alias(f"_{c}"))
    for i in range(len(spec.values)):
        aggs += [F.max(f"_v{i}").alias(f"_hi{i}"), F.min(f"_v{i}").alias(f"_lo{i}")]
    return rows.groupBy(*keys).agg(*aggs)


def build_meta(covers: DataFrame, spec: Spec, extremes: bool) -> DataFrame:
    """One row a (group, bucket) that something covers: _b and the merged counters or extremes.

    Covers are first merged by (first, last) bucket, N_B squared rows a group at most. Counters then
    need constant work a row: add at the first, take after the last, and run a sum over buckets. Extremes
    cannot be taken back, so the merged rows are spread over their buckets.
    """
    by = list(spec.by)
    merged = summed(covers, spec, [*by, "_fc", "_lc"])
    if extremes:
        spread = merged.withColumn("_b", F.explode(F.sequence("_fc", "_lc")))
        cols = [f(f"_{p}{i}").alias(f"_{p}{i}") for i in range(len(spec.values)) for p, f in (("hi", F.max), ("lo", F.min))]
        return spread.groupBy(*by, "_b").agg(F.sum("_n").alias("_n"), *cols)
    names = ["_n", *(f"_{c}" for c in counters(spec)[1:])]

    def side(at, sign):
        return F.struct(at.alias("_b"), *((F.coalesce(F.col(c), F.lit(0)) * sign).alias(c) for c in names))

    d = merged.select(*by, F.inline(F.array(side(F.col("_fc"), 1), side(F.col("_lc") + 1, -1))))
    d = d.groupBy(*by, "_b").agg(*(F.sum(c).alias(c) for c in names))
    w = Window.partitionBy(*by).orderBy("_b")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    steps = d.select(*by, "_b", F.lead("_b").over(w).alias("_to"), *(F.sum(c).over(run).alias(c) for c in names)).filter("_n > 0 and _to is not null")
    return steps.withColumn("_b", F.explode(F.sequence("_b", F.col("_to") - 1))).drop("_to")


def single(rows: DataFrame, spec: Spec) -> DataFrame:
    """Pieces in the merged form, each standing for one row."""
    cols = [F.lit(1).cast("long").alias("_n")]
    for c in counters(spec)[1:]:
        v = F.col(f"_v{c[1:]}")
        cols.append(v.alias(f"_{c}") if c[0] == "s" else v.isNotNull().cast("long").alias(f"_{c}"))
    extra = [c for c in ("_p",) if c in rows.columns]
    return rows.select(*spec.by, *extra, "_b", "_s", "_e", *cols)


def swept_in_buckets(parts: DataFrame, spec: Spec, keys) -> DataFrame:
    """Sweep of merged rows inside each bucket; nothing is carried in, since pieces are clipped."""
    names = counters(spec)
    t = tally(to_deltas(parts, spec), spec, [*keys, "tick"])
    w = Window.partitionBy(*keys).orderBy("tick")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    rows = t.select(*keys, F.col("tick").alias("begin"), F.lead("tick").over(w).alias("end"), *(F.sum(f"d_{c}").over(run).alias(c) for c in names))
    return rows.filter("end is not null")


def bucket_counters(rows: DataFrame, spec: Spec, edges: Edges, replicate: str = "ends", absorb: bool = False, inner: str = "sweep") -> DataFrame:
    """(by, _b, begin, end, counters) by end pieces and meta array; inner: "sweep" (tallies, no Python) or a kernel of stepfn.ADDING."""
    pieces, covers = bucketize(rows, edges, replicate, absorb)
    parts = single(pieces, spec)
    if replicate == "ends" and len(edges) > 1:
        meta = build_meta(covers, spec, extremes=False)
        entry = meta.select(*spec.by, "_b", edges.left(F.col("_b")).alias("_s"), edges.right(F.col("_b")).alias("_e"), "_n", *(f"_{c}" for c in counters(spec)[1:]))
        parts = parts.unionByName(entry)
    if inner != "sweep":
        from chronoagg.operators import stepfn

        return stepfn.added(parts, [*spec.by, "_b"], counters(spec), inner)
    return swept_in_buckets(parts, spec, [*spec.by, "_b"])


def bucket_extreme(rows: DataFrame, spec: Spec, edges: Edges, i: int, kind: str, inner: str, fuse: bool = True, absorb: bool = False, replicate: str = "ends") -> DataFrame:
    """(by, _b, begin, end, v): maximum or minimum of value i by pieces, meta array and a kernel."""
    from chronoagg.operators import stepfn

    rows = rows.filter(F.col(f"_v{i}").isNotNull())
    pieces, covers = bucketize(rows, edges, replicate, absorb)
    parts = pieces.select(*spec.by, "_b", "_s", "_e", F.col(f"_v{i}").alias("v"))
    if replicate == "ends" and len(edges) > 1:
        meta = build_meta(covers, spec, extremes=True)
        v = F.col(f"_hi{i}" if kind == "max" else f"_lo{i}")
        parts = parts.unionByName(meta.select(*spec.by, "_b", edges.left(F.col("_b")).alias("_s"), edges.right(F.col("_b")).alias("_e"), v.alias("v")))
    return stepfn.aggregate(parts, [*spec.by, "_b"], inner, 1 if kind == "max" else -1, fuse)


# Two levels: processors own runs of local buckets.


def split_levels(covers: DataFrame, spec: Spec, local: int) -> tuple[DataFrame, DataFrame]:
    """(local covers as bucket runs, global covers as processor runs), computed once where a row starts.

    Every covered bucket is in exactly one: processors between the first and last are covered as a whole.
    """
    fp, lp = F.floor(F.col("_fc") / local).cast("int"), F.floor(F.col("_lc") / local).cast("int")
    # Whole processors inside the run of covered buckets.
    g1 = F.when(F.col("_fc") % local == 0, fp).otherwise(fp + 1)
    g2 = F.when((F.col("_lc") + 1) % local == 0, lp).otherwise(lp - 1)
    r = covers.withColumns({"_g1": g1, "_g2": g2})
    keep = [c for c in covers.columns if c not in ("_fc", "_lc")]
    whole = r.filter("_g1 <= _g2").select(*keep, F.col("_g1").alias("_fc"), F.col("_g2").alias("_lc"))
    none = F.col("_g1") > F.col("_g2")
    before = F.struct(F.col("_fc").alias("a"), F.when(none, F.col("_lc")).otherwise(F.col("_g1") * local - 1).alias("z"))
    after = F.struct(F.when(none, F.lit(1)).otherwise((F.col("_g2") + 1) * local).alias("a"), F.when(none, F.lit(0)).otherwise(F.col("_lc")).alias("z"))
    part = r.select(*keep, F.explode(F.filter(F.array(before, after), lambda x: x["a"] <= x["z"])).alias("_x"))
    return part.select(*keep, F.col("_x.a").alias("_fc"), F.col("_x.z").alias("_lc")), whole


def metas(rows: DataFrame, spec: Spec, edges: Edges, local: int, extremes: bool = False, absorb: bool = False):
    """(pieces, local meta by _b, global meta by _p)."""
    pieces, covers = bucketize(rows, edges, "ends", absorb)
    own, whole = split_levels(covers, spec, local)
    # A run of local covers never crosses processors, so spreading it costs at most `local` rows.
    return pieces, build_meta(own, spec, extremes), build_meta(whole, spec, extremes).withColumnRenamed("_b", "_p")


def parallel_counters(rows: DataFrame, spec: Spec, edges: Edges, processors: int, local: int) -> DataFrame:
    """(by, _p, _b, begin, end, counters): pieces go to their processor; the result stays there.

    The global meta array (a row a processor and group) is combined by partial and final aggregation
    and joined to the processor's buckets.
    """
    pieces, lm, gm = metas(rows, spec, edges, local)
    cs = ["_n", *(f"_{c}" for c in counters(spec)[1:])]
    parts = single(pieces, spec)
    grid = rows.sparkSession.range(len(edges)).select(F.col("id").cast("int").alias("_b")).withColumn("_p", F.floor(F.col("_b") / local).cast("int"))
    spread = gm.join(F.broadcast(grid), "_p").select(*spec.by, "_b", *cs)
    both = lm.select(*spec.by, "_b", *cs).unionByName(spread).groupBy(*spec.by, "_b").agg(*(F.sum(c).alias(c) for c in cs))
    entry = both.select(*spec.by, "_b", edges.left(F.col("_b")).alias("_s"), edges.right(F.col("_b")).alias("_e"), *cs)
    parts = parts.unionByName(entry).withColumn("_p", F.floor(F.col("_b") / local).cast("int"))
    parts = parts.repartition(processors, "_p")
    return swept_in_buckets(parts, spec, [*spec.by, "_p", "_b"])


def parallel_extreme(rows: DataFrame, spec: Spec, edges: Edges, processors: int, local: int, i: int, kind: str, inner: str, fuse: bool = True) -> DataFrame:
    from chronoagg.operators import stepfn

    rows = rows.filter(F.col(f"_v{i}").isNotNull())
    pieces, lm, gm = metas(rows, spec, edges, local, extremes=True)
    name, f = (f"_hi{i}", F.max) if kind == "max" else (f"_lo{i}", F.min)
    grid = rows.sparkSession.range(len(edges)).select(F.col("id").cast("int").alias("_b")).withColumn("_p", F.floor(F.col("_b") / local).cast("int"))
    spread = gm.join(F.broadcast(grid), "_p").select(*spec.by, "_b", F.col(name).alias("v"))
    both = lm.select(*spec.by, "_b", F.col(name).alias("v")).unionByName(spread).groupBy(*spec.by, "_b").agg(f("v").alias("v"))
    entry = both.select(*spec.by, "_b", edges.left(F.col("_b")).alias("_s"), edges.right(F.col("_b")).alias("_e"), "v")
    parts = pieces.select(*spec.by, "_b", "_s", "_e", F.col(f"_v{i}").alias("v")).unionByName(entry)
    parts = parts.withColumn("_p", F.floor(F.col("_b") / local).cast("int")).repartition(processors, "_p")
    return stepfn.aggregate(parts, [*spec.by, "_p", "_b"], inner, 1 if kind == "max" else -1, fuse)


def with_finish(rows: DataFrame, spec: Spec) -> DataFrame:
    return finished(rows, spec)


__all__ = ["Edges", "bucket_counters", "bucket_extreme", "bucketize", "build_meta", "joined", "metas", "parallel_counters", "parallel_extreme", "split_levels"]
