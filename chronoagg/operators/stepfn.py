"""Step functions (T, M): rising ticks and the value between each two, NULL (nil) where no row is alive.

Three kernels take the rows of one bucket and return its step function of the maximum (the minimum
is the maximum of negated values):

* `merge_all` merges functions pairwise, bottom up, fusing equal neighbours at every level;
* `painted` lays values on ranks of ticks through a sparse table, wholly in array operations;
* `heap_sweep` sweeps a sorted list of endpoints with a heap of live and a heap of dead values.

`aggregate` runs a kernel once on each task's rows of a (group, bucket), which throws away rows that
are nowhere the maximum, and once more after one exchange of what is left.
"""

from __future__ import annotations

import heapq
from decimal import Decimal

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


class StepFunction:
    """ticks (k + 1), values (k) and which values are there (k); equal neighbours fused."""

    __slots__ = ("there", "ticks", "values")

    def __init__(self, ticks, values, there=None, fuse: bool = True):
        t, m = np.asarray(ticks, np.int64), np.asarray(values, np.int64)
        x = np.ones(len(m), bool) if there is None else np.asarray(there, bool)
        m = np.where(x, m, 0)
        if fuse and len(m):
            new = np.ones(len(m), bool)
            new[1:] = (m[1:] != m[:-1]) | (x[1:] != x[:-1])
            last = t[-1]
            t, m, x = np.append(t[:-1][new], last), m[new], x[new]
        self.ticks, self.values, self.there = t, m, x

    def on(self, grid: np.ndarray):
        """(values, there) on the elementary stretches of a grid that holds all ticks."""
        at = np.searchsorted(self.ticks, grid[:-1], "right") - 1
        inside = (at >= 0) & (at < len(self.values))
        at = np.clip(at, 0, max(len(self.values) - 1, 0))
        return self.values[at], inside & self.there[at]

    def merged(self, other: StepFunction, op: str = "max", fuse: bool = True) -> StepFunction:
        grid = np.union1d(self.ticks, other.ticks)
        (a, xa), (b, xb) = self.on(grid), other.on(grid)
        both = np.maximum(a, b) if op == "max" else np.minimum(a, b) if op == "min" else a + b
        return StepFunction(grid, np.where(xa & xb, both, np.where(xa, a, b)), xa | xb, fuse)

    def rows(self):
        x = self.there
        return self.ticks[:-1][x], self.ticks[1:][x], self.values[x]


def merge_all(s, e, v, op: str = "max", fuse: bool = True, sizes: list | None = None) -> StepFunction | None:
    """Balanced pairwise merging, all pairs of a level at once; `sizes` receives the number of functions of each level.

    A level is flat: (function, tick, value from there on, whether there is one), each function by rising ticks.
    """
    s, e, v = (np.asarray(x, np.int64) for x in (s, e, v))
    if not len(s):
        return None
    count = len(s)
    fn = np.repeat(np.arange(count), 2)
    tick, value, there = np.column_stack((s, e)).ravel(), np.column_stack((v, np.zeros_like(v))).ravel(), np.tile([True, False], count)
    join = {"max": np.maximum, "min": np.minimum, "+": np.add}[op]
    while count > 1:
        pair = fn >> 1
        order = np.lexsort((tick, pair))
        pair, side, tick, value, there = pair[order], (fn & 1)[order], tick[order], value[order], there[order]
        at = np.arange(len(pair))
        begins = np.maximum.accumulate(np.where(np.diff(pair, prepend=-1) != 0, at, 0))
        now = []
        for k in (0, 1):  # what each side's latest step says
            last = np.maximum.accumulate(np.where(side == k, at, -1))
            known = last >= begins
            last = np.maximum(last, 0)
            now.append((value[last], there[last] & known))
        (a, xa), (b, xb) = now
        value, there = np.where(xa & xb, join(a, b), np.where(xa, a, b)), xa | xb
        value[~there] = 0
        stay = np.append((pair[1:] != pair[:-1]) | (tick[1:] != tick[:-1]), True)
        fn, tick, value, there = pair[stay], tick[stay], value[stay], there[stay]
        if fuse:
            new = np.append(True, (fn[1:] != fn[:-1]) | (value[1:] != value[:-1]) | (there[1:] != there[:-1]))
            fn, tick, value, there = fn[new], tick[new], value[new], there[new]
        count = (count + 1) // 2
        if sizes is not None:
            sizes.append(count)
    return StepFunction(tick, value[:-1], there[:-1], fuse)


def painted(s, e, v, fuse: bool = True) -> StepFunction | None:
    """Maximum on every elementary stretch: each row marks two overlapping power-of-two runs of
    ranks; marks are then passed down level by level."""
    if not len(s):
        return None
    grid = np.unique(np.concatenate((s, e)))
    a, b = np.searchsorted(grid, s), np.searchsorted(grid, e)
    n, low = len(grid) - 1, np.iinfo(np.int64).min
    level = np.frexp((b - a).astype(np.float64))[1] - 1
    marks = None
    for k in range(int(level.max()), -1, -1):
        now = np.full(max(n - (1 << k) + 1, 1), low)
        if marks is not None:
            half = 1 << k
            now[: len(marks)] = marks
            up = slice(half, half + len(marks))
            now[up] = np.maximum(now[up], marks)
        own = level == k
        np.maximum.at(now, a[own], v[own])
        np.maximum.at(now, b[own] - (1 << k), v[own])
        marks = now
    return StepFunction(grid, marks, marks != low, fuse)


def heap_sweep(s, e, v, fuse: bool = True, counters: dict | None = None) -> StepFunction | None:
    """All 2N endpoints sorted, ends first at a tick; equal tops of the two heaps cancel."""
    if not len(s):
        return None
    ends = sorted([(t, 1, m) for t, m in zip(s, v)] + [(t, 0, m) for t, m in zip(e, v)])
    live, dead, ticks, values, there, moves = [], [], [], [], [], 0
    for i, (t, kind, m) in enumerate(ends):
        heapq.heappush(live if kind else dead, -int(m))
        moves += 1
        while dead and live and dead[0] == live[0]:
            heapq.heappop(live)
            heapq.heappop(dead)
            moves += 2
        if i + 1 == len(ends) or ends[i + 1][0] != t:
            ticks.append(t)
            values.append(-live[0] if live else 0)
            there.append(bool(live))
    if counters is not None:
        counters.update(nodes=len(ends), heap_moves=moves)
    return StepFunction(ticks, values[:-1], there[:-1], fuse)


def in_order(v: np.ndarray) -> np.ndarray:
    """Doubles as whole numbers in the same order (NaN last, as Spark has it)."""
    bits = (np.where(np.isnan(v), np.nan, v).astype(np.float64) + 0.0).view(np.int64)
    return np.where(bits < 0, bits ^ np.iinfo(np.int64).max, bits)


def from_order(n: np.ndarray) -> np.ndarray:
    return np.where(n < 0, n ^ np.iinfo(np.int64).max, n).astype(np.int64).view(np.float64)


def _of_decimals(pieces: DataFrame, kind: T.DecimalType, of) -> DataFrame:
    """Decimals by their unscaled values; those of more than 18 digits are an error, not a rounding."""
    scale = min(kind.scale, 18)
    v = F.col("v").cast(T.DecimalType(18, scale))
    if kind.precision > 18:
        fits = F.abs(F.col("v")) < F.lit(Decimal(10) ** (18 - scale))
        v = F.when(fits & (F.expr(f"try_cast(v AS decimal(18, {scale}))") == F.col("v")), F.expr(f"try_cast(v AS decimal(18, {scale}))")).otherwise(F.raise_error(F.lit("a decimal of more than 18 digits has no maximum or minimum over time")).cast(T.DecimalType(18, scale)))
    got = of(pieces.filter("v is not null").withColumn("v", (v * F.lit(Decimal(10**scale))).cast("long")))
    return got.withColumn("v", (F.col("v").cast("decimal(18,0)") * F.lit(Decimal(1).scaleb(-scale))).cast(kind))


def of_runs(runs, fuse: bool = True) -> StepFunction | None:
    """Rows (begin, end, value) in order of time as a step function; what lies between them is a gap."""
    ticks, values, there = [], [], []
    for b, e, x in runs:
        if ticks and ticks[-1] == b:
            ticks.pop()
        elif ticks:
            values.append(0)
            there.append(False)
        ticks += [b, e]
        values.append(x)
        there.append(True)
    return StepFunction(ticks, values, there, fuse) if ticks else None


def dense_instants(s, e, v, op: str = "max", fuse: bool = True, most: int = 20_000_000) -> StepFunction | None:
    """A place for each instant of a bucket; refuses buckets of more than `most` instants."""
    if not len(s):
        return None
    lo, n = int(s.min()), int(e.max() - s.min())
    if n > most:
        raise ValueError(f"a bucket of {n} instants is not dense enough (at most {most})")
    alive = np.zeros(n + 1, np.int64)
    np.add.at(alive, s - lo, 1)
    np.add.at(alive, e - lo, -1)
    there = np.cumsum(alive)[:-1] > 0
    if op == "+":
        value = np.zeros(n + 1, np.int64)
        np.add.at(value, s - lo, v)
        np.add.at(value, e - lo, -v)
        value = np.cumsum(value)[:-1]
    else:
        value = np.zeros(n, np.int64)
        for i in np.argsort(v, kind="stable"):  # greater values lie over lesser ones
            value[s[i] - lo : e[i] - lo] = v[i]
    return StepFunction(np.arange(lo, lo + n + 1), value, there, fuse)


def _tree(name: str, sorts: bool = False):
    def kernel(s, e, v, op: str = "max", fuse: bool = True):
        from chronoagg.baselines import trees

        if sorts:
            order = np.argsort(s, kind="stable")
            s, e, v = s[order], e[order], v[order]
        runs, _ = trees.KERNELS[name](s.tolist(), e.tolist(), v.tolist(), "sum" if op == "+" else op)
        return of_runs(runs, fuse)

    return kernel


#: What can run inside a bucket, for the maximum and for sums; trees and heaps go row by row.
KERNELS = {
    "step_merge": merge_all, "paint": painted, "two_heap": heap_sweep, "dense": dense_instants,
    "aggregation_tree": _tree("aggregation_tree"), "k_ordered_tree": _tree("k_ordered_tree", True), "point_tree": _tree("point_tree"),
}
ADDING = {
    "step_merge": merge_all, "dense": dense_instants, "aggregation_tree": KERNELS["aggregation_tree"],
    "k_ordered_tree": KERNELS["k_ordered_tree"], "point_tree": KERNELS["point_tree"], "balanced_tree": _tree("balanced_tree"),
}
#: Bits of one value where row by row kernels add several at once, in one whole number.
WIDE = 96


def _added_at_once(inner: str, s, e, columns, grid):
    """Sums of several columns on the stretches of a grid, by one run of a row by row kernel."""
    from chronoagg.baselines import trees

    order = np.argsort(s, kind="stable") if inner == "k_ordered_tree" else slice(None)
    put = [0] * len(s)
    for c in columns:
        put = [(p << WIDE) + x for p, x in zip(put, c[order].tolist())]
    runs, _ = trees.KERNELS[inner](s[order].tolist(), e[order].tolist(), put, "sum")
    at = np.searchsorted(grid, np.fromiter((r[0] for r in runs), np.int64, len(runs)))
    rest, half, out = [r[2] for r in runs], 1 << WIDE - 1, []
    for _ in columns:
        own = [((p + half) & (2 * half - 1)) - half for p in rest]
        rest = [(p - x) >> WIDE for p, x in zip(rest, own)]
        sums = np.zeros(len(grid) - 1, np.int64)
        sums[at] = own
        out.append(sums)
    return out[::-1]


def added(pieces: DataFrame, keys, names, inner: str) -> DataFrame:
    """(keys, begin, end, names) of pieces (keys, _s, _e, _<name>): whole numbers summed over time by a kernel.

    A (group, bucket) is in one task's memory, as for `aggregate`. Stretches end where a piece begins or ends.
    """
    keys, kernel = list(keys), ADDING[inner]
    fields = {f.name: f for f in pieces.schema.fields}
    for n in names:
        if not isinstance(fields[f"_{n}"].dataType, (T.LongType, T.IntegerType)):
            raise TypeError(f"{inner} adds whole numbers only; take the tally for {fields[f'_{n}'].dataType.simpleString()}")
    out = T.StructType([*(fields[k] for k in keys), *(T.StructField(n, T.LongType()) for n in ("begin", "end", *names))])

    def run(table):
        import pyarrow as pa

        s, e = (table.column(c).to_numpy().astype(np.int64) for c in ("_s", "_e"))
        grid = np.unique(np.concatenate((s, e)))
        columns = [table.column(f"_{n}").to_numpy().astype(np.int64) for n in names]
        if inner.endswith("_tree"):
            sums = _added_at_once(inner, s, e, columns, grid)
        else:
            sums = []
            for c in columns:
                v, there = kernel(s, e, c, op="+").on(grid)
                sums.append(np.where(there, v, 0))
        one = [pa.array([table.column(k)[0].as_py()] * (len(grid) - 1), table.schema.field(k).type) for k in keys]
        return pa.Table.from_arrays([*one, *(pa.array(x) for x in (grid[:-1], grid[1:], *sums))], [*keys, "begin", "end", *names])

    return pieces.select(*keys, "_s", "_e", *(F.coalesce(f"_{n}", F.lit(0)).cast("long").alias(f"_{n}") for n in names)).groupBy(*keys).applyInArrow(run, out)


def aggregate(pieces: DataFrame, keys, inner: str = "step_merge", sign: int = 1, fuse: bool = True, partial: bool = True) -> DataFrame:
    """(keys, begin, end, v) of pieces (keys, _s, _e, v): the maximum (sign -1: minimum) over time.

    A (group, bucket) is in one task's memory: choose as many buckets as keep it small.
    """
    keys = list(keys)
    kernel = KERNELS[inner]
    given = pieces.schema["v"].dataType
    if isinstance(given, T.DecimalType):
        return _of_decimals(pieces, given, lambda p: aggregate(p, keys, inner, sign, fuse, partial))
    kind = given if isinstance(given, (T.FloatType, T.DoubleType)) else T.LongType()
    fields = {f.name: f for f in pieces.schema.fields}
    out = T.StructType([*(fields[k] for k in keys), *(T.StructField(n, T.LongType()) for n in ("begin", "end")), T.StructField("v", kind)])
    floats = {T.FloatType(): np.float32, T.DoubleType(): np.float64}.get(kind)

    def run(s, e, v, fused):
        v = in_order(v) if floats else v.astype(np.int64)
        f = kernel(s, e, v if sign > 0 else ~v, fuse=fused)
        if f is None:
            return (np.empty(0, np.int64),) * 2 + (np.empty(0, floats or np.int64),)
        b, e, v = f.rows()
        v = v if sign > 0 else ~v
        return b, e, from_order(v).astype(floats) if floats else v

    def columns(table):
        return [table.column(n).to_numpy() for n in ("_s", "_e", "v")]

    def first(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        for batch in batches:
            table = pa.Table.from_batches([batch])
            table = table.filter(pc.is_valid(table.column("v")))
            if not table.num_rows:
                continue
            heads = table.select(keys).append_column("_row", pa.array(np.arange(table.num_rows))).group_by(keys).aggregate([("_row", "list")]) if keys else None
            groups = [(None, None)] if heads is None else zip(heads.select(keys).to_pylist(), heads.column("_row_list").to_pylist())
            for key, rows in groups:
                part = table if rows is None else table.take(pa.array(rows))
                b, e, v = run(*columns(part), True)
                yield pa.RecordBatch.from_arrays([*(pa.array([key[k]] * len(b), table.schema.field(k).type) for k in keys), pa.array(b), pa.array(e), pa.array(v)], [*keys, "_s", "_e", "v"])

    def last(table):
        import pyarrow as pa

        b, e, v = run(*columns(table), fuse)
        return pa.Table.from_arrays([*(pa.array([table.column(k)[0].as_py()] * len(b), table.schema.field(k).type) for k in keys), pa.array(b), pa.array(e), pa.array(v)], [*keys, "begin", "end", "v"])

    pieces = pieces.select(*keys, "_s", "_e", "v").filter("v is not null")
    if partial and fuse:
        pieces = pieces.mapInArrow(first, T.StructType([*(fields[k] for k in keys), *(T.StructField(n, T.LongType()) for n in ("_s", "_e")), T.StructField("v", kind)]))
    return pieces.groupBy(*keys).applyInArrow(last, out)
