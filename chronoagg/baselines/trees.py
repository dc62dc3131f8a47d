"""Baseline algorithms as in-memory kernels with counters, for comparison and for small inputs.

Each takes arrays of begins, ends and values and returns rows (begin, end, value) of the constant
intervals in which a row is alive, and a dict of counters. kind is "count", "sum", "max" or "min".
`kernel_aggregate` runs one in Spark, a group in one task; groups of over `limit` rows are cut along time.
"""

from __future__ import annotations

import bisect
import heapq
from collections import deque

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import types as T


class _Op:
    def __init__(self, kind: str):
        self.add = {"count": lambda a, b: a + b, "sum": lambda a, b: a + b, "max": max, "min": min}[kind]
        self.one = kind == "count"

    def both(self, a, b):
        return b if a is None else a if b is None else self.add(a, b)


class AggregationTree:
    """Unbalanced tree of intervals: inner nodes split at an endpoint, leaves are the constant
    intervals, and a value sits at the highest nodes its row covers. Built in arrival order, so input
    sorted by begin gives a chain. 1 + 2 x distinct endpoints nodes."""

    __slots__ = ("alive", "at", "free", "left", "lo", "nodes", "op", "right", "root", "value", "visits")

    def __init__(self, op: _Op):
        self.op, self.at, self.left, self.right, self.value, self.alive = op, [None], [-1], [-1], [None], [0]
        self.root, self.nodes, self.visits, self.free = 0, 1, 0, []
        self.lo = None  # where the root begins, once what lay before it is given back

    def _leaf(self):
        self.nodes += 1
        if self.free:  # a node that was given back
            i = self.free.pop()
            self.at[i], self.left[i], self.right[i], self.value[i], self.alive[i] = None, -1, -1, None, 0
            return i
        self.at.append(None)
        self.left.append(-1)
        self.right.append(-1)
        self.value.append(None)
        self.alive.append(0)
        return len(self.at) - 1

    def insert(self, s, e, v):
        at, left, right, value, alive, add = self.at, self.left, self.right, self.value, self.alive, self.op.add
        i, lo, hi, seen, covered = self.root, self.lo, None, 1, []
        # Down to the node that parts the row's begin from its end.
        while not (s == lo and e == hi):
            m = at[i]
            if m is None:
                m = at[i] = s if lo is None or s > lo else e
                left[i], right[i] = self._leaf(), self._leaf()
            seen += 1
            if e <= m:
                i, hi = left[i], m
            elif s >= m:
                i, lo = right[i], m
            else:
                break
        if s == lo and e == hi:
            covered.append(i)
        else:
            j = left[i]
            while s != lo:  # along the begin: right children are covered
                k = at[j]
                if k is None:
                    k = at[j] = s
                    left[j], right[j] = self._leaf(), self._leaf()
                seen += 1
                if s < k:
                    covered.append(right[j])
                    seen += 1
                    j = left[j]
                else:
                    j, lo = right[j], k
            covered.append(j)
            j = right[i]
            seen += 1
            while e != hi:  # along the end: left children are covered
                k = at[j]
                if k is None:
                    k = at[j] = e
                    left[j], right[j] = self._leaf(), self._leaf()
                seen += 1
                if e > k:
                    covered.append(left[j])
                    seen += 1
                    j = right[j]
                else:
                    j, hi = left[j], k
            covered.append(j)
        self.visits += seen
        for j in covered:
            x = value[j]
            value[j] = v if x is None else x if v is None else add(x, v)
            alive[j] += 1

    def rows(self, root=None, lo=None):
        """Constant intervals in time order with the values gathered on the way down."""
        out, todo = [], [(self.root if root is None else root, lo, None, None, 0)]
        while todo:
            i, a, b, v, n = todo.pop()
            v, n = self.op.both(v, self.value[i]), n + self.alive[i]
            if self.at[i] is None:
                if n and a is not None and b is not None:
                    out.append((a, b, v))
            else:
                todo.append((self.right[i], self.at[i], b, v, n))
                todo.append((self.left[i], a, self.at[i], v, n))
        return out


def aggregation_tree(s, e, v, kind="count"):
    op = _Op(kind)
    tree = AggregationTree(op)
    for a, b, x in zip(s, e, v):
        tree.insert(a, b, 1 if op.one else x)
    return tree.rows(), {"nodes": tree.nodes, "visits": tree.visits}


def k_ordered_tree(s, e, v, kind="count", k=1):
    """The tree for input at most k places from its order by begin: what lies before any begin that can
    still come is emitted and its nodes are freed. Raises if the input is less ordered."""
    op = _Op(kind)
    tree, out, seen, most = AggregationTree(op), [], deque(maxlen=2 * k + 1), 0
    low = first = done = None
    for i, (a, b, x) in enumerate(zip(s, e, v)):
        if low is not None and a < low:
            raise ValueError(f"row {i} is more than {k} places out of order")
        tree.insert(a, b, 1 if op.one else x)
        seen.append(a)
        if i >= 2 * k:
            low = seen[0] if low is None else max(low, seen[0])
            if low != done:
                first, done = _give_back(tree, low, first, out), low
        most = max(most, len(tree.at))
    out += _closed(tree, tree.root, first, None, None, 0)
    return out, {"nodes": tree.nodes, "most_nodes": most, "visits": tree.visits}


def _give_back(tree, low, first, out):
    """Emit what lies before `low` and free its nodes, wherever on the left edge of the tree they hang (an end far
    ahead may be the root for long). The tree then begins at the returned instant."""
    op, up, i, v, n = tree.op, -1, tree.root, None, 0
    while tree.at[i] is not None:
        m = tree.at[i]
        if m > low:
            v, n, up, i = op.both(v, tree.value[i]), n + tree.alive[i], i, tree.left[i]
            continue
        left, right = tree.left[i], tree.right[i]
        out += _closed(tree, left, first, m, op.both(v, tree.value[i]), n + tree.alive[i])
        tree.value[right] = op.both(tree.value[i], tree.value[right])
        tree.alive[right] += tree.alive[i]
        tree.free += [i, *_below(tree, left)]
        if up < 0:
            tree.root = right
        else:
            tree.left[up] = right
        i, first, tree.lo = right, m, m
    return first


def _below(tree, i):
    """All nodes of a subtree."""
    out, todo = [], [i]
    while todo:
        j = todo.pop()
        out.append(j)
        if tree.at[j] is not None:
            todo += [tree.left[j], tree.right[j]]
    return out


def _closed(tree, root, lo, hi, v0, n0):
    out, todo = [], [(root, lo, hi, v0, n0)]
    while todo:
        i, a, b, v, n = todo.pop()
        v, n = tree.op.both(v, tree.value[i]), n + tree.alive[i]
        if tree.at[i] is None:
            if n and a is not None and b is not None:
                out.append((a, b, v))
        else:
            todo.append((tree.right[i], tree.at[i], b, v, n))
            todo.append((tree.left[i], a, tree.at[i], v, n))
    return out


def presorted_balanced(s, e, v, kind="count"):
    """Rows sorted by begin, then a sweep over a balanced order of pending ends."""
    op, order = _Op(kind), np.argsort(s, kind="stable")
    ends, best, out, total, alive, last, steps = [], [], [], 0, 0, None, 0

    def emit(t):
        nonlocal last
        if alive and last is not None and t > last:
            out.append((last, t, total if kind in ("count", "sum") else sign * -best[0][0]))
        last = t

    sign = 1 if kind == "max" else -1
    for i in [*order, None]:
        a = None if i is None else s[i]
        while ends and (a is None or ends[0][0] <= a):
            t = ends[0][0]
            while best and best[0][1] < t:
                heapq.heappop(best)
            emit(t)
            while ends and ends[0][0] == t:
                total -= heapq.heappop(ends)[1]
                alive -= 1
                steps += 1
            while best and best[0][1] <= t:
                heapq.heappop(best)
        if i is None:
            break
        emit(a)
        x = 1 if op.one else v[i]
        heapq.heappush(ends, (e[i], x))
        if kind in ("max", "min"):
            heapq.heappush(best, (-sign * v[i], e[i]))
        total += x
        alive += 1
        steps += 1
    return out, {"visits": steps, "nodes": len(order)}


def point_tree(s, e, v, kind="count"):
    """Ordered map of endpoints; for maximum and minimum every node also keeps the values that begin
    and end there, and the sweep keeps all values alive in order."""
    op, starts, stops = _Op(kind), {}, {}
    for a, b, x in zip(s, e, v):
        starts.setdefault(a, []).append(1 if op.one else x)
        stops.setdefault(b, []).append(1 if op.one else x)
    out, live, total, last, alive, tracked, most = [], [], 0, None, 0, 0, 0
    extreme = kind in ("max", "min")
    for t in sorted(starts.keys() | stops.keys()):
        if alive:
            out.append((last, t, (live[-1] if kind == "max" else live[0]) if extreme else total))
        for x in stops.get(t, ()):
            alive -= 1
            total -= x
            if extreme:
                live.pop(bisect.bisect_left(live, x))
        for x in starts.get(t, ()):
            alive += 1
            total += x
            if extreme:
                bisect.insort(live, x)
                tracked += 1
        most, last = max(most, len(live)), t
    return out, {"nodes": len(starts.keys() | stops.keys()), "tracked_values": tracked, "most_alive": most}


class BalancedTree:
    """Red-black tree of distinct endpoints, each with what begins and what ends there."""

    def __init__(self):
        self.key, self.left, self.right, self.up, self.red, self.tally = [], [], [], [], [], []
        self.root, self.visits, self.rotations = -1, 0, 0

    def _turn(self, i, a, b):
        """Rotate i down to the a side; its b child comes up."""
        j = b[i]
        b[i] = a[j]
        if a[j] >= 0:
            self.up[a[j]] = i
        p = self.up[j] = self.up[i]
        if p < 0:
            self.root = j
        elif self.left[p] == i:
            self.left[p] = j
        else:
            self.right[p] = j
        a[j] = i
        self.up[i] = j
        self.rotations += 1

    def add(self, t, what, amount):
        i, p = self.root, -1
        while i >= 0:
            self.visits += 1
            if t == self.key[i]:
                self.tally[i][what] += amount
                return
            p, i = i, (self.left if t < self.key[i] else self.right)[i]
        n = len(self.key)
        self.key.append(t)
        for x in (self.left, self.right):
            x.append(-1)
        self.up.append(p)
        self.red.append(True)
        self.tally.append([0, 0, 0, 0])
        self.tally[n][what] += amount
        if p < 0:
            self.root = n
        elif t < self.key[p]:
            self.left[p] = n
        else:
            self.right[p] = n
        self._mend(n)
        return

    def _mend(self, i):
        up, red = self.up, self.red
        while up[i] >= 0 and red[up[i]]:
            p = up[i]
            g = up[p]
            a, b = (self.left, self.right) if self.left[g] == p else (self.right, self.left)
            u = b[g]
            if u >= 0 and red[u]:
                red[p] = red[u] = False
                red[g] = True
                i = g
                continue
            if b[p] == i:
                self._turn(p, a, b)
                i, p = p, up[p]
                p = up[i]
            red[p] = False
            red[g] = True
            self._turn(g, b, a)
        red[self.root] = False

    def in_order(self):
        todo, i = [], self.root
        while todo or i >= 0:
            while i >= 0:
                todo.append(i)
                i = self.left[i]
            i = todo.pop()
            yield self.key[i], self.tally[i]
            i = self.right[i]


def balanced_tree(s, e, v, kind="count"):
    """Two tallies a node (and two sums): what begins and ends at an instant; then one walk in order."""
    if kind not in ("count", "sum"):
        raise ValueError("a balanced tree of endpoints serves count and sum")
    tree = BalancedTree()
    for a, b, x in zip(s, e, v):
        for t, k in ((a, 0), (b, 1)):
            tree.add(t, k, 1)
        if kind == "sum":
            tree.add(a, 2, x)
            tree.add(b, 3, x)
    out, n, total, last = [], 0, 0, None
    for t, (b, f, x, y) in tree.in_order():
        if n:
            out.append((last, t, n if kind == "count" else total))
        n, total, last = n + b - f, total + x - y, t
    return out, {"nodes": len(tree.key), "visits": tree.visits, "rotations": tree.rotations}


KERNELS = {"aggregation_tree": aggregation_tree, "k_ordered_tree": k_ordered_tree, "presorted_balanced": presorted_balanced, "point_tree": point_tree, "balanced_tree": balanced_tree}


def kernel_aggregate(rows: DataFrame, name: str, kind: str, by=(), order: str | None = None, limit: int = 2_000_000, piece: int = 250_000, stitch: bool = True, **kw) -> DataFrame:
    """(by, begin, end, v) of rows (by, s, e, v): one group in one task, in arrival or in the given order.

    If a group has over `limit` rows, the line of time is cut in ranges of about `piece` rows of it, each with a tree of its own.
    Without `stitch`, cuts that are endpoints of other groups only stay in a group's result.
    """
    from pyspark.sql import functions as F

    keys = list(by) or ["_one"]
    rows = rows if by else rows.withColumn("_one", F.lit(1))
    rows = rows.filter("s < e").select(*keys, "s", "e", F.col("v").cast("long").alias("v"))
    most = rows.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0
    if most > limit:
        got = _in_ranges(rows, name, kind, keys, order, max(2, -(-most // piece)), kw, stitch)
    else:
        got = _in_tasks(rows, name, kind, keys, order, kw)
    return got if by else got.drop("_one")


def _in_tasks(rows: DataFrame, name: str, kind: str, keys, order, kw) -> DataFrame:
    fields = {f.name: f for f in rows.schema.fields}
    kernel = KERNELS[name]

    def run(table):
        import pyarrow as pa

        if order:
            table = table.sort_by([(c, "ascending") for c in order.split(",")])
        got, _ = kernel(*(table.column(c).to_pylist() for c in ("s", "e", "v")), kind, **kw)
        cols = list(zip(*got)) or [[], [], []]
        return pa.Table.from_arrays([*(pa.array([table.column(k)[0].as_py()] * len(got), table.schema.field(k).type) for k in keys), *(pa.array(c, pa.int64()) for c in cols)], [*keys, "begin", "end", "v"])

    out = T.StructType([*(fields[k] for k in keys), *(T.StructField(n, T.LongType()) for n in ("begin", "end", "v"))])
    return rows.groupBy(*keys).applyInArrow(run, out)


def _cut_at_endpoints(rows: DataFrame, n: int):
    """Edges of up to n ranges, all of them endpoints of some row (sketches keep whole numbers below 2 ** 53 as they are)."""
    from pyspark.sql import functions as F

    from chronoagg.operators import bounds, buckets

    lo, hi, cuts = bounds.measured(rows, min(n, 4096))
    if max(abs(lo), abs(hi)) >= 1 << 53:
        found = rows.select(F.explode(F.array("_s", "_e")).alias("t")).filter(F.col("t").isin(cuts)).distinct().collect()
        cuts = sorted(r[0] for r in found)
    return buckets.Edges(cuts, lo, hi)


def _in_ranges(rows: DataFrame, name: str, kind: str, keys, order, n: int, kw, stitch: bool = True) -> DataFrame:
    """A tree for each (group, range of time). Rows over several ranges are stored in the first and the last; those
    between get them merged as one more row. Cuts that are no endpoint of a group are taken out of its result again."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    from chronoagg.operators import buckets
    from chronoagg.operators.model import count, joined, max_, min_, normalise, sum_

    adding = kind in ("count", "sum")
    agg = count(name="v") if kind == "count" else {"sum": sum_, "max": max_, "min": min_}[kind]("v", "v")
    rows, spec = normalise(rows, "s", "e", [agg], keys)
    edges = _cut_at_endpoints(rows, n)
    pieces, covers = buckets.bucketize(rows, edges)
    meta = buckets.build_meta(covers, spec, extremes=not adding)
    whole = {"count": "_n", "sum": "CASE WHEN _c0 > 0 THEN _s0 END", "max": "_hi0", "min": "_lo0"}[kind]
    parts = pieces.select(*keys, "_b", F.col("_s").alias("s"), F.col("_e").alias("e"), F.col("_v0").alias("v"))
    parts = parts.unionByName(meta.select(*keys, "_b", edges.left(F.col("_b")).alias("s"), edges.right(F.col("_b")).alias("e"), F.expr(whole).alias("v")))
    out = _in_tasks(parts, name, "sum" if adding else kind, [*keys, "_b"], order, kw).drop("_b")
    if keys == ["_one"] or not edges.cuts or not stitch:
        return out
    own = rows.select(*keys, F.explode(F.array("_s", "_e")).alias("_t")).filter(F.col("_t").isin(edges.cuts)).groupBy(*keys).agg(F.collect_set("_t").alias("_own"))
    out = joined(out, own, keys, "left")
    edge = lambda c: F.col(c).isin(edges.cuts) & ~F.coalesce(F.array_contains("_own", F.col(c)), F.lit(False))
    out = out.select(*keys, "begin", "end", "v", edge("begin").alias("_x"), edge("end").alias("_y"))
    w = Window.partitionBy(*keys).orderBy("begin")
    cut = out.filter("_x or _y").withColumn("_k", F.sum(F.when(F.col("_x"), 0).otherwise(1)).over(w))
    whole = cut.groupBy(*keys, "_k").agg(F.min("begin").alias("begin"), F.max("end").alias("end"), F.max("v").alias("v")).drop("_k")
    return out.filter("not (_x or _y)").drop("_x", "_y").unionByName(whole)


def node_counts(rows: DataFrame, piece: int = 250_000) -> DataFrame:
    """(kernel, nodes) the kernels need for rows (s, e), grown a range of time at a time.

    A range's trees count what lies strictly inside it. The edges of ranges are endpoints too: inner nodes of
    the tree that joins the ranges, whose leaves are the ranges and what lies before and after them. Of the ends that the
    heaps take, those that a cut made are not counted.
    """
    from pyspark.sql import functions as F

    from chronoagg.operators import buckets
    from chronoagg.operators.model import count, normalise
    from chronoagg.operators.stepfn import heap_sweep

    rows, _ = normalise(rows, "s", "e", [count(name="n")])
    n = rows.count()
    if not n:
        return rows.sparkSession.createDataFrame([("balanced_tree", 0), ("point_tree", 0), ("aggregation_tree", 1), ("two_heap", 0)], "kernel string, nodes long")
    edges = _cut_at_endpoints(rows, -(-n // piece))
    pieces = buckets.bucketize(rows.select("_s", "_e", F.col("_s").alias("_from"), F.col("_e").alias("_to")), edges)[0]
    inner = {"balanced_tree": len(edges) + 1, "point_tree": len(edges) + 1, "aggregation_tree": 2 * len(edges) + 3, "two_heap": 0}

    def run(table):
        import pyarrow as pa

        s, e, first, last = (table.column(c).to_numpy() for c in ("_s", "_e", "_from", "_to"))
        left, right = (edges.all[table.column("_b")[0].as_py() + i] for i in (0, 1))
        shared = int((s == left).any()) + int((e == right).any())
        s, e, made = s.tolist(), e.tolist(), int((s != first).sum() + (e != last).sum())
        # A row whose ends have both come before makes no node: the trees grow from the others, in order of arrival.
        at = np.unique(np.unique(np.column_stack((s, e)).ravel(), return_index=True)[1] // 2).tolist()
        grow = [s[i] for i in at], [e[i] for i in at], [1] * len(at)
        nodes = {k: KERNELS[k](*grow, "count")[1]["nodes"] for k in ("balanced_tree", "point_tree", "aggregation_tree")}
        c: dict = {}
        heap_sweep(s, e, [1] * len(s), counters=c)
        own = [nodes["balanced_tree"] - shared, nodes["point_tree"] - shared, nodes["aggregation_tree"] - 1 - 2 * shared, c["nodes"] - made]
        return pa.table({"kernel": list(inner), "nodes": own})

    own = pieces.groupBy("_b").applyInArrow(run, "kernel string, nodes long")
    more = F.element_at(F.create_map(*(F.lit(x) for k in inner.items() for x in k)), F.col("kernel"))
    return own.groupBy("kernel").agg(F.sum("nodes").alias("nodes")).select("kernel", (F.col("nodes") + more).cast("long").alias("nodes"))


def parallel_tree(rows: DataFrame, kind: str, mode: str = "merge_by_range", n: int = 8, limit: int = 2_000_000) -> DataFrame:
    """One aggregation tree for each part of the rows, then the parts' step functions are merged:
    where the line of time is cut in ranges (merge_by_range) or in one task (merge_at_one)."""
    from pyspark.sql import functions as F

    parts = rows.filter("s < e").withColumn("_part", F.pmod(F.xxhash64("s", "e", "v"), F.lit(n)))
    partial = kernel_aggregate(parts, "aggregation_tree", kind, ["_part"], limit=limit, stitch=False)  # cuts are endpoints of the whole
    partial = partial.localCheckpoint(storageLevel=StorageLevel.DISK_ONLY)  # what follows reads it more than once
    steps = partial.select(F.col("begin").alias("s"), F.col("end").alias("e"), "v")
    if mode == "merge_at_one":
        return kernel_aggregate(steps, "presorted_balanced", "sum" if kind in ("count", "sum") else kind, limit=limit)
    from chronoagg.operators.model import max_, min_, sum_
    from chronoagg.plans.planner import temporal_aggregate

    a = {"count": sum_, "sum": sum_, "max": max_, "min": min_}[kind]("v", "v")
    return temporal_aggregate(steps, "s", "e", [a], n_buckets=n, coalesce=False)


def chronon_hash(rows: DataFrame, kind: str) -> DataFrame:
    """A row is put in a hash table once for each instant it covers; rows of one span are merged before."""
    from pyspark.sql import functions as F

    f = {"count": F.count, "sum": F.sum, "max": F.max, "min": F.min}[kind]
    spans = rows.filter("s < e").groupBy("s", "e").agg(f("v").alias("v"))
    each = spans.select("v", F.explode(F.sequence("s", F.col("e") - 1)).alias("begin"))
    return each.groupBy("begin").agg((F.sum if kind == "count" else f)("v").alias("v")).select("begin", (F.col("begin") + 1).alias("end"), "v")


def brute_force(rows: DataFrame, kind: str) -> DataFrame:
    """The definition: consecutive endpoints joined to the rows alive there. Quadratic; ground truth only."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    f = {"count": F.count, "sum": F.sum, "max": F.max, "min": F.min}[kind]
    rows = rows.filter("s < e")
    ticks = rows.select(F.explode(F.array("s", "e")).alias("begin")).distinct()
    grid = ticks.withColumn("end", F.lead("begin").over(Window.orderBy("begin"))).filter("end is not null")
    hit = grid.join(rows.select("s", "e", "v"), (F.col("s") <= F.col("begin")) & (F.col("e") > F.col("begin")))
    return hit.groupBy("begin", "end").agg(f("v").alias("v"))
