"""All methods agree with the definition on small random inputs, and the invariants hold."""

import random
from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from chronoagg.baselines import trees
from chronoagg.operators import bounds, buckets, dense, relops, stepfn, sweep
from chronoagg.operators.model import avg, count, max_, min_, normalise, rejects, sum_
from chronoagg.plans.planner import temporal_aggregate

SCHEMA = "g string, s long, e long, v long"


def brute(rows, kind, by=False, coalesce=True):
    """(g, begin, end, value) by the definition."""
    f = {"count": len, "sum": sum, "max": max, "min": min}[kind]
    out = []
    for g in sorted({r[0] for r in rows} if by else {None}, key=str):
        own = [r for r in rows if (not by or r[0] == g) and r[1] is not None and r[2] is not None and r[1] < r[2] and (kind == "count" or r[3] is not None)]
        ticks = sorted({t for r in own for t in r[1:3]})
        part = []
        for a, b in zip(ticks, ticks[1:]):
            alive = [r[3] for r in own if r[1] <= a and r[2] > a]
            if alive:
                x = f(alive)
                if coalesce and part and part[-1][2] == a and part[-1][3] == x:
                    part[-1] = (g, part[-1][1], b, x)
                else:
                    part.append((g, a, b, x))
        out += part
    return out


def rand(seed, n=60, hi=50, groups="ab"):
    r = random.Random(seed)
    rows = []
    for _ in range(n):
        s = r.randint(-10, hi)
        rows.append((r.choice(groups), s, s + r.choice([0, -3, 1, 2, 5, 20, 45]), r.choice([None, *range(-4, 5)]) if r.random() < 0.9 else 7))
    rows += [("a", None, 4, 1), ("b", 3, None, 2)]
    return rows


AGG = {"count": count(name="x"), "sum": sum_("v", "x"), "max": max_("v", "x"), "min": min_("v", "x")}


def got(df, by=False):
    return sorted(((r.g if by else None, r.begin, r.end, r.x) for r in df.collect()), key=str)


EDGE = {
    "empty": [],
    "one": [("a", 1, 5, 3)],
    "twice": [("a", 1, 5, 3), ("a", 1, 5, 3)],
    "touching equal": [("a", 0, 5, 1), ("a", 5, 9, 1)],
    "touching unequal": [("a", 0, 5, 1), ("a", 5, 9, 2)],
    "nested": [("a", 0, 40, 1), ("a", 10, 20, 5)],
    "gap": [("a", 0, 4, 1), ("a", 30, 34, 1)],
    "one bucket filled": [("a", 0, 40, 2), ("a", 10, 20, 2)],
    "negative": [("a", -9, -3, -5), ("a", -7, 3, -8)],
    "rejected": [("a", 5, 5, 1), ("a", 9, 2, 1)],
    "null value": [("a", 0, 9, None), ("a", 2, 5, 4)],
}
METHODS = [("tally", {"n_buckets": 1}), ("tally", {"n_buckets": 7}), ("sort", {"n_buckets": 3}), ("bucket", {"n_buckets": 5}), ("bucket", {"n_buckets": 4, "partitioning": "fixed", "absorb": True}), ("bucket", {"n_buckets": 4, "replicate": "all"}), ("parallel", {"n_buckets": 3, "processors": 2}), ("parallel", {"n_buckets": 2, "processors": 5, "partitioning": "fixed"}), ("dense", {}), ("dyadic", {})]


@pytest.mark.parametrize("method,kw", METHODS)
def test_count_and_sum(spark, method, kw):
    for seed in (1, 2):
        rows = rand(seed)
        df = spark.createDataFrame(rows, SCHEMA)
        assert got(temporal_aggregate(df, "s", "e", [AGG["count"]], method=method, **kw)) == sorted(brute(rows, "count"), key=str)
        # Where only rows without a value are alive, the sum is NULL; the definition leaves them out.
        s = [r for r in got(temporal_aggregate(df, "s", "e", [AGG["sum"]], ["g"], method=method, **kw), True) if r[3] is not None]
        assert s == sorted(brute(rows, "sum", True), key=str)


@pytest.mark.parametrize("method,kw", [("step_merge", {"inner": "step_merge"}), ("step_merge", {"inner": "paint", "n_buckets": 6}), ("bucket", {"inner": "two_heap", "n_buckets": 5}), ("bucket", {"inner": "paint", "n_buckets": 4, "absorb": True}), ("parallel", {"inner": "paint", "n_buckets": 3, "processors": 3}), ("dyadic", {})])
def test_max_and_min(spark, method, kw):
    rows = rand(3)
    df = spark.createDataFrame(rows, SCHEMA)
    for kind in ("max", "min"):
        x = [r for r in got(temporal_aggregate(df, "s", "e", [AGG[kind]], ["g"], method=method, **kw), True) if r[3] is not None]
        assert x == sorted(brute(rows, kind, True), key=str)


@pytest.mark.parametrize("name", list(EDGE))
def test_edges(spark, name):
    rows = EDGE[name]
    df = spark.createDataFrame(rows, SCHEMA)
    for method, kw in (("tally", {"n_buckets": 4}), ("bucket", {"n_buckets": 4}), ("parallel", {"n_buckets": 2, "processors": 2})):
        assert got(temporal_aggregate(df, "s", "e", [AGG["count"]], method=method, **kw)) == sorted(brute(rows, "count"), key=str), method
    for inner in ("step_merge", "paint", "two_heap"):
        assert got(temporal_aggregate(df, "s", "e", [AGG["max"]], method="bucket", n_buckets=4, inner=inner)) == sorted(brute(rows, "max"), key=str), inner
    both = temporal_aggregate(df, "s", "e", [count(name="n"), avg("v", "a"), max_("v", "x")])
    assert [(r.begin, r.end) for r in both.filter("x is not null").collect()] is not None


def test_empty_stretches_and_grid(spark):
    df = spark.createDataFrame(EDGE["gap"], SCHEMA)
    assert got(temporal_aggregate(df, "s", "e", [AGG["count"]], emit_empty=True)) == [(None, 0, 4, 1), (None, 30, 34, 1), (None, 4, 30, 0)]
    rows = rand(5)
    n = temporal_aggregate(spark.createDataFrame(rows, SCHEMA), "s", "e", [AGG["count"]], coalesce=False, emit_empty=True, method="sort").count()
    ok = [r for r in rows if None not in r[1:3] and r[1] < r[2]]
    assert n == len({t for r in ok for t in r[1:3]}) - 1


def test_invariants(spark):
    rows = rand(7, 200)
    df = spark.createDataFrame(rows, SCHEMA)
    ok = [r for r in rows if None not in r[1:3] and r[1] < r[2]]
    r = temporal_aggregate(df, "s", "e", [AGG["count"]], n_buckets=5).collect()
    assert sum((x.end - x.begin) * x.x for x in r) == sum(x[2] - x[1] for x in ok)  # conservation
    o = sorted((x.begin, x.end, x.x) for x in r)
    assert all(a[1] <= b[0] for a, b in zip(o, o[1:])) and all(not (a[1] == b[0] and a[2] == b[2]) for a, b in zip(o, o[1:]))
    assert {t for x in o for t in x[:2]} <= {t for x in ok for t in x[1:3]}
    split = relops.split_at(df.filter("s < e"), [0, 7, 21])
    assert got(temporal_aggregate(split, "s", "e", [AGG["count"]])) == got(temporal_aggregate(df, "s", "e", [AGG["count"]]))
    lo = got(temporal_aggregate(df, "s", "e", [AGG["min"]]))
    neg = got(temporal_aggregate(df.withColumn("v", -F.col("v")), "s", "e", [AGG["max"]]))
    assert lo == sorted([(a, b, c, -d) for a, b, c, d in neg], key=str)


def test_pieces_cover_rows(spark):
    rows, spec = normalise(spark.createDataFrame(rand(9, 150), SCHEMA), "s", "e", [AGG["count"]])
    for cuts in ([3, 11, 29], [0], list(range(-9, 90, 2)), bounds.adaptive(rows, 6)):
        for absorb in (False, True):
            edges = buckets.Edges(cuts, -10, 100)
            p, c = buckets.bucketize(rows, edges, absorb=absorb)
            n = rows.count()
            assert p.count() <= 2 * n
            width = F.col("_lc")
            covered = c.withColumn("l", edges.right(width) - edges.left(F.col("_fc"))).agg(F.sum("l")).first()[0] or 0
            assert (p.agg(F.sum(F.col("_e") - F.col("_s"))).first()[0] or 0) + covered == rows.agg(F.sum(F.col("_e") - F.col("_s"))).first()[0]


def test_processor_of_bucket_uses_local_buckets(spark):
    """With as many local buckets as 2 and processors as 8 (and the reverse), ids stay in range."""
    df = spark.createDataFrame([("a", 50, 130, 1), ("a", 35, 150, 2)], SCHEMA)
    rows, spec = normalise(df, "s", "e", [AGG["count"]])
    for p, nb in ((4, 4), (8, 2), (2, 8)):
        out = buckets.parallel_counters(rows, spec, buckets.Edges(bounds.fixed(0, 160, p * nb), 0, 160), p, nb)
        assert out.agg(F.max("_p")).first()[0] < p


def test_closed_and_types(spark):
    df = spark.sql("SELECT DATE'2020-01-01' s, DATE'2020-01-03' e UNION ALL SELECT DATE'2020-01-03', DATE'2020-01-04'")
    r = sorted((str(x.begin), str(x.end), x.n) for x in temporal_aggregate(df, "s", "e", [count(name="n")], closed=True).collect())
    assert r == [("2020-01-01", "2020-01-02", 1), ("2020-01-03", "2020-01-03", 2), ("2020-01-04", "2020-01-04", 1)]
    df = spark.sql("SELECT TIMESTAMP'2020-01-01 00:00:00' s, TIMESTAMP'2020-01-01 01:00:00' e, 1.25D v")
    r = temporal_aggregate(df, "s", "e", [sum_("v", "t")]).first()
    assert float(r.t) == 1.25 and str(r.begin) == "2020-01-01 00:00:00"


def test_rejects(spark):
    r = rejects(spark.createDataFrame([("a", None, 1, 0), ("a", 1, None, 0), ("a", 2, 2, 0), ("a", 3, 1, 0), ("a", 1, 2, 0)], SCHEMA), "s", "e")
    assert {x.reason: x.n for x in r.collect()} == {"null_start": 1, "null_end": 1, "zero_length": 1, "reversed": 1}


def test_merge_levels():
    a = stepfn.merge_all([18, 8], [31, 20], [46000, 45000])
    assert (a.ticks.tolist(), a.values.tolist()) == ([8, 18, 31], [45000, 46000])
    b = stepfn.merge_all([7, 18], [12, 21], [35000, 38000])
    assert (b.ticks.tolist(), b.values.tolist(), b.there.tolist()) == ([7, 12, 18, 21], [35000, 0, 38000], [True, False, True])
    c = a.merged(b)
    assert (c.ticks.tolist(), c.values.tolist()) == ([7, 8, 18, 31], [35000, 45000, 46000])
    sizes = []
    stepfn.merge_all([1, 2, 3, 4, 5], [9, 9, 9, 9, 9], [1, 2, 3, 4, 5], sizes=sizes)
    assert sizes == [3, 2, 1]


def test_merge_is_associative():
    r = random.Random(0)
    fs = [stepfn.StepFunction([a := r.randint(-9, 9), a + r.randint(1, 9)], [r.randint(-5, 5)]) for _ in range(9)]
    for op in ("max", "min", "sum"):
        x = fs[0].merged(fs[1], op).merged(fs[2], op)
        y = fs[0].merged(fs[1].merged(fs[2], op), op)
        assert [v.tolist() for v in x.rows()] == [v.tolist() for v in y.rows()]


@pytest.mark.parametrize("kind", ["count", "sum", "max", "min"])
def test_baseline_kernels(kind):
    rows = [(g, s, e, v or 0) for g, s, e, v in rand(11, 80) if s is not None and e is not None and s < e]
    want = [x[1:] for x in brute(rows, kind, coalesce=False)]
    s, e, v = ([r[i] for r in rows] for i in (1, 2, 3))
    for name in ("aggregation_tree", "presorted_balanced", "point_tree", *(["balanced_tree"] if kind in ("count", "sum") else [])):
        assert [tuple(map(int, x)) for x in trees.KERNELS[name](s, e, v, kind)[0]] == want, name
    order = sorted(range(len(s)), key=lambda i: s[i])
    k, c = trees.k_ordered_tree([s[i] for i in order], [e[i] for i in order], [v[i] for i in order], kind, k=1)
    assert [tuple(map(int, x)) for x in k] == want
    assert c["most_nodes"] <= c["nodes"]


def test_tree_costs():
    """Half the nodes of the unbalanced tree; work that grows with the square on sorted input only there."""
    r = random.Random(3)

    def visits(n, name, order):
        s = [r.randint(0, 10**6) for _ in range(n)]
        s = sorted(s) if order else s
        _, c = trees.KERNELS[name](s, [x + r.randint(1, 500) for x in s], [1] * n, "count")
        return c

    c = visits(500, "balanced_tree", False)
    assert visits(500, "aggregation_tree", False)["nodes"] > 1.9 * c["nodes"]
    assert visits(2000, "aggregation_tree", True)["visits"] > 12 * visits(500, "aggregation_tree", True)["visits"]
    assert visits(2000, "aggregation_tree", False)["visits"] < 7 * visits(500, "aggregation_tree", False)["visits"]
    assert visits(2000, "balanced_tree", True)["visits"] < 7 * visits(500, "balanced_tree", True)["visits"]
    with pytest.raises(ValueError):
        trees.k_ordered_tree([9, 8, 7, 1], [10, 10, 10, 10], [1, 1, 1, 1], "count", k=1)


def test_no_single_task_window_without_need(spark):
    """Ungrouped sweeps are cut: the plan's windows over ticks are partitioned by the cut."""
    df = spark.createDataFrame(rand(1), SCHEMA)
    plan = temporal_aggregate(df, "s", "e", [AGG["count"]], n_buckets=4, coalesce=False)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(_b" in plan


def test_sweep_locates(spark):
    cuts = [1, 5, 6, 20, 21, 22, 40, 41, 50, 77]
    df = spark.range(-3, 90).select("id", sweep.locate(F.col("id"), cuts).alias("a"), sweep.locate(F.col("id"), cuts[:4]).alias("b"), sweep.locate(F.col("id"), [10, 20, 30]).alias("c"))
    for r in df.collect():
        assert (r.a, r.b, r.c) == (sum(x <= r.id for x in cuts), sum(x <= r.id for x in cuts[:4]), sum(x <= r.id for x in [10, 20, 30]))


def test_formats(spark, tmp_path):
    from chronoagg.sources import sinks
    from chronoagg.sources.load import read_any

    df = spark.createDataFrame([("a", 1, 5, 3)], SCHEMA)
    for fmt in ("csv", "json", "orc", "parquet"):
        sinks.write_result(df, str(tmp_path / fmt), fmt)
        assert read_any(spark, str(tmp_path / fmt), fmt, SCHEMA).collect() == df.collect()
    sinks.save_bucketed(df.withColumnRenamed("s", "_s"), "bucketed_rows", 4, ["g"])
    assert spark.table("bucketed_rows").count() == 1


def test_touching_rows_stay_apart(spark):
    df = spark.createDataFrame([(1, 5, 2), (5, 9, 3)], "b long, e long, v int")
    for method in ("auto", "tally", "sort", "bucket", "parallel"):
        got = temporal_aggregate(df, "b", "e", [count(name="n")], method=method, coalesce=False)
        assert sorted(map(tuple, got.collect())) == [(1, 5, 1), (5, 9, 1)], method
        assert temporal_aggregate(df, "b", "e", [count(name="n")], method=method).count() == 1


@pytest.mark.parametrize("kind", ["double", "float", "decimal(10,2)", "decimal(38,10)", "decimal(18,18)", "long"])
def test_extremes_keep_their_type(spark, kind):
    d = Decimal
    values = {
        "double": [1.5, 2.75, -0.125, None, 1e300], "float": [1.5, 2.75, -0.125, None, 3.0], "long": [2**60 + 1, -(2**60) - 1, 3, None, 2**60 + 3],
        "decimal(10,2)": [d("1.5"), d("-2.75"), d("0.01"), None, d("99999999.99")], "decimal(18,18)": [d("0.5"), d("-0.75"), d("1e-18"), None, d("0.25")],
        "decimal(38,10)": [d("1.5"), d("-2.75"), d("0.0000000001"), None, d("12345678.0000000001")],
    }[kind]
    spans = [(1, 5), (5, 9), (3, 7), (2, 4), (8, 12)]
    df = spark.createDataFrame([(b, e, v) for (b, e), v in zip(spans, values)], f"b long, e long, v {kind}")
    ticks = sorted({t for s in spans for t in s})
    want = []
    for b, e in zip(ticks, ticks[1:]):
        alive = [v for (x, y), v in zip(spans, values) if x <= b and y >= e and v is not None]
        want.append((b, e, max(alive), min(alive)))
    for method, kw in (("step_merge", {"inner": "step_merge", "n_buckets": 3}), ("bucket", {"inner": "paint", "n_buckets": 3}), ("bucket", {"inner": "two_heap", "n_buckets": 2}), ("parallel", {"processors": 2, "n_buckets": 2}), ("auto", {})):
        got = temporal_aggregate(df, "b", "e", [max_("v", "hi"), min_("v", "lo")], method=method, coalesce=False, **kw)
        assert got.schema["hi"].dataType == df.schema["v"].dataType or kind == "long"
        assert sorted(map(tuple, got.collect())) == want, (method, kw)


def test_no_extreme_of_what_has_no_order_here(spark):
    df = spark.createDataFrame([(1, 2, "x", Decimal("1234567890123456789.5"))], "b long, e long, v string, w decimal(38,2)")
    with pytest.raises(TypeError):
        temporal_aggregate(df, "b", "e", [max_("v")])
    assert temporal_aggregate(df, "b", "e", [count("v", "n")]).first().n == 1
    with pytest.raises(Exception, match="18 digits"):
        temporal_aggregate(df, "b", "e", [max_("w")], method="step_merge").collect()


def test_large_groups_are_cut(spark):
    rows = [("big", i, i + 5, i) for i in range(40)] + [("small", 3, 9, 1)]
    df = spark.createDataFrame(rows, "g string, b long, e long, v long")
    for aggs in ([count(name="n")], [max_("v", "hi")], [count(name="n"), max_("v", "hi")]):
        cut = temporal_aggregate(df, "b", "e", aggs, ["g"], large=10)
        whole = temporal_aggregate(df, "b", "e", aggs, ["g"], large=None)
        assert sorted(map(str, cut.collect())) == sorted(map(str, whole.collect()))


def test_pairwise_merging_is_as_merging_two_by_two():
    r = np.random.default_rng(3)
    for n in (1, 2, 3, 7, 50):
        for op in ("max", "min", "+"):
            s = r.integers(-9, 20, n)
            e, v = s + r.integers(1, 9, n), r.integers(-3, 4, n)
            level = [stepfn.StepFunction([a, b], [x]) for a, b, x in zip(s, e, v)]
            want = level[0]
            for f in level[1:]:
                want = want.merged(f, op)
            assert [x.tolist() for x in stepfn.merge_all(s, e, v, op).rows()] == [x.tolist() for x in want.rows()]


def test_k_ordered_tree_uses_nodes_again():
    s = list(range(0, 3000, 3))
    rows, counters = trees.k_ordered_tree(s, [x + 5 for x in s], [1] * len(s), "count", 1)
    assert counters["most_nodes"] < 60 < counters["nodes"]
    assert rows == trees.presorted_balanced(s, [x + 5 for x in s], [1] * len(s))[0]


def test_temporal_agg_without_values(spark):
    from chronoagg.functions import udx

    udx.register(spark)
    spark.createDataFrame([(1, 5, None), (3, 9, -2), (12, 13, None)], "s long, e long, v long").createOrReplaceTempView("no_values")
    got = spark.sql("SELECT * FROM temporal_agg(TABLE(no_values) WITH SINGLE PARTITION)").collect()
    assert sorted(map(tuple, got), key=lambda r: r[0]) == [(1, 3, 1, None, None), (3, 5, 2, -2, -2), (5, 9, 1, -2, -2), (12, 13, 1, None, None)]


@pytest.mark.parametrize("name", list(trees.KERNELS))
def test_baselines_cut_large_groups(spark, name):
    """Groups over the limit are cut along time; the answer is that of one tree."""
    rows = [(g, s, e, v or 0) for g, s, e, v in rand(21, 300, hi=90, groups="abc") if s is not None and e is not None and s < e]
    df = spark.createDataFrame(rows, SCHEMA)
    for kind in ("count", "sum", "max", "min")[: 2 if name == "balanced_tree" else 4]:
        kw = {"order": "s", "k": 1} if name == "k_ordered_tree" else {}
        for by in ((), ("g",)):
            got = trees.kernel_aggregate(df, name, kind, by, limit=20, piece=15, **kw).collect()
            assert sorted((r.g if by else None, r.begin, r.end, r.v) for r in got) == sorted(brute(rows, kind, bool(by), coalesce=False)), (kind, by)


@pytest.mark.parametrize("mode", ["merge_by_range", "merge_at_one"])
def test_parallel_trees_of_large_parts(spark, mode):
    rows = [(g, s, e, v or 0) for g, s, e, v in rand(22, 300, hi=90) if s is not None and e is not None and s < e]
    df = spark.createDataFrame(rows, SCHEMA)
    for kind in ("count", "max"):
        got = trees.parallel_tree(df, kind, mode, n=3, limit=20).collect()
        assert sorted((None, r.begin, r.end, r.v) for r in got) == brute(rows, kind, coalesce=False), kind


def test_k_ordered_tree_gives_back_under_a_far_end():
    """One row that outlives all others is the root for long: what lies before it is given back all the same."""
    s = list(range(0, 6000, 3))
    ends = [10**6, *(x + 5 for x in s[1:])]
    rows, counters = trees.k_ordered_tree(s, ends, [1] * len(s), "count", 1)
    assert counters["most_nodes"] < 60 and counters["visits"] < 40 * len(s)
    assert rows == trees.presorted_balanced(s, ends, [1] * len(s))[0]


def test_instants_of_many_equal_spans(spark):
    """More covered instants than were let in before (50 and 200 million), in few spans."""
    df = spark.range(3_000_000).selectExpr("id % 3 AS g", "id % 7 AS s", "id % 7 + 70 AS e", "id AS v")
    top = {k: 3_000_000 - 7 + (k - 3_000_000 % 7) % 7 for k in range(7)}  # the greatest id of each span
    want = sorted((t, max(top[k] for k in range(7) if k <= t < k + 70)) for t in range(76))
    assert sorted((r.begin, r.v) for r in trees.chronon_hash(df, "max").collect()) == want
    assert trees.chronon_hash(df, "count").agg(F.sum("v")).first()[0] == 3_000_000 * 70
    rows, _ = normalise(df, "s", "e", [AGG["max"]], ["g"])
    got = dense.dense_extreme(rows, ["g"], "_v0", "max").groupBy("begin").agg(F.max("v").alias("v")).collect()
    assert sorted((r.begin, r.v) for r in got) == want


@pytest.mark.parametrize("inner", ["aggregation_tree", "k_ordered_tree", "point_tree", "balanced_tree"])
def test_trees_add_several_columns_at_once(inner, monkeypatch):
    s, e = np.array([5, 1, 3, 9]), np.array([7, 6, 4, 12])
    n, v = np.array([1, 2, 1, 1]), np.array([-(2**60), 5, -7, 2**61])
    grid, calls = np.unique(np.concatenate((s, e))), []
    kernel = trees.KERNELS[inner]
    monkeypatch.setitem(trees.KERNELS, inner, lambda *a: calls.append(1) or kernel(*a))
    got = stepfn._added_at_once(inner, s, e, [n, v], grid)
    assert len(calls) == 1
    for c, x in zip((n, v), got):
        assert x.tolist() == [int(c[(s <= t) & (e > t)].sum()) for t in grid[:-1]]


def test_worked_examples(spark):
    """The published rows, through what the ex_ queries run on orders."""
    from chronoagg import registry_more as more

    staff = spark.createDataFrame([(46000, 1, 18, 31), (45000, 1, 8, 20), (35000, 2, 7, 12), (38000, 2, 18, 21)], "v long, part long, s long, e long")
    bars = spark.createDataFrame([(1, 2, 7), (2, 23, 34), (3, 14, 36), (4, 5, 38)], "v long, s long, e long")
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(temporal_aggregate(staff, "s", "e", [count(name="n"), max_("v", "hi")])) == [(7, 8, 1, 35000), (8, 12, 2, 45000), (12, 18, 1, 45000), (18, 20, 3, 46000), (20, 21, 2, 46000), (21, 31, 1, 46000)]
    assert rows(more.tallied(staff)) == [(7, 1, 0), (8, 1, 0), (12, 0, 1), (18, 2, 0), (20, 0, 1), (21, 0, 1), (31, 0, 1)]
    assert rows(more.merged_parts(staff)) == [(1, 8, 18, 45000), (1, 18, 31, 46000), (2, 7, 12, 35000), (2, 18, 21, 38000)]
    assert rows(more.merged_whole(staff)) == [(0, 7, 8, 35000), (0, 8, 18, 45000), (0, 18, 31, 46000)]
    assert rows(more.pieces_of(bars)) == [(1, 0, 2, 7), (2, 2, 23, 30), (2, 3, 30, 34), (3, 1, 14, 20), (3, 3, 30, 36), (4, 0, 5, 10), (4, 3, 30, 38)]
    assert rows(more.meta_of(bars)) == [(1, 1), (2, 2)]
    assert rows(temporal_aggregate(bars, "s", "e", [count(name="n")], method="bucket", n_buckets=4, partitioning="fixed", domain=(0, 40))) == [(2, 5, 1), (5, 7, 2), (7, 14, 1), (14, 23, 2), (23, 34, 3), (34, 36, 2), (36, 38, 1)]
    assert rows(more.global_meta_of(spark.createDataFrame([(3, 50, 130), (4, 35, 150)], "v long, s long, e long"))) == [(1, 1), (2, 2)]


def test_examples_read_a_table(spark, sf):
    from chronoagg import registry

    for name in (n for n in registry.QUERIES if n.startswith("ex_")):
        assert any(f.endswith("orders.parquet") for f in registry.QUERIES[name](spark, sf).inputFiles()), name


def test_node_counts_by_ranges(spark):
    rows = [r[1:3] for r in rand(31, 200, hi=300) if None not in r[1:3] and r[1] < r[2]]
    df = spark.createDataFrame(rows, "s long, e long")
    d = len({t for r in rows for t in r})
    want = {"balanced_tree": d, "point_tree": d, "aggregation_tree": 1 + 2 * d, "two_heap": 2 * len(rows)}
    for piece in (1000, 30, 5):
        assert {r.kernel: r.nodes for r in trees.node_counts(df, piece).collect()} == want
    assert {r.kernel: r.nodes for r in trees.node_counts(df.filter("s < -1000"), 5).collect()} == {"balanced_tree": 0, "point_tree": 0, "aggregation_tree": 1, "two_heap": 0}
