"""Queries of baselines, measures, worked examples and the operators around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg import metrics
from chronoagg.baselines import trees
from chronoagg.functions import allen
from chronoagg.operators import bounds, buckets, dense, dyadic, relops, stepfn, sweep
from chronoagg.operators.model import count, max_, normalise, rejects, sum_
from chronoagg.plans import planner
from chronoagg.plans.planner import temporal_aggregate
from chronoagg.registry import AGGS, C, CV, DS, EH, EV, H, PG, QUERIES, S, brute_sql, delta_sql, dyadic_sql, islands, query
from chronoagg.sources.load import VIEW_SQL, cents, day, gauss_sql, micros, syn_sql, table, view

LINE = (0, 1_000_000)


def normal(df: DataFrame, aggs=None, by=()):
    return normalise(df, "s", "e", aggs or [count(name="n"), sum_("v", "total"), max_("v", "hi")], by)


# Worked examples, on orders. tests/test_methods.py has the published rows.

_DAY = "datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE))"
STAFF = f"SELECT CAST(round(o_totalprice * 100) AS BIGINT) AS v, o_orderpriority AS dept, o_custkey % 8 AS part, {_DAY} AS s, {_DAY} + 1 + o_orderkey % 30 AS e FROM orders"
BARS = "SELECT o_orderkey AS v, o_custkey % 39 AS s, least(40, o_custkey % 39 + 1 + o_orderkey % 23) AS e FROM orders"
LONG_BARS = "SELECT o_orderkey AS v, o_custkey % 150 AS s, least(160, o_custkey % 150 + 1 + o_orderkey % 149) AS e FROM orders"
TENS = [10, 20, 30]


def staff(spark, d):
    o = table(spark, d, "orders", ["o_orderkey", "o_custkey", "o_totalprice", "o_orderdate", "o_orderpriority"])
    s = day("o_orderdate")
    return o.select(cents("o_totalprice").alias("v"), F.col("o_orderpriority").alias("dept"), (F.col("o_custkey") % 8).alias("part"), s.alias("s"), (s + 1 + F.col("o_orderkey") % 30).alias("e"))


def bars(spark, d, starts: int = 39, lives: int = 23, end: int = 40):
    o = table(spark, d, "orders", ["o_orderkey", "o_custkey"])
    s = F.col("o_custkey") % starts
    return o.select(F.col("o_orderkey").alias("v"), s.alias("s"), F.least(F.lit(end).cast("long"), s + 1 + F.col("o_orderkey") % lives).alias("e"))


@query("ex_count_max", brute_sql(STAFF, values=("n", "hi")))
def _(spark, d):
    return temporal_aggregate(staff(spark, d), "s", "e", [AGGS["n"], AGGS["hi"]])


@query("ex_count_by_dept", delta_sql(STAFF, ("dept",)))
def _(spark, d):
    return temporal_aggregate(staff(spark, d), "s", "e", [AGGS["n"]], ["dept"])


def tallied(rows: DataFrame) -> DataFrame:
    e = rows.select(F.inline(F.array(F.struct(F.col("s").alias("tick"), F.lit(1).alias("a"), F.lit(0).alias("b")), F.struct(F.col("e").alias("tick"), F.lit(0).alias("a"), F.lit(1).alias("b")))))
    return e.groupBy("tick").agg(F.sum("a").alias("starts"), F.sum("b").alias("ends"))


@query("ex_tally", f"SELECT tick, CAST(sum(a) AS BIGINT) AS starts, CAST(sum(b) AS BIGINT) AS ends FROM (SELECT s AS tick, 1 AS a, 0 AS b FROM ({STAFF}) UNION ALL SELECT e, 0, 1 FROM ({STAFF})) GROUP BY tick")
def _(spark, d):
    return tallied(staff(spark, d))


def merged_parts(rows: DataFrame) -> DataFrame:
    """(part, begin, end, v): each part's step function of the maximum, by pairwise merging."""
    return stepfn.aggregate(rows.select("part", F.col("s").alias("_s"), F.col("e").alias("_e"), "v"), ["part"], "step_merge")


def merged_whole(rows: DataFrame) -> DataFrame:
    """The functions of all parts merged."""
    return merged_parts(merged_parts(rows).select(F.lit(0).cast("long").alias("part"), F.col("begin").alias("s"), F.col("end").alias("e"), "v"))


@query("ex_step_merge_l1", f"SELECT part, \"begin\", \"end\", hi AS v FROM ({brute_sql(STAFF, ('part',))})")
def _(spark, d):
    return merged_parts(staff(spark, d))


@query("ex_step_merge_final", f"SELECT CAST(0 AS BIGINT) AS part, \"begin\", \"end\", hi AS v FROM ({brute_sql(STAFF)})")
def _(spark, d):
    return merged_whole(staff(spark, d))


def pieces_of(rows: DataFrame) -> DataFrame:
    rows, _ = normal(rows, [sum_("v", "v")])
    p = buckets.bucketize(rows, buckets.Edges(TENS, 0, 40))[0]
    return p.select(F.col("_v0").alias("v"), F.col("_b").cast("long").alias("bucket"), F.col("_s").alias("s"), F.col("_e").alias("e"))


def meta_of(rows: DataFrame) -> DataFrame:
    rows, spec = normal(rows, [count(name="n")])
    c = buckets.bucketize(rows, buckets.Edges(TENS, 0, 40))[1]
    return buckets.build_meta(c, spec, False).select(F.col("_b").cast("long").alias("bucket"), F.col("_n").alias("n"))


def global_meta_of(rows: DataFrame) -> DataFrame:
    rows, spec = normal(rows, [count(name="n")])
    g = buckets.metas(rows, spec, buckets.Edges(bounds.fixed(0, 160, 16), 0, 160), 4)[2]
    return g.select(F.col("_p").cast("long").alias("processor"), F.col("_n").alias("n"))


_IN_TENS = "SELECT v, s, e, s // 10 AS sb, (e - 1) // 10 AS eb FROM ({})"


@query("ex_buckets", f"WITH x AS ({_IN_TENS.format(BARS)}) SELECT v, sb AS bucket, s, CASE WHEN sb = eb THEN e ELSE sb * 10 + 10 END AS e FROM x UNION ALL SELECT v, eb, eb * 10, e FROM x WHERE eb > sb")
def _(spark, d):
    return pieces_of(bars(spark, d))


@query("ex_meta", f"SELECT bucket, count(*) AS n FROM (SELECT unnest(range(sb + 1, eb)) AS bucket FROM ({_IN_TENS.format(BARS)})) GROUP BY bucket")
def _(spark, d):
    return meta_of(bars(spark, d))


@query("ex_bucket_result", delta_sql(BARS))
def _(spark, d):
    return temporal_aggregate(bars(spark, d), "s", "e", [AGGS["n"]], method="bucket", n_buckets=4, partitioning="fixed", domain=(0, 40))


@query("ex_global_meta", f"SELECT processor, count(*) AS n FROM (SELECT unnest(range((sb + 4) // 4, eb // 4)) AS processor FROM ({_IN_TENS.format(LONG_BARS)})) GROUP BY processor")
def _(spark, d):
    return global_meta_of(bars(spark, d, 150, 149, 160))


# Baselines: the same answers by other means.

BASE_COUNT = delta_sql(syn_sql(10), coalesce=False)
for _name in ("aggregation_tree", "presorted_balanced", "point_tree", "balanced_tree"):
    QUERY = f"baseline_{_name}_count"

    def _run(spark, d, n=_name):
        return trees.kernel_aggregate(view(spark, d, "syn", ll=10), n, "count").withColumnRenamed("v", "n")

    query(QUERY, BASE_COUNT)(_run)
for _name in ("aggregation_tree", "presorted_balanced", "point_tree"):

    def _run(spark, d, n=_name):
        return trees.kernel_aggregate(view(spark, d, "syn", ll=10), n, "max").withColumnRenamed("v", "hi")

    query(f"baseline_{_name}_max", dyadic_sql(syn_sql(10), ("hi",), coalesce=False))(_run)


@query("baseline_balanced_tree_sum", delta_sql(syn_sql(30), values=("total",), coalesce=False))
def _(spark, d):
    return trees.kernel_aggregate(view(spark, d, "syn", ll=30), "balanced_tree", "sum").withColumnRenamed("v", "total")


for _kind, _col, _sql in (("count", "n", BASE_COUNT), ("max", "hi", dyadic_sql(syn_sql(10), ("hi",), coalesce=False))):

    def _run(spark, d, k=_kind, c=_col):
        return trees.kernel_aggregate(view(spark, d, "syn", ll=10), "k_ordered_tree", k, order="s", k=1).withColumnRenamed("v", c)

    query(f"baseline_k_ordered_{_kind}", _sql)(_run)

    def _run(spark, d, k=_kind, c=_col):
        return trees.parallel_tree(view(spark, d, "syn", ll=10), k, "merge_by_range").withColumnRenamed("v", c)

    query(f"baseline_parallel_tree_by_range_{_kind}", _sql)(_run)

    def _run(spark, d, k=_kind, c=_col):
        return trees.parallel_tree(view(spark, d, "syn", ll=10), k, "merge_at_one").withColumnRenamed("v", c)

    query(f"baseline_parallel_tree_at_one_{_kind}", _sql)(_run)


@query("baseline_aggregation_tree_sorted", delta_sql(PG, coalesce=False))
def _(spark, d):
    return trees.kernel_aggregate(view(spark, d, "page_span"), "aggregation_tree", "count", order="s,e").withColumnRenamed("v", "n")


_BY_DAY = "SELECT t AS \"begin\", t + 1 AS \"end\", {} FROM (SELECT unnest(range(s, e)) AS t, v FROM ({})) GROUP BY t"


@query("baseline_chronon_hash_count", _BY_DAY.format("count(*) AS n", H))
def _(spark, d):
    return trees.chronon_hash(view(spark, d, "line_hold"), "count").withColumnRenamed("v", "n")


@query("baseline_chronon_hash_max", _BY_DAY.format("max(v) AS hi", H))
def _(spark, d):
    return trees.chronon_hash(view(spark, d, "line_hold"), "max").withColumnRenamed("v", "hi")


@query("hold_dense_max", _BY_DAY.format("max(v) AS hi", H))
def _(spark, d):
    rows, _ = normal(view(spark, d, "line_hold"), [max_("v", "hi")])
    return dense.dense_extreme(rows, [], "_v0", "max").withColumnRenamed("v", "hi")


@query("hold_dense_min_by_flag", "SELECT l_returnflag, t AS \"begin\", t + 1 AS \"end\", min(v) AS lo FROM (SELECT l_returnflag, unnest(range(s, e)) AS t, v FROM (" + H + ")) GROUP BY l_returnflag, t")
def _(spark, d):
    rows, _ = normal(view(spark, d, "line_hold"), [max_("v", "hi")], ["l_returnflag"])
    return dense.dense_extreme(rows, ["l_returnflag"], "_v0", "min").withColumnRenamed("v", "lo")


@query("baseline_brute_count", delta_sql(H, coalesce=False))
def _(spark, d):
    return trees.brute_force(view(spark, d, "line_hold"), "count").withColumnRenamed("v", "n")


@query("baseline_brute_max", brute_sql(H, values=("hi",), coalesce=False))
def _(spark, d):
    return trees.brute_force(view(spark, d, "line_hold"), "max").withColumnRenamed("v", "hi")


@query("baseline_point_aggregation", f"SELECT l_returnflag, count(*) AS n, CAST(sum(v) AS BIGINT) AS total, max(v) AS hi FROM ({H}) GROUP BY l_returnflag")
def _(spark, d):
    return view(spark, d, "line_hold").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("v").alias("total"), F.max("v").alias("hi"))


@query("baseline_segment_tree_nodes", f"""WITH l AS (SELECT unnest(range(21)) AS l), x AS (SELECT l, (s + (1::BIGINT << l) - 1) >> l AS lo, e >> l AS hi FROM ({syn_sql(10)}) CROSS JOIN l),
    n AS (SELECT l, lo AS k FROM x WHERE lo < hi AND lo % 2 = 1 UNION ALL SELECT l, hi - 1 FROM x WHERE lo < hi AND hi % 2 = 1) SELECT CAST(l AS BIGINT) AS level, count(*) AS entries, count(DISTINCT k) AS nodes FROM n GROUP BY l""")
def _(spark, d):
    rows, _ = normal(view(spark, d, "syn", ll=10))
    return dyadic.nodes(rows, 20, 0, []).groupBy(F.col("_l").cast("long").alias("level")).agg(F.count("*").alias("entries"), F.countDistinct("_k").alias("nodes"))


# Cost measures.

_CUT = "(SELECT unnest([1, 2, 3, 4, 8, 15, 16, 32, 64]) AS nb)"


def _replication_sql(ll) -> str:
    w = "(1000000 + nb - 1) // nb"
    return f"SELECT CAST({ll} AS BIGINT) AS ll, CAST(nb AS BIGINT) AS nb, count(*) AS rows, CAST(sum(CASE WHEN s // ({w}) = (e - 1) // ({w}) THEN 1 ELSE 2 END) AS BIGINT) AS pieces, CAST(sum((e - 1) // ({w}) - s // ({w}) + 1) AS BIGINT) AS all_pieces FROM ({syn_sql(ll)}) CROSS JOIN {_CUT} GROUP BY nb"


@query("replication_by_buckets", " UNION ALL ".join(_replication_sql(x) for x in (0, 10, 30, 50, 100)))
def _(spark, d):
    out = None
    for ll in (0, 10, 30, 50, 100):
        rows, _ = normal(view(spark, d, "syn", ll=ll), [count(name="n")])
        for nb in (1, 2, 3, 4, 8, 15, 16, 32, 64):
            got = metrics.replication(rows, buckets.Edges(bounds.fixed(*LINE, nb), *LINE)).select(F.lit(ll).cast("long").alias("ll"), F.lit(nb).cast("long").alias("nb"), "rows", "pieces", "all_pieces")
            out = got if out is None else out.union(got)
    return out


def _balance_sql(v, n):
    w = 1_000_000 // n
    top = n - 1
    return f"WITH v AS ({v}), x AS (SELECT least(s // {w}, {top}) AS sb, least((e - 1) // {w}, {top}) AS eb FROM v), p AS (SELECT sb AS bucket FROM x UNION ALL SELECT eb FROM x WHERE eb > sb) SELECT CAST(bucket AS BIGINT) AS bucket, count(*) AS pieces FROM p GROUP BY bucket"


@query("bucket_balance_fixed", _balance_sql(gauss_sql(30), 8))
def _(spark, d):
    rows, _ = normal(view(spark, d, "syn_gauss", ll=30), [count(name="n")])
    return metrics.bucket_sizes(rows, buckets.Edges(bounds.fixed(*LINE, 8), 0, 2_000_000))


@query("bucket_balance_adaptive")
def _(spark, d):
    rows, _ = normal(view(spark, d, "syn_gauss", ll=30), [count(name="n")])
    return metrics.bucket_sizes(rows, buckets.Edges(bounds.adaptive(rows, 8), *bounds.extent(rows)))


@query("imbalance_fixed_adaptive")
def _(spark, d):
    rows, _ = normal(view(spark, d, "syn_gauss", ll=30), [count(name="n")])
    got = []
    for p in (4, 8, 32):
        for name, cuts in (("fixed", bounds.fixed(*LINE, p)), ("adaptive", bounds.adaptive(rows, p))):
            got.append((p, name, metrics.imbalance(metrics.bucket_sizes(rows, buckets.Edges(cuts, 0, 2_000_000)), p)))
    return spark.createDataFrame(got, "processors long, cuts string, imbalance double")


_W8 = "125000"


@query("meta_array", f"SELECT CAST(b AS BIGINT) AS bucket, count(*) AS n, max(v) AS hi FROM (SELECT v, unnest(range(s // {_W8} + 1, (e - 1) // {_W8})) AS b FROM ({syn_sql(30)}) WHERE s // {_W8} + 1 < (e - 1) // {_W8}) GROUP BY b")
def _(spark, d):
    rows, spec = normal(view(spark, d, "syn", ll=30), [max_("v", "hi")])
    c = buckets.bucketize(rows, buckets.Edges(bounds.fixed(*LINE, 8), *LINE))[1]
    return buckets.build_meta(c, spec, True).select(F.col("_b").cast("long").alias("bucket"), F.col("_n").alias("n"), F.col("_hi0").alias("hi"))


@query("meta_array_counters", f"SELECT CAST(b AS BIGINT) AS bucket, count(*) AS n FROM (SELECT unnest(range(s // 15625 + 1, (e - 1) // 15625)) AS b FROM ({syn_sql(30)}) WHERE s // 15625 + 1 < (e - 1) // 15625) GROUP BY b")
def _(spark, d):
    rows, spec = normal(view(spark, d, "syn", ll=30), [count(name="n")])
    c = buckets.bucketize(rows, buckets.Edges(bounds.fixed(*LINE, 64), *LINE))[1]
    return buckets.build_meta(c, spec, False).select(F.col("_b").cast("long").alias("bucket"), F.col("_n").alias("n"))


_COVER = f"SELECT s // 31250 + 1 AS fc, (e - 1) // 31250 - 1 AS lc FROM ({syn_sql(30)}) WHERE s // 31250 + 1 <= (e - 1) // 31250 - 1"


@query("global_meta", f"SELECT CAST(p AS BIGINT) AS processor, count(*) AS n FROM (SELECT unnest(range((fc + 7) // 8, (lc + 1) // 8)) AS p FROM ({_COVER}) WHERE (fc + 7) // 8 < (lc + 1) // 8) GROUP BY p")
def _(spark, d):
    rows, spec = normal(view(spark, d, "syn", ll=30), [count(name="n")])
    g = buckets.metas(rows, spec, buckets.Edges(bounds.fixed(*LINE, 32), *LINE), 8)[2]
    return g.select(F.col("_p").cast("long").alias("processor"), F.col("_n").alias("n"))


@query("local_meta", f"SELECT CAST(b AS BIGINT) AS bucket, count(*) AS n FROM (SELECT unnest(range(fc, lc + 1)) AS b, fc, lc FROM ({_COVER})) WHERE b // 8 < (fc + 7) // 8 OR b // 8 >= (lc + 1) // 8 GROUP BY b")
def _(spark, d):
    rows, spec = normal(view(spark, d, "syn", ll=30), [count(name="n")])
    m = buckets.metas(rows, spec, buckets.Edges(bounds.fixed(*LINE, 32), *LINE), 8)[1]
    return m.select(F.col("_b").cast("long").alias("bucket"), F.col("_n").alias("n"))


@query("shipped_rows", f"WITH v AS (SELECT *, v % 4 AS own FROM ({syn_sql(10)})), x AS (SELECT own, s // 31250 AS sb, (e - 1) // 31250 AS eb FROM v), p AS (SELECT own, sb AS b FROM x UNION ALL SELECT own, eb FROM x WHERE eb > sb) SELECT count(*) AS pieces, CAST(sum(CASE WHEN b // 8 <> own THEN 1 ELSE 0 END) AS BIGINT) AS moved FROM p")
def _(spark, d):
    rows, _ = normal(view(spark, d, "syn", ll=10), [sum_("v", "v")])
    return metrics.shipped(rows, buckets.Edges(bounds.fixed(*LINE, 32), *LINE), 8, F.col("_v0") % 4)


@query("long_lived_share", f"SELECT count(*) AS rows, CAST(sum(CASE WHEN e - s > 125000 THEN 1 ELSE 0 END) AS BIGINT) AS longer FROM ({syn_sql(30)})")
def _(spark, d):
    return metrics.long_lived(normal(view(spark, d, "syn", ll=30), [count(name="n")])[0], 125_000)


@query("tree_nodes", f"WITH d AS (SELECT count(DISTINCT t) AS d, count(*) // 2 AS n FROM (SELECT s AS t FROM ({syn_sql(10)}) UNION ALL SELECT e FROM ({syn_sql(10)}))) SELECT unnest(['balanced_tree', 'point_tree', 'aggregation_tree', 'two_heap']) AS kernel, unnest([d, d, 1 + 2 * d, 2 * n]) AS nodes FROM d")
def _(spark, d):
    return trees.node_counts(view(spark, d, "syn", ll=10))


@query("constant_intervals", f"WITH t AS (SELECT s AS t FROM ({syn_sql(10)}) UNION SELECT e FROM ({syn_sql(10)})) SELECT * FROM (SELECT t AS \"begin\", lead(t) OVER (ORDER BY t) AS \"end\" FROM t) WHERE \"end\" IS NOT NULL")
def _(spark, d):
    rows, _ = normal(view(spark, d, "syn", ll=10), [count(name="n")])
    return sweep.constant_intervals(rows, (), bounds.fixed(*LINE, 8))


@query("bucket_advice")
def _(spark, d):
    got = []
    for ll in (0, 10, 30, 50, 100):
        rows, _ = normal(view(spark, d, "syn", ll=ll), [max_("v", "hi")])
        s = planner.collect_stats(rows, width=125_000)
        got.append((ll, s.rows, s.ticks, float(s.long_share), planner.choose_method(s, [count()]), planner.choose_method(s, [max_("v")]), planner.advise_buckets(s, 10_000, False)))
    return spark.createDataFrame(got, "ll long, rows long, ticks long, long_share double, for_count string, for_max string, n_buckets long")


# GROUP BY strategies.

for _how in ("hash", "sort"):

    def _run(spark, d, how=_how):
        return planner.group_by_strategy(view(spark, d, "order_to_ship"), "s", "e", [AGGS["n"], AGGS["total"]], ["o_orderpriority", "l_returnflag"], how)

    query(f"group_by_{_how}", delta_sql(S, ("o_orderpriority", "l_returnflag"), ("n", "total")))(_run)


@query("group_by_size_split", delta_sql(EH, ("user_id",), ("n", "total")))
def _(spark, d):
    return planner.grouped_by_size(view(spark, d, "event_hold"), "s", "e", [AGGS["n"], AGGS["total"]], ["user_id"], large=66, n_buckets=4)


def with_segment(spark, d):
    c = table(spark, d, "customer", ["c_custkey", "c_mktsegment", "c_nationkey"])
    return view(spark, d, "customer_state").join(c, F.col("o_custkey") == F.col("c_custkey"))


@query("state_by_segment", brute_sql(f"SELECT x.*, c_mktsegment FROM ({C}) x JOIN customer ON o_custkey = c_custkey", ("c_mktsegment",), ("n", "hi")))
def _(spark, d):
    return temporal_aggregate(with_segment(spark, d), "s", "e", [AGGS["n"], AGGS["hi"]], ["c_mktsegment"])


_REGION = f"SELECT x.*, r_name, n_name FROM ({S}) x JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def with_region(spark, d):
    c = table(spark, d, "customer", ["c_custkey", "c_nationkey"])
    n = table(spark, d, "nation", ["n_nationkey", "n_name", "n_regionkey"])
    r = table(spark, d, "region", ["r_regionkey", "r_name"])
    # nation and region are fixed lists of the schema (25 and 5 rows).
    where = F.broadcast(n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")))
    return view(spark, d, "order_to_ship").join(c, F.col("o_custkey") == F.col("c_custkey")).join(where, F.col("c_nationkey") == F.col("n_nationkey"))


@query("ship_by_region", brute_sql(_REGION, ("r_name",), ("n", "total", "hi")))
def _(spark, d):
    return temporal_aggregate(with_region(spark, d), "s", "e", [AGGS["n"], AGGS["total"], AGGS["hi"]], ["r_name"])


def _sets_sql(v, sets, cols):
    parts = []
    for gid, keys in sets:
        g = ", ".join(c if c in keys else f"CAST(NULL AS VARCHAR) AS {c}" for c in cols)
        parts.append(f"SELECT {g}, CAST({gid} AS BIGINT) AS gid, s, e, v FROM ({v})")
    return delta_sql(" UNION ALL ".join(parts), (*cols, "gid"), ("n", "total"))


@query("hold_cube_flag_status", _sets_sql(H, [(0, ("l_returnflag", "l_linestatus")), (1, ("l_returnflag",)), (2, ("l_linestatus",)), (3, ())], ("l_returnflag", "l_linestatus")))
def _(spark, d):
    by = ["l_returnflag", "l_linestatus"]
    return relops.grouping_sets(view(spark, d, "line_hold"), by, [AGGS["n"], AGGS["total"]], [by, by[:1], by[1:], []])


@query("ship_rollup_region_nation", _sets_sql(_REGION, [(0, ("r_name", "n_name")), (1, ("r_name",)), (3, ())], ("r_name", "n_name")))
def _(spark, d):
    by = ["r_name", "n_name"]
    return relops.grouping_sets(with_region(spark, d), by, [AGGS["n"], AGGS["total"]], [by, by[:1], []])


# Spans.

_SPAN = "SELECT b AS \"begin\", b + {w} AS \"end\", count(*) AS n, CAST(sum(v) AS BIGINT) AS total, round(avg(CAST(v AS DOUBLE)), 6) AS mean, max(v) AS hi, min(v) AS lo FROM (SELECT v, unnest(range(s // {w}, (e - 1) // {w} + 1)) * {w} AS b FROM ({v})) GROUP BY b"


@query("hold_span_week", _SPAN.format(w=7, v=H).replace("round(avg(CAST(v AS DOUBLE)), 6)", "round(CAST(sum(v) AS DOUBLE) / count(*), 6)"))
def _(spark, d):
    rows, spec = normal(view(spark, d, "line_hold"), [AGGS[x] for x in ("n", "total", "hi", "lo")])
    got = dense.span_aggregate(rows, spec, 7)
    return got.withColumn("mean", F.round(F.col("total").cast("double") / F.col("n"), 6))


@query("hold_span_month", f"""WITH x AS (SELECT v, unnest(generate_series(date_trunc('month', DATE '1970-01-01' + CAST(s AS INTEGER)), date_trunc('month', DATE '1970-01-01' + CAST(e - 1 AS INTEGER)), INTERVAL 1 MONTH)) AS m FROM ({H}))
    SELECT CAST(datediff('day', DATE '1970-01-01', CAST(m AS DATE)) AS BIGINT) AS "begin", CAST(datediff('day', DATE '1970-01-01', CAST(m + INTERVAL 1 MONTH AS DATE)) AS BIGINT) AS "end", count(*) AS n, CAST(sum(v) AS BIGINT) AS total FROM x GROUP BY m""")
def _(spark, d):
    rows, spec = normal(view(spark, d, "line_hold"), [AGGS["n"], AGGS["total"]])
    return dense.calendar_aggregate(rows, spec, "month")


@query("events_span_hour", f"SELECT event_type, b AS \"begin\", b + 3600000000 AS \"end\", count(*) AS n FROM (SELECT event_type, unnest(range(s // 3600000000, (e - 1) // 3600000000 + 1)) * 3600000000 AS b FROM ({EH}) WHERE s < e) GROUP BY event_type, b")
def _(spark, d):
    rows, spec = normal(view(spark, d, "event_hold"), [AGGS["n"]], ["event_type"])
    return dense.span_aggregate(rows, spec, 3_600_000_000)


# Scans, filters, predicates.


@query("scan_lineitem", "SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' GROUP BY l_returnflag")
def _(spark, d):
    li = table(spark, d, "lineitem", ["l_returnflag", "l_quantity", "l_shipdate"]).filter(F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz"))
    return li.groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("qty"))


@query("normalise_ticks", "SELECT o_orderkey, CAST(datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS day_tick, epoch_us(o_orderdate) AS micro_tick FROM orders")
def _(spark, d):
    return table(spark, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", day("o_orderdate").alias("day_tick"), micros("o_orderdate").alias("micro_tick"))


@query("timestamps_in_and_out", f"SELECT make_timestamp(\"begin\") AS \"begin\", make_timestamp(\"end\") AS \"end\", n FROM ({delta_sql(EH)})")
def _(spark, d):
    ev = table(spark, d, "events", ["ts", "value"])
    secs = F.round(F.col("value") * 60).cast("long")
    return temporal_aggregate(ev.withColumn("until", F.timestamp_add("SECOND", secs, F.col("ts"))), "ts", "until", [AGGS["n"]])


@query("dates_in_and_out", f"SELECT strftime(DATE '1970-01-01' + CAST(\"begin\" AS INTEGER), '%Y-%m-%d') AS \"begin\", strftime(DATE '1970-01-01' + CAST(\"end\" AS INTEGER), '%Y-%m-%d') AS \"end\", n FROM ({delta_sql(H)})")
def _(spark, d):
    li = table(spark, d, "lineitem", ["l_shipdate", "l_quantity"])
    return temporal_aggregate(li.select(F.col("l_shipdate").cast("date").alias("a"), F.date_add(F.col("l_shipdate").cast("date"), F.col("l_quantity").cast("int")).alias("b")), "a", "b", [AGGS["n"]]).withColumns({c: F.date_format(c, "yyyy-MM-dd") for c in ("begin", "end")})


@query("ship_rejects", f"SELECT CASE WHEN s = e THEN 'zero_length' ELSE 'reversed' END AS reason, count(*) AS n FROM ({VIEW_SQL['order_to_ship_raw']}) WHERE s >= e GROUP BY 1")
def _(spark, d):
    return rejects(view(spark, d, "order_to_ship_raw"), "s", "e")


@query("slice_hold_at", f"SELECT l_returnflag, count(*) AS n, max(v) AS hi FROM ({H}) WHERE s <= 10000 AND e > 10000 GROUP BY l_returnflag")
def _(spark, d):
    return relops.slice_at(view(spark, d, "line_hold"), 10000).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.max("v").alias("hi"))


@query("split_is_harmless", delta_sql(H, values=("n", "total")))
def _(spark, d):
    return temporal_aggregate(relops.split_at(view(spark, d, "line_hold"), [9600, 10000, 10001, 11111]), "s", "e", [AGGS["n"], AGGS["total"]])


@query("life_classes", f"SELECT CASE WHEN e - s > 1000 THEN 'long' ELSE 'short' END AS class, count(*) AS n, CAST(sum(e - s) AS BIGINT) AS life FROM ({syn_sql(30)}) GROUP BY 1")
def _(spark, d):
    life = F.col("e") - F.col("s")
    return view(spark, d, "syn", ll=30).groupBy(F.when(life > 1000, "long").otherwise("short").alias("class")).agg(F.count("*").alias("n"), F.sum(life).alias("life"))


@query("hold_busy_periods", f"SELECT * FROM ({delta_sql(H)}) WHERE n >= 600")
def _(spark, d):
    return temporal_aggregate(view(spark, d, "line_hold"), "s", "e", [AGGS["n"]], having="n >= 600")


_REL = {"before": "e < x", "meets": "e = x", "overlaps": "s < x AND x < e AND e < y", "starts": "s = x AND e < y", "during": "s > x AND e < y", "finishes": "s > x AND e = y", "equals": "s = x AND e = y", "after": "s > y", "met_by": "s = y", "overlapped_by": "x < s AND s < y AND y < e", "started_by": "s = x AND e > y", "contains": "s < x AND e > y", "finished_by": "s < x AND e = y"}


@query("allen_counts", "SELECT unnest([" + ", ".join(f"'{k}'" for k in _REL) + "]) AS relation, unnest([" + ", ".join(f"count(*) FILTER (WHERE {v.replace('x', '10000').replace('y', '10020')})" for k, v in _REL.items()) + f"]) AS n FROM ({H})")
def _(spark, d):
    r = allen.relations(F.col("s"), F.col("e"), F.lit(10000), F.lit(10020))
    named = F.array(*(F.struct(F.lit(k).alias("relation"), c.cast("long").alias("x")) for k, c in r.items()))
    return view(spark, d, "line_hold").select(F.inline(named)).groupBy("relation").agg(F.sum("x").alias("n"))


# Joins.


@query("join_ship_view", f"SELECT l_returnflag, count(*) AS n, CAST(sum(e - s) AS BIGINT) AS life FROM ({S}) GROUP BY l_returnflag")
def _(spark, d):
    return view(spark, d, "order_to_ship").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum(F.col("e") - F.col("s")).alias("life"))


@query("overlap_join_buckets", f"SELECT a.user_id, count(*) AS pairs, CAST(sum(least(a.e, b.e) - greatest(a.s, b.s)) AS BIGINT) AS shared FROM ({EH}) a JOIN ({EV}) b ON a.user_id = b.user_id AND a.s < b.e AND b.s < a.e WHERE a.s < a.e AND b.s < b.e GROUP BY a.user_id")
def _(spark, d):
    a, b = view(spark, d, "event_hold").filter("s < e"), view(spark, d, "event_state").filter("s < e")
    j = relops.overlap_join(a, b, 6 * 3_600_000_000, ["user_id"])
    return j.groupBy("user_id").agg(F.count("*").alias("pairs"), F.sum(F.least("e", "e_r") - F.greatest("s", "s_r")).alias("shared"))


@query("overlap_join_no_key", f"SELECT a.l_returnflag, count(*) AS pairs FROM ({H}) a JOIN (SELECT conv_id, 9200 + conv_id * 30 AS s, 9200 + conv_id * 30 + e AS e FROM ({CV})) b ON a.s < b.e AND b.s < a.e GROUP BY a.l_returnflag")
def _(spark, d):
    b = view(spark, d, "conv_span").select("conv_id", (F.lit(9200) + F.col("conv_id") * 30).alias("s"), (F.lit(9200) + F.col("conv_id") * 30 + F.col("e")).alias("e"))
    return relops.overlap_join(view(spark, d, "line_hold"), b, 32).groupBy("l_returnflag").agg(F.count("*").alias("pairs"))


@query("event_in_interval", f"SELECT p.event_id, count(*) AS n FROM ({EH}) p JOIN ({EH}) r ON p.user_id = r.user_id AND p.s >= r.s AND p.s < r.e GROUP BY p.event_id")
def _(spark, d):
    h = view(spark, d, "event_hold")
    j = relops.point_join(h.select("event_id", "user_id", F.col("s").alias("t")), "t", h.filter("s < e").select("s", "e", "user_id"), 3_600_000_000, ["user_id"])
    return j.groupBy("event_id").agg(F.count("*").alias("n"))


@query("asof_event_load", f"WITH r AS ({delta_sql(EH, keep_empty=True)}) SELECT event_id, n AS load FROM ({EH}) p ASOF JOIN r ON p.s >= r.\"begin\"")
def _(spark, d):
    h = view(spark, d, "event_hold")
    load = temporal_aggregate(h, "s", "e", [AGGS["n"]], emit_empty=True)
    rows, _ = normal(h, [count(name="n")])
    got = relops.asof_join(h.select("event_id", "s"), "s", load, "begin", ["n"], (), bounds.adaptive(rows, 8))
    return got.select("event_id", F.col("n").alias("load"))


_BUSY = f"SELECT * FROM ({delta_sql(H)}) WHERE n >= 600"


@query("semi_busy", f"SELECT l_returnflag, count(*) AS n FROM ({H}) a WHERE EXISTS (SELECT 1 FROM ({_BUSY}) b WHERE a.s < b.\"end\" AND b.\"begin\" < a.e) GROUP BY l_returnflag")
def _(spark, d):
    h = view(spark, d, "line_hold")
    busy = temporal_aggregate(h, "s", "e", [AGGS["n"]], having="n >= 600").select(F.col("begin").alias("s"), F.col("end").alias("e"))
    h = h.withColumn("_id", F.monotonically_increasing_id())
    hit = relops.overlap_join(h.select("_id", "s", "e"), busy, 32).select("_id").distinct()
    return h.join(hit, "_id", "left_semi").groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("anti_idle_customers", f"SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM ({C}) x WHERE o_custkey = c_custkey AND s < e)")
def _(spark, d):
    alive = view(spark, d, "customer_state").filter("s < e")
    return table(spark, d, "customer", ["c_custkey"]).join(alive, F.col("c_custkey") == F.col("o_custkey"), "left_anti")


def _aligned_sql(a, b):
    return f"""WITH a AS ({a}), b AS ({b}), t AS (SELECT "begin" AS t FROM a UNION SELECT "end" FROM a UNION SELECT "begin" FROM b UNION SELECT "end" FROM b),
    g AS (SELECT t AS "begin", lead(t) OVER (ORDER BY t) AS "end" FROM t)
    SELECT g."begin", g."end", a.n AS "left", b.n AS "right" FROM g LEFT JOIN a ON a."begin" <= g."begin" AND a."end" > g."begin" LEFT JOIN b ON b."begin" <= g."begin" AND b."end" > g."begin"
    WHERE g."end" IS NOT NULL AND (a.n IS NOT NULL OR b.n IS NOT NULL)"""


@query("join_two_results", _aligned_sql(delta_sql(H), delta_sql(S)))
def _(spark, d):
    a = temporal_aggregate(view(spark, d, "line_hold"), "s", "e", [AGGS["n"]])
    b = temporal_aggregate(view(spark, d, "order_to_ship"), "s", "e", [AGGS["n"]])
    return relops.align_results(a, b, "n", "n")


@query("same_function", 'SELECT CAST(0 AS BIGINT) AS "begin", CAST(0 AS BIGINT) AS "end", CAST(0 AS BIGINT) AS "left", CAST(0 AS BIGINT) AS "right" WHERE FALSE')
def _(spark, d):
    h = view(spark, d, "line_hold")
    a = temporal_aggregate(h, "s", "e", [AGGS["n"]], method="bucket", n_buckets=5)
    b = temporal_aggregate(h, "s", "e", [AGGS["n"]], method="sort")
    return relops.same_function(a, b, "n", "n")


# Aggregations around the methods.


@query("distinct_customers_alive", "WITH RECURSIVE dummy AS (SELECT 1), " + islands(f"""v AS (SELECT o_custkey AS k, s, e FROM ({S})), d AS (SELECT k, s AS t, 1 AS c FROM v UNION ALL SELECT k, e, -1 FROM v), t AS (SELECT k, t, sum(c) AS c FROM d GROUP BY k, t),
    q AS (SELECT k, t, lead(t) OVER w AS f, sum(c) OVER w AS n FROM t WINDOW w AS (PARTITION BY k ORDER BY t)), o AS (SELECT t, f FROM q WHERE n > 0),
    d2 AS (SELECT t, 1 AS c FROM o UNION ALL SELECT f, -1 FROM o), t2 AS (SELECT t, sum(c) AS c FROM d2 GROUP BY t), q2 AS (SELECT t AS "begin", lead(t) OVER w AS "end", CAST(sum(c) OVER w AS BIGINT) AS n FROM t2 WINDOW w AS (ORDER BY t)),
    r AS (SELECT * FROM q2 WHERE "end" IS NOT NULL AND n > 0)""", (), ("n",))[5:])
def _(spark, d):
    return relops.distinct_alive(view(spark, d, "order_to_ship"), "o_custkey")


_RAW = delta_sql(H, coalesce=True)


@query("hold_time_weighted", f"SELECT CAST(sum(\"end\" - \"begin\") AS BIGINT) AS covered, CAST(sum(n * (\"end\" - \"begin\")) AS BIGINT) AS weighted FROM ({_RAW})")
def _(spark, d):
    return relops.time_weighted(temporal_aggregate(view(spark, d, "line_hold"), "s", "e", [AGGS["n"]]), "n")


@query("hold_monthly_peak", f"SELECT CAST(slot AS BIGINT) AS slot, max(n) AS peak, CAST(sum(n * (least(\"end\", slot * 30 + 30) - greatest(\"begin\", slot * 30))) AS BIGINT) AS weighted FROM (SELECT *, unnest(range(\"begin\" // 30, (\"end\" - 1) // 30 + 1)) AS slot FROM ({_RAW})) GROUP BY slot")
def _(spark, d):
    r = temporal_aggregate(view(spark, d, "line_hold"), "s", "e", [AGGS["n"]])
    return relops.rolled_up(r, "n", lambda t: F.floor(t / 30).cast("long"), lambda s: (s * 30, s * 30 + 30))


@query("hold_returned_vs_all", islands(f"""d AS (SELECT s AS t, 1 AS dn, CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END AS dr FROM ({H}) UNION ALL SELECT e, -1, CASE WHEN l_returnflag = 'R' THEN -1 ELSE 0 END FROM ({H})), t AS (SELECT t, sum(dn) AS dn, sum(dr) AS dr FROM d GROUP BY t),
    q AS (SELECT t AS "begin", lead(t) OVER w AS "end", CAST(sum(dn) OVER w AS BIGINT) AS n, CAST(sum(dr) OVER w AS BIGINT) AS returned FROM t WINDOW w AS (ORDER BY t)), r AS (SELECT * FROM q WHERE "end" IS NOT NULL AND n > 0)""", (), ("n", "returned")))
def _(spark, d):
    return temporal_aggregate(view(spark, d, "line_hold"), "s", "e", [AGGS["n"], count(None, "returned", "l_returnflag = 'R'")])


@query("events_alive_last_hour", delta_sql(f"SELECT s, s + 3600000000 AS e, v FROM ({EH})"))
def _(spark, d):
    ev = view(spark, d, "event_hold").withColumn("e", F.col("s"))
    return temporal_aggregate(relops.alive_within(ev, 3_600_000_000), "s", "e", [AGGS["n"]])


@query("argmax_row_over_time", f"WITH v AS ({DS}), t AS (SELECT s AS t FROM v UNION SELECT e FROM v), g AS (SELECT t AS b, lead(t) OVER (ORDER BY t) AS f FROM t) SELECT b AS \"begin\", f AS \"end\", max(v.v * 10000000 + doc_id) AS top FROM g JOIN v ON v.s <= b AND v.e > b WHERE f IS NOT NULL GROUP BY b, f")
def _(spark, d):
    docs = view(spark, d, "doc_span").withColumn("v", F.col("v") * 10_000_000 + F.col("doc_id"))
    return temporal_aggregate(docs, "s", "e", [max_("v", "top")], coalesce=False)


@query("events_type_map", f"SELECT \"begin\", \"end\", string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS counts FROM (WITH v AS (SELECT * FROM ({EH}) WHERE s < e), t AS (SELECT s AS t FROM v UNION SELECT e FROM v), g AS (SELECT t AS \"begin\", lead(t) OVER (ORDER BY t) AS \"end\" FROM t) SELECT \"begin\", \"end\", event_type, count(*) AS n FROM g JOIN v ON v.s <= \"begin\" AND v.e > \"begin\" GROUP BY ALL) GROUP BY \"begin\", \"end\"")
def _(spark, d):
    types = [r[0] for r in table(spark, d, "events", ["event_type"]).distinct().orderBy("event_type").collect()]
    h = view(spark, d, "event_hold")
    got = temporal_aggregate(h, "s", "e", [count(None, "n"), *(count(None, f"c_{i}", f"event_type = '{t}'") for i, t in enumerate(types))], coalesce=False)
    pairs = F.map_from_entries(F.filter(F.array(*(F.struct(F.lit(t).alias("key"), F.col(f"c_{i}").alias("value")) for i, t in enumerate(types))), lambda x: x["value"] > 0))
    return got.select("begin", "end", F.array_join(F.transform(F.array_sort(F.map_entries(pairs)), lambda x: F.concat_ws("=", x["key"], x["value"].cast("string"))), ",").alias("counts"))


# Windows, ranking, sets.


@query("topk_busy", f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY l_returnflag ORDER BY n DESC, \"begin\") AS INTEGER) AS rank FROM ({delta_sql(H, ('l_returnflag',))})) WHERE rank <= 5")
def _(spark, d):
    return relops.top_k(temporal_aggregate(view(spark, d, "line_hold"), "s", "e", [AGGS["n"]], ["l_returnflag"]), "n", 5, ["l_returnflag"])


@query("topk_peak", f"SELECT *, CAST(row_number() OVER (ORDER BY n DESC, \"begin\") AS INTEGER) AS rank FROM ({delta_sql(syn_sql(10))}) ORDER BY n DESC, \"begin\" LIMIT 10")
def _(spark, d):
    return relops.top_k(temporal_aggregate(view(spark, d, "syn", ll=10), "s", "e", [AGGS["n"]]), "n", 10)


@query("orders_last_30d", "SELECT o_custkey, o_orderkey, CAST(count(*) OVER (PARTITION BY o_custkey ORDER BY datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM orders")
def _(spark, d):
    o = table(spark, d, "orders", ["o_custkey", "o_orderkey", "o_orderdate"]).withColumn("t", day("o_orderdate"))
    return o.select("o_custkey", "o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("t").rangeBetween(-30, 0)).alias("n"))


def _setop_sql(cond):
    a, b = f"SELECT s, e FROM ({H}) WHERE l_returnflag = 'R'", f"SELECT s, e FROM ({S})"
    return islands(f"""d AS (SELECT s AS t, 1 AS x, 0 AS y FROM ({a}) UNION ALL SELECT e, -1, 0 FROM ({a}) UNION ALL SELECT s, 0, 1 FROM ({b}) UNION ALL SELECT e, 0, -1 FROM ({b})), t AS (SELECT t, sum(x) AS x, sum(y) AS y FROM d GROUP BY t),
    q AS (SELECT t AS "begin", lead(t) OVER w AS "end", sum(x) OVER w AS x, sum(y) OVER w AS y FROM t WINDOW w AS (ORDER BY t)), r AS (SELECT "begin", "end", 1 AS on FROM q WHERE "end" IS NOT NULL AND ({cond}))""".replace(" AS on ", ' AS "on" '), (), ('"on"',)).replace(', any_value("on") AS "on"', "")


for _kind, _cond in (("union", "x > 0 OR y > 0"), ("intersect", "x > 0 AND y > 0"), ("except", "x > 0 AND y = 0")):

    def _run(spark, d, k=_kind):
        return relops.set_operation(view(spark, d, "line_hold").filter("l_returnflag = 'R'"), view(spark, d, "order_to_ship"), k)

    query(f"temporal_{_kind}", _setop_sql(_cond))(_run)


@query("bag_operations", f"SELECT 'intersect' AS op, count(*) AS n FROM (SELECT s, e FROM ({H}) INTERSECT ALL SELECT s, e FROM ({S})) UNION ALL SELECT 'except', count(*) FROM (SELECT s, e FROM ({H}) EXCEPT ALL SELECT s, e FROM ({S}))")
def _(spark, d):
    a, b = view(spark, d, "line_hold").select("s", "e"), view(spark, d, "order_to_ship").select("s", "e")
    n = lambda df, op: df.agg(F.count("*").alias("n")).select(F.lit(op).alias("op"), "n")
    return n(a.intersectAll(b), "intersect").unionByName(n(a.exceptAll(b), "except"))


# Temporal helpers.

_COAL = f"""WITH v AS (SELECT l_orderkey AS k, s, e FROM ({H})), d AS (SELECT k, s AS t, 1 AS c FROM v UNION ALL SELECT k, e, -1 FROM v), t AS (SELECT k, t, sum(c) AS c FROM d GROUP BY k, t),
    q AS (SELECT k, t, lead(t) OVER w AS f, sum(c) OVER w AS n FROM t WINDOW w AS (PARTITION BY k ORDER BY t)), o AS (SELECT *, CASE WHEN lag(f) OVER (PARTITION BY k ORDER BY t) = t THEN 0 ELSE 1 END AS b FROM q WHERE n > 0),
    i AS (SELECT *, sum(b) OVER (PARTITION BY k ORDER BY t ROWS UNBOUNDED PRECEDING) AS isl FROM o) SELECT k AS l_orderkey, min(t) AS s, max(f) AS e FROM i GROUP BY k, isl"""


@query("coalesce_rows", _COAL)
def _(spark, d):
    return relops.coalesce_rows(view(spark, d, "line_hold"), ["l_orderkey"])


@query("coalesce_result", delta_sql(EV))
def _(spark, d):
    from chronoagg.operators import stitch

    raw = temporal_aggregate(view(spark, d, "event_state"), "s", "e", [AGGS["n"]], coalesce=False)
    cuts = [1704067200000000 + i * 86_400_000_000 for i in range(1, 30, 3)]
    return stitch.coalesced(raw.withColumn("_b", sweep.locate(F.col("begin"), cuts)), [], ["n"])


@query("gaps_by_user", f"SELECT user_id, \"begin\", \"end\" FROM (WITH v AS (SELECT * FROM ({EH}) WHERE s < e), d AS (SELECT user_id, s AS t, 1 AS c FROM v UNION ALL SELECT user_id, e, -1 FROM v), t AS (SELECT user_id, t, sum(c) AS c FROM d GROUP BY user_id, t) SELECT user_id, t AS \"begin\", lead(t) OVER w AS \"end\", sum(c) OVER w AS n FROM t WINDOW w AS (PARTITION BY user_id ORDER BY t)) WHERE n = 0 AND \"end\" IS NOT NULL")
def _(spark, d):
    return relops.gaps(view(spark, d, "event_hold"), ["user_id"])


@query("expand_conv", f"SELECT conv_id, unnest(range(s, e)) AS t FROM ({CV})")
def _(spark, d):
    return view(spark, d, "conv_span").select("conv_id", F.explode(F.sequence("s", F.col("e") - 1)).alias("t"))


@query("explain_choice")
def _(spark, d):
    rows, spec = normal(view(spark, d, "line_hold"), [count(name="n")])
    got = [(k, planner.explain_choice(rows, a)["method"]) for k, a in (("count", [count()]), ("max", [max_("v")]))]
    return spark.createDataFrame(got, "aggregate string, method string")
