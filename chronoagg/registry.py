"""All queries of the temporal-aggregation engine and their SQL, by name.

The SQL states each result in another way than the plan under test: signed changes and prefix sums for
count, sum and average; the definition itself (endpoints joined to the rows alive) or dyadic nodes for
maximum and minimum; gaps and islands for merged neighbours.
"""

from __future__ import annotations

from chronoagg.plans.planner import temporal_aggregate
from chronoagg.operators.model import avg, count, max_, min_, sum_
from chronoagg.sources.load import VIEW_SQL, gauss_sql, syn_sql, view

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


# SQL of results over time.


def islands(rows: str, by, values) -> str:
    """Touching neighbours of equal values become one. rows: CTE text that ends in a relation `r`."""
    g = "".join(f"{c}, " for c in by)
    part = f"PARTITION BY {', '.join(by)} " if by else ""
    same = " AND ".join(f"lag({v}) OVER w IS NOT DISTINCT FROM {v}" for v in values)
    return f"""WITH {rows},
    k AS (SELECT *, CASE WHEN lag("end") OVER w = "begin" AND {same} THEN 0 ELSE 1 END AS brk FROM r WINDOW w AS ({part}ORDER BY "begin")),
    i AS (SELECT *, sum(brk) OVER ({part}ORDER BY "begin" ROWS UNBOUNDED PRECEDING) AS isl FROM k)
    SELECT {g}min("begin") AS "begin", max("end") AS "end", {', '.join(f'any_value({v}) AS {v}' for v in values)} FROM i GROUP BY {g}isl"""


COUNTERS = {
    "n": "n",
    "total": "CAST(total AS BIGINT) AS total",
    "mean": "round(CAST(total AS DOUBLE) / n, 6) AS mean",
}


def delta_sql(v: str, by=(), values=("n",), coalesce=True, where: str = "s < e", keep_empty=False) -> str:
    """Count, sum and average by signed changes and prefix sums."""
    g = "".join(f"{c}, " for c in by)
    part = f"PARTITION BY {', '.join(by)} " if by else ""
    rows = f"""v AS (SELECT * FROM ({v}) WHERE {where}),
    d AS (SELECT {g}s AS t, 1 AS dn, v AS ds FROM v UNION ALL SELECT {g}e, -1, -v FROM v),
    t AS (SELECT {g}t, sum(dn) AS dn, sum(ds) AS ds FROM d GROUP BY {g}t),
    q AS (SELECT {g}t AS "begin", lead(t) OVER w AS "end", CAST(sum(dn) OVER w AS BIGINT) AS n, sum(ds) OVER w AS total FROM t WINDOW w AS ({part}ORDER BY t)),
    r AS (SELECT {g}"begin", "end", {', '.join(COUNTERS[x] for x in values)} FROM q WHERE "end" IS NOT NULL AND {'TRUE' if keep_empty else 'n > 0'})"""
    if coalesce:
        return islands(rows, by, values)
    return f"WITH {rows} SELECT {g}\"begin\", \"end\", {', '.join(values)} FROM r"


EXTREMES = {
    "n": "count(*) AS n",
    "total": "CAST(sum(v) AS BIGINT) AS total",
    "mean": "round(CAST(sum(v) AS DOUBLE) / count(*), 6) AS mean",
    "hi": "max(v) AS hi",
    "lo": "min(v) AS lo",
}


def brute_sql(v: str, by=(), values=("hi",), coalesce=True, where: str = "s < e") -> str:
    """The definition: each two consecutive endpoints of a group joined to the rows alive there."""
    g = "".join(f"{c}, " for c in by)
    gg = "".join(f"g.{c}, " for c in by)
    part = f"PARTITION BY {', '.join(by)} " if by else ""
    on = "".join(f" AND g.{c} IS NOT DISTINCT FROM v.{c}" for c in by)
    rows = f"""v AS (SELECT * FROM ({v}) WHERE {where}),
    t AS (SELECT {g}s AS t FROM v UNION SELECT {g}e FROM v),
    g AS (SELECT {g}t AS b, lead(t) OVER ({part}ORDER BY t) AS f FROM t),
    r AS (SELECT {gg}b AS "begin", f AS "end", {', '.join(EXTREMES[x] for x in values)} FROM g JOIN v ON v.s <= g.b AND v.e > g.b{on} WHERE f IS NOT NULL GROUP BY {gg}b, f)"""
    if coalesce:
        return islands(rows, by, values)
    return f"WITH {rows} SELECT {g}\"begin\", \"end\", {', '.join(values)} FROM r"


def dyadic_sql(v: str, values=("hi",), coalesce=True, levels: int = 21) -> str:
    """Maximum and minimum on the line of a million instants by nodes of a static segment tree."""
    rows = f"""v AS ({v}),
    l AS (SELECT unnest(range({levels})) AS l),
    x AS (SELECT l, (s + (1::BIGINT << l) - 1) >> l AS lo, e >> l AS hi, v.v FROM v CROSS JOIN l),
    nodes AS (SELECT l * 10000000 + lo AS k, v FROM x WHERE lo < hi AND lo % 2 = 1 UNION ALL SELECT l * 10000000 + hi - 1, v FROM x WHERE lo < hi AND hi % 2 = 1),
    m AS (SELECT k, max(v) AS hi, min(v) AS lo FROM nodes GROUP BY k),
    t AS (SELECT s AS t FROM v UNION SELECT e FROM v),
    g AS (SELECT t AS b, lead(t) OVER (ORDER BY t) AS f FROM t),
    r AS (SELECT b AS "begin", f AS "end", {', '.join({'hi': 'max(m.hi) AS hi', 'lo': 'min(m.lo) AS lo'}[x] for x in values)} FROM g CROSS JOIN l JOIN m ON m.k = l.l * 10000000 + (b >> l.l) WHERE f IS NOT NULL GROUP BY b, f)"""
    if coalesce:
        return islands(rows, (), values)
    return f"WITH {rows} SELECT \"begin\", \"end\", {', '.join(values)} FROM r"


AGGS = {"n": count(name="n"), "total": sum_("v", "total"), "mean": avg("v", "mean"), "hi": max_("v", "hi"), "lo": min_("v", "lo")}


def over_time(name: str, v: str, values, by=(), sql: str | None = None, view_args: dict | None = None, **kw):
    """Register a temporal aggregate over a view."""

    def run(spark, d):
        return temporal_aggregate(view(spark, d, v, **(view_args or {})), "s", "e", [AGGS[x] for x in values], by, **kw)

    query(name, sql)(run)


H, S, C, EV, EH, DS, OS, PG, CV, DL = (VIEW_SQL[x] for x in ("line_hold", "order_to_ship", "customer_state", "event_state", "event_hold", "doc_span", "order_span", "page_span", "conv_span", "doc_label_span"))
ALL = ("n", "total", "mean", "hi", "lo")
DAYS = (9131, 12500)

# Natural views, all aggregates (methods chosen by the planner).
for x, label in (("n", "count"), ("total", "sum"), ("mean", "avg")):
    over_time(f"hold_{label}", "line_hold", (x,), sql=delta_sql(H, values=(x,)))
for x, label in (("hi", "max"), ("lo", "min")):
    over_time(f"hold_{label}", "line_hold", (x,), sql=brute_sql(H, values=(x,)))
over_time("hold_all_aggs", "line_hold", ALL, sql=brute_sql(H, values=ALL))
over_time("hold_by_flag", "line_hold", ALL, ("l_returnflag",), sql=brute_sql(H, ("l_returnflag",), ALL))
over_time("hold_max_uncoalesced", "line_hold", ("hi",), sql=brute_sql(H, values=("hi",), coalesce=False), coalesce=False)
over_time("hold_count_with_empty", "event_hold", ("n",), sql=delta_sql(EH, values=("n",), keep_empty=True), emit_empty=True)
over_time("hold_clipped", "line_hold", ("n", "total"), sql=delta_sql(f"SELECT greatest(s, 9500) AS s, least(e, 9800) AS e, v FROM ({H}) WHERE s < 9800 AND e > 9500", values=("n", "total")), period=(9500, 9800))
over_time("hold_closed", "line_hold", ("n",), sql=f"SELECT \"begin\", \"end\" - 1 AS \"end\", n FROM ({delta_sql(f'SELECT s, e + 1 AS e, v FROM ({H})')})", closed=True)
over_time("ship_all_aggs", "order_to_ship", ALL, sql=brute_sql(S, values=ALL))
over_time("order_span_aggs", "order_span", ALL, sql=brute_sql(OS, values=ALL))
over_time("customer_state_open", "customer_state", ("n", "total"), sql=delta_sql(f"SELECT s, coalesce(e, 12000) AS e, v FROM ({C})", values=("n", "total")), open_end=12000)
over_time("customer_state_closed_rows", "customer_state", ("n", "total"), sql=delta_sql(C, values=("n", "total")))
over_time("events_count", "event_state", ("n",), sql=delta_sql(EV))
over_time("events_by_type", "event_state", ("n", "total"), ("event_type",), sql=delta_sql(EV, ("event_type",), ("n", "total")))
over_time("events_sum_k", "event_hold", ("total",), sql=delta_sql(EH, values=("total",)))
over_time("docs_by_lang", "doc_span", ("n", "hi"), ("lang",), sql=brute_sql(DS, ("lang",), ("n", "hi")))
over_time("docs_by_lang_source", "doc_span", ("n",), ("lang", "source"), sql=delta_sql(DS, ("lang", "source")))
over_time("doc_label_span", "doc_label_span", ("n",), ("quality", "toxic"), sql=delta_sql(DL, ("quality", "toxic")))
over_time("page_span_count", "page_span", ("n",), sql=delta_sql(PG))
over_time("conv_span_count", "conv_span", ("n",), sql=delta_sql(CV))
over_time("conv_dense", "conv_span", ("n", "total"), sql=delta_sql(CV, values=("n", "total")), method="dense", domain=(0, 64))

# Constant intervals as they are, and extremes of other types than whole numbers.
for m, kw in (("tally", {}), ("sort", {}), ("bucket", {"n_buckets": 8}), ("parallel", {"processors": 4, "n_buckets": 2})):
    over_time(f"hold_count_uncoalesced_{m}", "line_hold", ("n", "total"), sql=delta_sql(H, values=("n", "total"), coalesce=False), coalesce=False, method=m, **kw)
    over_time(f"syn10_count_uncoalesced_{m}", "syn", ("n",), sql=delta_sql(syn_sql(10), coalesce=False), view_args={"ll": 10}, coalesce=False, method=m, **kw)


def typed(name: str, kind: str, x: str, **kw):
    """Register a maximum or minimum over hundredths of a value, as `kind`."""
    put = f"SELECT s, e, CAST(v AS {kind}) / 100 AS v FROM ({H})" if kind == "DOUBLE" else f"SELECT s, e, CAST(CAST(v AS DECIMAL(18,0)) / 100 AS {kind}) AS v FROM ({H})"
    spark_kind = {"DOUBLE": "v / 100.0D"}.get(kind, f"CAST(CAST(v AS DECIMAL(18,0)) * 0.01 AS {kind})")

    def run(spark, d):
        got = temporal_aggregate(view(spark, d, "line_hold").selectExpr("s", "e", f"{spark_kind} AS v"), "s", "e", [AGGS[x]], **kw)
        return got if kind == "DOUBLE" else got.withColumn(x, got[x].cast("string"))

    sql = brute_sql(put, values=(x,))
    query(name, sql if kind == "DOUBLE" else f'SELECT "begin", "end", CAST({x} AS VARCHAR) AS {x} FROM ({sql})')(run)


for x, label in (("hi", "max"), ("lo", "min")):
    for m, kw in (("paint", {"method": "step_merge", "inner": "paint"}), ("stepmerge", {"method": "step_merge", "inner": "step_merge"}), ("twoheap", {"method": "bucket", "inner": "two_heap", "n_buckets": 4}), ("parallel", {"method": "parallel", "processors": 2, "n_buckets": 4}), ("dyadic", {"method": "dyadic"})):
        typed(f"{label}_double_{m}", "DOUBLE", x, **kw)
        typed(f"{label}_decimal_{m}", "DECIMAL(14,2)", x, **kw)

# Dense domains.
for m, label in (("dense", "dense"), ("dense_array", "dense_array")):
    over_time(f"hold_{label}_count", "line_hold", ("n",), sql=delta_sql(H), method=m, domain=DAYS)
    over_time(f"hold_{label}_sum_avg", "line_hold", ("n", "total", "mean"), sql=delta_sql(H, values=("n", "total", "mean")), method=m, domain=DAYS)
over_time("hold_dense_by_flag", "line_hold", ("n", "total"), ("l_returnflag",), sql=delta_sql(H, ("l_returnflag",), ("n", "total")), method="dense", domain=DAYS)
over_time("syn10_dense", "syn", ("n",), sql=delta_sql(syn_sql(10)), view_args={"ll": 10}, method="dense_array", domain=(0, 1_000_000))

# The generator's rows: every method for count and sum gives one answer.
for ll in (0, 10, 30, 50, 70, 100):
    over_time(f"syn{ll}_count_tally", "syn", ("n",), sql=delta_sql(syn_sql(ll)), view_args={"ll": ll}, method="tally")
for ll in (10, 30):
    q = syn_sql(ll)
    a = {"ll": ll}
    over_time(f"syn{ll}_count_sort", "syn", ("n",), sql=delta_sql(q), view_args=a, method="sort")
    over_time(f"syn{ll}_sum_tally", "syn", ("n", "total"), sql=delta_sql(q, values=("n", "total")), view_args=a, method="tally")
    over_time(f"syn{ll}_sum_sort", "syn", ("n", "total"), sql=delta_sql(q, values=("n", "total")), view_args=a, method="sort")
    over_time(f"syn{ll}_avg_carry", "syn", ("n", "mean"), sql=delta_sql(q, values=("n", "mean")), view_args=a, method="tally", n_buckets=16)
    over_time(f"syn{ll}_count_single_window", "syn", ("n",), sql=delta_sql(q), view_args=a, method="tally", n_buckets=1)
    for nb in (1, 2, 3, 4, 8, 15, 16, 32, 64):
        over_time(f"syn{ll}_count_bucket{nb}", "syn", ("n",), sql=delta_sql(q), view_args=a, method="bucket", n_buckets=nb, partitioning="fixed", domain=(0, 1_000_000))
    over_time(f"syn{ll}_sum_bucket8_absorb", "syn", ("n", "total"), sql=delta_sql(q, values=("n", "total")), view_args=a, method="bucket", n_buckets=8, absorb=True)
    over_time(f"syn{ll}_count_bucket8_replicated", "syn", ("n",), sql=delta_sql(q), view_args=a, method="bucket", n_buckets=8, partitioning="fixed", domain=(0, 1_000_000), replicate="all")
    over_time(f"syn{ll}_count_parallel_p4", "syn", ("n",), sql=delta_sql(q), view_args=a, method="parallel", processors=4, n_buckets=8, partitioning="fixed", domain=(0, 1_000_000))
    over_time(f"syn{ll}_sum_parallel_p4_adaptive", "syn", ("n", "total"), sql=delta_sql(q, values=("n", "total")), view_args=a, method="parallel", processors=4, n_buckets=2)
    for x, label in (("hi", "max"), ("lo", "min")):
        over_time(f"syn{ll}_{label}_stepmerge", "syn", (x,), sql=dyadic_sql(q, (x,)), view_args=a, method="step_merge", inner="step_merge", n_buckets=8)
        over_time(f"syn{ll}_{label}_paint", "syn", (x,), sql=dyadic_sql(q, (x,)), view_args=a, method="step_merge", inner="paint", n_buckets=8)
        over_time(f"syn{ll}_{label}_bucket", "syn", (x,), sql=dyadic_sql(q, (x,)), view_args=a, method="bucket", inner="paint", n_buckets=16, partitioning="fixed", domain=(0, 1_000_000))
        over_time(f"syn{ll}_{label}_parallel_p4", "syn", (x,), sql=dyadic_sql(q, (x,)), view_args=a, method="parallel", inner="paint", processors=4, n_buckets=4)
    over_time(f"syn{ll}_max_twoheap", "syn", ("hi",), sql=dyadic_sql(q, ("hi",)), view_args=a, method="bucket", inner="two_heap", n_buckets=8)
    for x, label in (("n", "count"), ("total", "sum")):
        values = tuple(dict.fromkeys(("n", x)))
        over_time(f"syn{ll}_{label}_stepmerge", "syn", values, sql=delta_sql(q, values=values), view_args=a, method="step_merge", n_buckets=8)
# Other methods inside buckets.
for m, label in (("aggregation_tree", "aggtree"), ("k_ordered_tree", "ktree"), ("point_tree", "pointtree"), ("balanced_tree", "balanced"), ("dense", "dense")):
    kw = {"view_args": {"ll": 10}, "method": "bucket", "inner": m, "n_buckets": 32}
    over_time(f"syn10_count_bucket_{label}", "syn", ("n", "total"), sql=delta_sql(syn_sql(10), values=("n", "total")), **kw)
    if m != "balanced_tree":
        over_time(f"syn10_max_bucket_{label}", "syn", ("hi",), sql=dyadic_sql(syn_sql(10), ("hi",)), **kw)
over_time("hold_by_flag_stepmerge", "line_hold", ALL, ("l_returnflag",), sql=brute_sql(H, ("l_returnflag",), ALL), method="step_merge")
over_time("hold_count_stepmerge_uncoalesced", "line_hold", ("n", "total"), sql=delta_sql(H, values=("n", "total"), coalesce=False), method="step_merge", coalesce=False)
for ll in (0, 50, 70, 100):
    over_time(f"syn{ll}_max_paint", "syn", ("hi",), sql=dyadic_sql(syn_sql(ll), ("hi",)), view_args={"ll": ll}, method="step_merge", inner="paint", n_buckets=8)
over_time("syn10_max_uncoalesced", "syn", ("hi",), sql=dyadic_sql(syn_sql(10), ("hi",), coalesce=False), view_args={"ll": 10}, coalesce=False, n_buckets=8)
over_time("hold_max_dyadic", "line_hold", ("n", "total", "mean", "hi", "lo"), sql=brute_sql(H, values=ALL), method="dyadic")
over_time("hold_by_flag_dyadic", "line_hold", ("n", "hi"), ("l_returnflag",), sql=brute_sql(H, ("l_returnflag",), ("n", "hi")), method="dyadic")
over_time("syn10_max_dyadic", "syn", ("hi",), sql=dyadic_sql(syn_sql(10), ("hi",)), view_args={"ll": 10}, method="dyadic", domain=(0, 1_000_000))
over_time("sorted10_count_tally", "syn_sorted", ("n",), sql=delta_sql(syn_sql(10)), view_args={"ll": 10}, method="tally")
over_time("sorted10_max_stepmerge", "syn_sorted", ("hi",), sql=dyadic_sql(syn_sql(10), ("hi",)), view_args={"ll": 10}, method="step_merge", inner="step_merge", n_buckets=8)
for ll in (0, 50, 70, 100):
    over_time(f"syn{ll}_max_stepmerge", "syn", ("hi",), sql=dyadic_sql(syn_sql(ll), ("hi",)), view_args={"ll": ll}, method="step_merge", inner="step_merge", n_buckets=8)
over_time("sorted10_max_paint", "syn_sorted", ("hi",), sql=dyadic_sql(syn_sql(10), ("hi",)), view_args={"ll": 10}, n_buckets=8)
over_time("syn30_spill_count", "syn", ("n",), sql=delta_sql(syn_sql(30, False)), view_args={"ll": 30, "clamp": False})
for p in ("fixed", "adaptive"):
    over_time(f"gauss30_count_{p}", "syn_gauss", ("n",), sql=delta_sql(gauss_sql(30)), view_args={"ll": 30}, method="parallel", processors=4, n_buckets=4, partitioning=p)
    over_time(f"gauss30_max_{p}", "syn_gauss", ("hi",), sql=dyadic_sql(gauss_sql(30), ("hi",)), view_args={"ll": 30}, method="bucket", inner="paint", n_buckets=8, partitioning=p)

from chronoagg import registry_more, registry_streams  # noqa: E402, F401
