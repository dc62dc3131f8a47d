"""Queries of streams and of the SQL surface."""

from __future__ import annotations

from pyspark.sql import functions as F

from chronoagg.functions import udx
from chronoagg.operators import bounds, buckets, sweep
from chronoagg.operators.model import count, normalise
from chronoagg.registry import C, CV, EH, H, brute_sql, delta_sql, query
from chronoagg.sources import sinks
from chronoagg.sources.load import syn_sql, table, view
from chronoagg.streaming import streams

_MARK = "(SELECT (max(epoch_us(ts)) // 1000 - 3600000) * 1000 FROM events)"
_H6 = 6 * 3_600_000_000


@query("stream_tumbling", f"SELECT epoch_us(ts) // {_H6} * {_H6} AS \"begin\", epoch_us(ts) // {_H6} * {_H6} + {_H6} AS \"end\", event_type, count(*) AS n FROM events GROUP BY 1, 2, 3 HAVING epoch_us(min(ts)) // {_H6} * {_H6} + {_H6} <= {_MARK}")
def _(spark, d):
    return streams.replayed(streams.tumbling(streams.read_events(spark, d), "6 hours"), "tumbling")


@query("stream_tumbling_update", f"SELECT epoch_us(ts) // {_H6} * {_H6} AS \"begin\", epoch_us(ts) // {_H6} * {_H6} + {_H6} AS \"end\", event_type, count(*) AS n FROM events GROUP BY 1, 2, 3")
def _(spark, d):
    return streams.upserted(streams.tumbling(streams.read_events(spark, d), "6 hours"), ["begin", "end", "event_type"], "tumbling-update")


@query("stream_sliding", f"SELECT w * 3600000000 AS \"begin\", w * 3600000000 + {_H6} AS \"end\", count(*) AS n FROM (SELECT unnest(range(epoch_us(ts) // 3600000000 - 5, epoch_us(ts) // 3600000000 + 1)) AS w FROM events) WHERE w * 3600000000 + {_H6} <= {_MARK} GROUP BY w")
def _(spark, d):
    return streams.replayed(streams.sliding(streams.read_events(spark, d), "6 hours", "1 hour"), "sliding")


@query("stream_sessions", f"""WITH x AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < {_H6} THEN 0 ELSE 1 END AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), i AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS g FROM x)
    SELECT user_id, min(t) AS "begin", max(t) + {_H6} AS "end", count(*) AS n FROM i GROUP BY user_id, g HAVING max(t) + {_H6} <= {_MARK}""")
def _(spark, d):
    return streams.replayed(streams.sessions(streams.read_events(spark, d), "6 hours"), "sessions")


@query("stream_deduplicated", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")
def _(spark, d):
    e = streams.read_events(spark, d)
    got = streams.replayed(streams.deduplicated(e.union(e)).select("event_id", "event_type"), "deduplicated")
    return got.groupBy("event_type").agg(F.count("*").alias("n"))


@query("stream_live_states", f"SELECT * FROM (SELECT user_id, lag(epoch_us(ts)) OVER w AS \"begin\", epoch_us(ts) AS \"end\", lag(event_type) OVER w AS event_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)) WHERE \"begin\" IS NOT NULL AND \"end\" <= {_MARK}")
def _(spark, d):
    return streams.replayed(streams.live_states(streams.read_events(spark, d)), "states")


@query("stream_constant_intervals", f"SELECT * FROM ({delta_sql(EH, ('event_type',), coalesce=False)}) WHERE \"end\" <= {_MARK}")
def _(spark, d):
    return streams.replayed(streams.incremental(streams.read_events(spark, d)), "incremental")


@query("stream_interval_join", "SELECT a.user_id, a.event_id AS view_id, b.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def _(spark, d):
    return streams.replayed(streams.interval_join(streams.read_events(spark, d)), "joined")


@query("udtf_temporal_agg", brute_sql(H, ("l_returnflag",), ("n", "total", "hi"), coalesce=False))
def _(spark, d):
    udx.register(spark)
    view(spark, d, "line_hold").select("l_returnflag", "s", "e", "v").createOrReplaceTempView("_hold_rows")
    return spark.sql("SELECT t.* FROM temporal_agg(TABLE(_hold_rows) PARTITION BY l_returnflag) t")


@query("udaf_step_max", brute_sql(H, ("l_returnflag",), ("hi",)))
def _(spark, d):
    got = view(spark, d, "line_hold").groupBy("l_returnflag").agg(udx.step_max()("s", "e", "v").alias("f"))
    return got.select("l_returnflag", F.inline("f").alias("begin", "end", "hi"))


@query("udf_locate_bucket", f"SELECT CAST(s // 15625 AS INTEGER) AS bucket, count(*) AS n FROM ({syn_sql(10)}) GROUP BY 1")
def _(spark, d):
    at = udx.locate_bucket(bounds.fixed(0, 1_000_000, 64))
    return view(spark, d, "syn", ll=10).groupBy(at("s").alias("bucket")).agg(F.count("*").alias("n"))


@query("bucket_sink_round_trip", f"SELECT CAST(b AS BIGINT) AS bucket, count(*) AS pieces FROM (SELECT s // 125000 AS b FROM ({syn_sql(10)}) UNION ALL SELECT (e - 1) // 125000 FROM ({syn_sql(10)}) WHERE (e - 1) // 125000 > s // 125000) WHERE b BETWEEN 2 AND 4 GROUP BY b")
def _(spark, d):
    rows, _ = normalise(view(spark, d, "syn", ll=10), "s", "e", [count(name="n")])
    p = buckets.bucketize(rows, buckets.Edges(bounds.fixed(0, 1_000_000, 8), 0, 1_000_000))[0]
    path = streams.scratch(spark, "pieces")
    sinks.write_buckets(p, path)
    return spark.read.parquet(path).filter("_b between 2 and 4").groupBy(F.col("_b").cast("long").alias("bucket")).agg(F.count("*").alias("pieces"))


@query("placement_does_not_matter", f"SELECT CAST(b AS BIGINT) AS bucket, count(*) AS n FROM (SELECT unnest(range(s // 125000 + 1, (e - 1) // 125000)) AS b FROM ({syn_sql(30)}) WHERE s // 125000 + 1 < (e - 1) // 125000) GROUP BY b")
def _(spark, d):
    rows, spec = normalise(view(spark, d, "syn", ll=30), "s", "e", [count(name="n")])
    cut = buckets.Edges(bounds.fixed(0, 1_000_000, 8), 0, 1_000_000)
    metas = [buckets.build_meta(buckets.bucketize(r, cut)[1], spec, False).select(F.col("_b").cast("long").alias("bucket"), F.col("_n").alias("n")) for r in (bounds.place(rows, "round_robin", 4), bounds.place(rows, "range", 4))]
    return metas[0].join(metas[1], ["bucket", "n"])


@query("plain_hash_is_wrong", f"SELECT count(*) > 0 AS differs FROM (SELECT 1 FROM ({H}) WHERE (s % 4) <> ((e - 1) % 4))")
def _(spark, d):
    """Hash partitioning by begin, as equi-joins do, loses rows that are alive in other partitions."""
    rows, spec = normalise(view(spark, d, "line_hold"), "s", "e", [count(name="n")])
    whole = sweep.finished(sweep.swept(sweep.tally(sweep.to_deltas(rows, spec), spec), spec), spec).groupBy().agg(F.max("n").alias("m"))
    part = rows.withColumn("_p", F.pmod("_s", F.lit(4)))
    t = sweep.tally(sweep.to_deltas(part, spec), spec, ["_p", "tick"])
    from chronoagg.operators.model import Spec

    hashed = Spec(("_p",), spec.aggs, spec.values)
    got = sweep.finished(sweep.swept(t, hashed), hashed).groupBy().agg(F.max("n").alias("k"))
    return whole.crossJoin(got).select((F.col("m") != F.col("k")).alias("differs"))


@query("customers_with_gaps", f"SELECT o_custkey, count(*) AS n FROM ({C}) WHERE s < e GROUP BY o_custkey")
def _(spark, d):
    return view(spark, d, "customer_state").filter("s < e").groupBy("o_custkey").agg(F.count("*").alias("n"))


@query("conversation_turns_alive", f"SELECT CAST(t AS BIGINT) AS turn, count(*) AS n FROM (SELECT unnest(range(s, e)) AS t FROM ({CV})) GROUP BY t")
def _(spark, d):
    return table(spark, d, "conversations", ["conv_id", "turn"]).groupBy("conv_id").agg(F.max("turn").alias("m")).select(F.explode(F.sequence(F.lit(0).cast("long"), "m")).alias("turn")).groupBy("turn").agg(F.count("*").alias("n"))
