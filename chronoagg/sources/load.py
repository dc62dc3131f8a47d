"""Tables, other formats, and the interval views over the given tables.

Each view yields BIGINT ticks `s`, `e` (days, seconds, microseconds or instants), a BIGINT value `v` and
its group columns. VIEW_SQL holds the same views for the comparison in SQL.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

T_MAX = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str, cols=None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """CSV, JSON, ORC, Parquet or text with a given schema; nothing is inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def day(c) -> F.col:
    return F.datediff(F.col(c) if isinstance(c, str) else c, F.lit("1970-01-01").cast("date")).cast("long")


def micros(c: str) -> F.col:
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), F.col(c))


def cents(c: str) -> F.col:
    return F.round(F.col(c) * 100).cast("long")


def order_to_ship_raw(spark, d) -> DataFrame:
    o = table(spark, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"])
    li = table(spark, d, "lineitem", ["l_orderkey", "l_shipdate", "l_extendedprice", "l_returnflag", "l_suppkey"])
    j = o.join(li, F.col("o_orderkey") == F.col("l_orderkey"))
    return j.select(day("o_orderdate").alias("s"), day("l_shipdate").alias("e"), cents("l_extendedprice").alias("v"), "o_custkey", "o_orderpriority", "l_returnflag", "l_suppkey")


def order_to_ship(spark, d) -> DataFrame:
    return order_to_ship_raw(spark, d).filter("s < e")


def line_hold(spark, d) -> DataFrame:
    li = table(spark, d, "lineitem", ["l_shipdate", "l_quantity", "l_extendedprice", "l_returnflag", "l_linestatus", "l_orderkey", "l_partkey"])
    s = day("l_shipdate")
    return li.select(s.alias("s"), (s + F.col("l_quantity").cast("long")).alias("e"), cents("l_extendedprice").alias("v"), "l_returnflag", "l_linestatus", "l_orderkey", "l_partkey")


def customer_state(spark, d) -> DataFrame:
    o = table(spark, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_totalprice"])
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return o.select(day("o_orderdate").alias("s"), day(F.lead("o_orderdate").over(w)).alias("e"), cents("o_totalprice").alias("v"), "o_custkey")


def event_state(spark, d) -> DataFrame:
    ev = table(spark, d, "events", ["event_id", "user_id", "ts", "event_type", "props", "value"])
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    t = micros("ts")
    return ev.withColumn("_t", t).select(F.col("_t").alias("s"), F.lead("_t").over(w).alias("e"), F.from_json("props", "k INT")["k"].cast("long").alias("v"), "user_id", "event_type")


def event_hold(spark, d) -> DataFrame:
    ev = table(spark, d, "events", ["event_id", "user_id", "ts", "event_type", "props", "value"])
    t = micros("ts")
    return ev.select(t.alias("s"), (t + F.round(F.col("value") * 60).cast("long") * 1_000_000).alias("e"), F.from_json("props", "k INT")["k"].cast("long").alias("v"), "event_id", "user_id", "event_type")


def _key(spark, d, extra: int = 0):
    cols = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice"]
    li = table(spark, d, "lineitem", cols)
    k = F.col("l_orderkey") * 15485863 + F.col("l_partkey") * 104729 + F.col("l_suppkey") * 1299709 + F.col("l_linenumber").cast("long") * 7919
    if extra > 1:
        li = li.crossJoin(F.broadcast(spark.range(extra).withColumnRenamed("id", "_r")))
        k = k + F.col("_r")
    return li.select(k.cast("long").alias("k"), cents("l_extendedprice").alias("v"))


LIFE = "if(long, 200000 + k % 999983 * 16807 % 999983 % 600001, 1 + k % 99991 * 69621 % 99991 % 1000)"


def syn(spark, d, ll: int = 10, clamp: bool = True, times: int = 1) -> DataFrame:
    """Uniform starts on a line of a million instants; ll percent of rows live long."""
    r = _key(spark, d, times).selectExpr("k % 1000003 * 48271 % 1000003 % 1000000 AS s", f"k % 1009 * 31 % 1009 % 100 < {ll} AS long", "k", "v")
    e = f"least(s + {LIFE}, {T_MAX})" if clamp else f"s + {LIFE}"
    return r.selectExpr("s", f"{e} AS e", "v", "long").filter("s < e")


def syn_sorted(spark, d, ll: int = 10) -> DataFrame:
    return syn(spark, d, ll).orderBy("s", "e", "v")


GAUSS = "(k % 1009 * 31 % 1009 + k % 2003 * 57 % 2003 * 1009 DIV 2003 + k % 4001 * 91 % 4001 * 1009 DIV 4001 + k % 8009 * 123 % 8009 * 1009 DIV 8009 + k % 16001 * 77 % 16001 * 1009 DIV 16001 + k % 32003 * 211 % 32003 * 1009 DIV 32003)"


def syn_gauss(spark, d, ll: int = 30, clamp: bool = False) -> DataFrame:
    """Bell-shaped starts: sums of six residue streams."""
    r = _key(spark, d).selectExpr(f"greatest(0, least(999999, 500000 + ({GAUSS} - 3027) * 165 + k % 165)) AS s", f"k % 997 * 57 % 997 % 100 < {ll} AS long", "k", "v")
    e = f"least(s + {LIFE}, {T_MAX})" if clamp else f"s + {LIFE}"
    return r.selectExpr("s", f"{e} AS e", "v", "long").filter("s < e")


def conv_span(spark, d) -> DataFrame:
    c = table(spark, d, "conversations", ["conv_id", "turn"])
    return c.groupBy("conv_id").agg(F.lit(0).cast("long").alias("s"), (F.max("turn") + 1).cast("long").alias("e"), F.count("*").alias("v"))


def doc_span(spark, d) -> DataFrame:
    return table(spark, d, "documents", ["doc_id", "lang", "source", "n_chars"]).select(F.lit(0).cast("long").alias("s"), F.col("n_chars").alias("e"), F.col("n_chars").alias("v"), "doc_id", "lang", "source")


def order_span(spark, d) -> DataFrame:
    li = table(spark, d, "lineitem", ["l_orderkey", "l_shipdate", "l_extendedprice"])
    return li.groupBy("l_orderkey").agg(day(F.min("l_shipdate")).alias("s"), day(F.max("l_shipdate")).alias("e"), F.sum(cents("l_extendedprice")).alias("v"))


def doc_label_span(spark, d) -> DataFrame:
    return doc_span(spark, d).join(table(spark, d, "labels"), "doc_id").select("s", "e", "v", "quality", "toxic")


def page_span(spark, d) -> DataFrame:
    p = table(spark, d, "pages", ["page_id", "html"])
    return p.select(F.lit(0).cast("long").alias("s"), F.length("html").cast("long").alias("e"), F.col("page_id").alias("v"))


VIEWS = {f.__name__: f for f in (order_to_ship, order_to_ship_raw, line_hold, customer_state, event_state, event_hold, syn, syn_sorted, syn_gauss, conv_span, doc_span, order_span, doc_label_span, page_span)}


def view(spark: SparkSession, sf_dir: str, name: str, **kw) -> DataFrame:
    return VIEWS[name](spark, sf_dir, **kw)


_DAY = "datediff('day', DATE '1970-01-01', CAST({} AS DATE))"
_KEY = "l_orderkey * 15485863 + l_partkey * 104729 + l_suppkey * 1299709 + l_linenumber::BIGINT * 7919"
_LIFE = LIFE.replace("if(long,", "CASE WHEN long THEN").replace(" % 600001,", " % 600001 ELSE").replace("% 1000)", "% 1000 END")


def syn_sql(ll: int, clamp: bool = True) -> str:
    e = f"least(s + {_LIFE}, {T_MAX})" if clamp else f"s + {_LIFE}"
    return f"SELECT s, {e} AS e, v, long FROM (SELECT k % 1000003 * 48271 % 1000003 % 1000000 AS s, k % 1009 * 31 % 1009 % 100 < {ll} AS long, k, v FROM (SELECT {_KEY} AS k, CAST(round(l_extendedprice * 100) AS BIGINT) AS v FROM lineitem)) WHERE s < {e}"


def gauss_sql(ll: int = 30, clamp: bool = False) -> str:
    g = GAUSS.replace("DIV", "//")
    e = f"least(s + {_LIFE}, {T_MAX})" if clamp else f"s + {_LIFE}"
    return f"SELECT s, {e} AS e, v, long FROM (SELECT greatest(0, least(999999, 500000 + ({g} - 3027) * 165 + k % 165)) AS s, k % 997 * 57 % 997 % 100 < {ll} AS long, k, v FROM (SELECT {_KEY} AS k, CAST(round(l_extendedprice * 100) AS BIGINT) AS v FROM lineitem)) WHERE s < {e}"


VIEW_SQL = {
    "order_to_ship_raw": f"SELECT {_DAY.format('o_orderdate')} AS s, {_DAY.format('l_shipdate')} AS e, CAST(round(l_extendedprice * 100) AS BIGINT) AS v, o_custkey, o_orderpriority, l_returnflag, l_suppkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "line_hold": f"SELECT {_DAY.format('l_shipdate')} AS s, {_DAY.format('l_shipdate')} + CAST(l_quantity AS BIGINT) AS e, CAST(round(l_extendedprice * 100) AS BIGINT) AS v, l_returnflag, l_linestatus, l_orderkey, l_partkey FROM lineitem",
    "customer_state": f"SELECT {_DAY.format('o_orderdate')} AS s, {_DAY.format('lead(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)')} AS e, CAST(round(o_totalprice * 100) AS BIGINT) AS v, o_custkey FROM orders",
    "event_state": "SELECT epoch_us(ts) AS s, lead(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS e, CAST(props::JSON ->> 'k' AS BIGINT) AS v, user_id, event_type FROM events",
    "event_hold": "SELECT epoch_us(ts) AS s, epoch_us(ts) + CAST(round(value * 60) AS BIGINT) * 1000000 AS e, CAST(props::JSON ->> 'k' AS BIGINT) AS v, event_id, user_id, event_type FROM events",
    "conv_span": "SELECT conv_id, CAST(0 AS BIGINT) AS s, CAST(max(turn) + 1 AS BIGINT) AS e, count(*) AS v FROM conversations GROUP BY conv_id",
    "doc_span": "SELECT CAST(0 AS BIGINT) AS s, n_chars AS e, n_chars AS v, doc_id, lang, source FROM documents",
    "order_span": f"SELECT l_orderkey, min({_DAY.format('l_shipdate')}) AS s, max({_DAY.format('l_shipdate')}) AS e, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS v FROM lineitem GROUP BY l_orderkey",
    "page_span": "SELECT CAST(0 AS BIGINT) AS s, CAST(length(html) AS BIGINT) AS e, page_id AS v FROM pages",
}
VIEW_SQL["order_to_ship"] = f"SELECT * FROM ({VIEW_SQL['order_to_ship_raw']}) WHERE s < e"
VIEW_SQL["doc_label_span"] = f"SELECT s, e, v, quality, toxic FROM ({VIEW_SQL['doc_span']}) JOIN labels USING (doc_id)"
