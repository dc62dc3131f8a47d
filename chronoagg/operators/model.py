"""Interval rows and aggregates: what every method takes and returns.

A row is valid over the half-open stretch [begin, end). Methods work on ticks (BIGINT): integers as
they are, dates as days and timestamps as microseconds since 1970. `normalise` turns a user's frame into

    by columns..., _s, _e, _v0, _v1, ...

and `restored` turns ticks back into the type the user's columns had.

Rows without a begin, with begin >= end or (unless `open_end` says otherwise) without an end are
rejected; `rejects` counts them by reason. A NULL value counts for count(*) and for nothing else.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

INVERTIBLE = {"count", "sum", "avg"}


@dataclass(frozen=True)
class Agg:
    """One aggregate: kind is count, sum, avg, max or min; column None counts rows."""

    kind: str
    column: str | None = None
    name: str | None = None
    where: str | None = None

    @property
    def out(self) -> str:
        return self.name or (self.kind if self.column is None else f"{self.kind}_{self.column}")


def count(column=None, name=None, where=None) -> Agg:
    return Agg("count", column, name, where)


def sum_(column, name=None, where=None) -> Agg:
    return Agg("sum", column, name, where)


def avg(column, name=None, where=None) -> Agg:
    return Agg("avg", column, name, where)


def max_(column, name=None, where=None) -> Agg:
    return Agg("max", column, name, where)


def min_(column, name=None, where=None) -> Agg:
    return Agg("min", column, name, where)


@dataclass(frozen=True)
class Spec:
    """What a query asks for, with each aggregate tied to a value column of the normalised frame."""

    by: tuple[str, ...]
    aggs: tuple[Agg, ...]
    values: tuple[tuple[str | None, str | None], ...]  # (column, where), one for each _v<i>
    kind: str = "tick"  # tick, date, timestamp or timestamp_ntz
    raw: tuple[int, ...] = ()  # values as they are in the input (floating point), for maximum and minimum only

    def value_of(self, a: Agg) -> int:
        own = [i for i, x in enumerate(self.values) if x == (a.column, a.where)]
        return next((i for i in own if (i in self.raw) == (a.kind in ("max", "min"))), own[0])


def tick_of(col: Column, kind: T.DataType) -> tuple[Column, str]:
    if isinstance(kind, T.DateType):
        return F.datediff(col, F.lit("1970-01-01").cast("date")).cast("long"), "date"
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(col), "timestamp"
    if isinstance(kind, T.TimestampNTZType):
        epoch = F.lit("1970-01-01 00:00:00").cast("timestamp_ntz")
        return F.timestamp_diff("MICROSECOND", epoch, col), "timestamp_ntz"
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DecimalType)):
        return col.cast("long"), "tick"
    raise TypeError(f"no ticks for {kind.simpleString()}")


def from_tick(col: Column, kind: str) -> Column:
    if kind == "date":
        return F.date_add(F.lit("1970-01-01").cast("date"), col.cast("int"))
    if kind == "timestamp":
        return F.timestamp_micros(col)
    if kind == "timestamp_ntz":
        return F.timestamp_add("MICROSECOND", col, F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"))
    return col


def _exact(col: Column, kind: T.DataType) -> Column:
    """Running sums take values back, so they must be exact: doubles become decimals of six places."""
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return col.cast("decimal(30,6)")
    if isinstance(kind, T.DecimalType):
        return col
    return col.cast("long")


def normalise(df: DataFrame, start: str, end: str, aggs, by=(), *, closed=False, open_end=None, period=None) -> tuple[DataFrame, Spec]:
    """The normalised frame and its Spec.

    closed: end is the last instant a row is valid in (integers, dates). open_end: what a NULL end
    stands for (None: reject). period: (lo, hi) in ticks; rows are clipped to it and those outside
    dropped, before anything is shuffled.
    """
    by, aggs = tuple(by), tuple(aggs)
    kinds = {f.name: f.dataType for f in df.schema.fields}
    s, kind = tick_of(F.col(start), kinds[start])
    e, _ = tick_of(F.col(end), kinds[end])
    if open_end is not None:
        e = F.coalesce(e, F.lit(open_end).cast("long"))
    if closed:
        e = e + 1
    floating = {c for c, k in kinds.items() if isinstance(k, (T.FloatType, T.DoubleType))}
    found = list(dict.fromkeys((a.column, a.where, a.column in floating and a.kind in ("max", "min")) for a in aggs))
    values, raw = tuple((c, w) for c, w, _ in found), tuple(i for i, (*_, r) in enumerate(found) if r)
    for a in aggs:
        if a.column is not None and a.kind != "count" and not isinstance(kinds[a.column], T.NumericType):
            raise TypeError(f"no {a.kind} over {kinds[a.column].simpleString()}")
    cols = []
    for i, (c, where) in enumerate(values):
        if c is None:
            v = F.lit(1).cast("long")
        elif not isinstance(kinds[c], T.NumericType):
            v = F.when(F.col(c).isNotNull(), F.lit(1).cast("long"))  # counted only
        else:
            v = F.col(c) if i in raw else _exact(F.col(c), kinds[c])
        cols.append((F.when(F.expr(where), v) if where else v).alias(f"_v{i}"))
    rows = df.select(*by, s.alias("_s"), e.alias("_e"), *cols).filter("_s < _e")
    if period is not None:
        lo, hi = period
        rows = rows.filter((F.col("_s") < hi) & (F.col("_e") > lo)).withColumn("_s", F.greatest("_s", F.lit(lo).cast("long"))).withColumn("_e", F.least("_e", F.lit(hi).cast("long")))
    return rows, Spec(by, aggs, values, kind, raw)


def rejects(df: DataFrame, start: str, end: str) -> DataFrame:
    """(reason, n) of rows that cannot be valid at any instant."""
    s, e = F.col(start), F.col(end)
    why = F.when(s.isNull(), "null_start").when(e.isNull(), "null_end").when(s == e, "zero_length").when(s > e, "reversed")
    return df.select(why.alias("reason")).filter("reason is not null").groupBy("reason").agg(F.count("*").alias("n"))


def restored(df: DataFrame, spec: Spec, closed: bool = False) -> DataFrame:
    """Ticks begin and end in the type of the input; closed output names the last covered instant."""
    end = F.col("end") - 1 if closed else F.col("end")
    return df.withColumns({"begin": from_tick(F.col("begin"), spec.kind), "end": from_tick(end, spec.kind)})


def joined(left: DataFrame, right: DataFrame, keys, how: str = "inner") -> DataFrame:
    """Equi-join on keys in which NULL equals NULL; the right side's keys are dropped."""
    keys = list(keys)
    if not keys:
        return left.crossJoin(right)
    names = {k: f"_r_{k}" for k in keys}
    right = right.withColumnsRenamed(names)
    cond = None
    for k, r in names.items():
        c = left[k].eqNullSafe(right[r])
        cond = c if cond is None else cond & c
    return left.join(right, cond, how).drop(*names.values())
