"""Cutting the line of time: equal lengths, or equal masses of endpoints."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def extent(rows: DataFrame) -> tuple[int, int] | None:
    """(least begin, greatest end); None of an empty frame. One pass over two columns."""
    r = rows.agg(F.min("_s"), F.max("_e")).first()
    return None if r[0] is None else (r[0], r[1])


def fixed(lo: int, hi: int, n: int) -> list[int]:
    """Inner cuts of n ranges of equal length over [lo, hi)."""
    width = -(-(hi - lo) // n) if hi > lo else 1
    return [lo + width * i for i in range(1, n) if lo + width * i < hi]


def adaptive(rows: DataFrame, n: int, n_hist: int | None = None) -> list[int]:
    """Inner cuts of up to n ranges of about equal numbers of endpoints.

    An equi-depth histogram of n_hist cells comes from one sketch pass; range i is cells
    i*n_hist/n to (i+1)*n_hist/n. Equal cuts fall together, so there may be fewer ranges: one instant
    cannot be cut.
    """
    n_hist = n_hist or 16 * n
    marks = [i * n_hist // n / n_hist for i in range(1, n)]
    if not marks:
        return []
    ends = rows.select(F.explode(F.array("_s", "_e")).alias("t"))
    got = ends.agg(F.percentile_approx("t", F.array(*(F.lit(m) for m in marks)), F.lit(max(10_000, 100 * n)))).first()[0]
    return sorted(set(got or []))


def measured(rows: DataFrame, n: int) -> tuple[int, int, list[int]] | None:
    """(least begin, greatest end, adaptive cuts) in one pass; None of an empty frame."""
    marks = [float(i) / n for i in range(1, n)]
    ends = rows.select(F.explode(F.array("_s", "_e")).alias("t"))
    aggs = [F.min("t"), F.max("t")] + ([F.percentile_approx("t", F.array(*(F.lit(m) for m in marks)), F.lit(max(10_000, 100 * n)))] if marks else [])
    r = ends.agg(*aggs).first()
    return None if r[0] is None else (r[0], r[1], sorted(set(r[2])) if marks else [])


def histogram(rows: DataFrame, n_hist: int) -> list[int]:
    """The n_hist + 1 boundary values of the equi-depth histogram."""
    marks = [i / n_hist for i in range(n_hist + 1)]
    ends = rows.select(F.explode(F.array("_s", "_e")).alias("t"))
    return ends.agg(F.percentile_approx("t", F.array(*(F.lit(float(m)) for m in marks)), F.lit(max(10_000, 100 * n_hist)))).first()[0] or []


def place(rows: DataFrame, how: str, n: int) -> DataFrame:
    """Initial placement of rows: "round_robin" (no time order at all) or "range" by begin (the best case)."""
    return rows.repartition(n) if how == "round_robin" else rows.repartitionByRange(n, "_s")
