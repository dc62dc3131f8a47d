"""Operator 2: mix sources to target weights by repeating documents.

1. Words per source are summed (partial sums first, so a source with most of the rows is no hot task).
2. Targets: sources in code-point order, null last, weigh 5, 2, 1, 5, 2, 1, ...; together they get
   `share` of all words; a source gets at most `most` times its own words, and what it cannot take is
   shared again by weight among the others. Since the final targets are min(cap, weight * level) for
   one level, the capped sources are those of smallest cap / weight: one sort of the table of sources
   finds them, without rounds.
3. A source's rate is target / words. Each document is taken floor(rate) times and once more with
   probability rate - floor(rate), decided by a hash of its id, text and a seed: reruns agree, and a
   document's copies do not depend on how rows are dealt out.

The table of sources (one row each) is joined by broadcast only while it has at most MOST_SOURCES rows.

Cases: null and empty texts have size 0 and are taken 0 words; a source without words
has target 0; equal rows get equal decisions; an empty table gives no rows; other columns pass through `mix`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.llm.common import WORD, stored, unwrapped, wrapped

MOST_SOURCES = 100_000
WEIGHTS = (5, 2, 1)


def source_targets(sizes: DataFrame, weights=WEIGHTS, share: float = 1.5, most: int = 2) -> DataFrame:
    """Per source: source, source_size, target. sizes: (source, source_size), one row a source."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*(F.lit(x) for x in weights)), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    rows = sizes.withColumn("_w", w.cast("long")).withColumn("_cap", F.col("source_size") * most)
    # Sources in the order in which a rising level fills them up.
    by_fill = Window.orderBy(F.col("_cap") / F.col("_w"), F.col("source").asc_nulls_last())
    below = by_fill.rowsBetween(Window.unboundedPreceding, -1)
    here_on = by_fill.rowsBetween(0, Window.unboundedFollowing)
    every = Window.partitionBy()
    rows = (
        rows.withColumn("_all", F.sum("source_size").over(every) * F.lit(share))
        .withColumn("_left", F.col("_all") - F.coalesce(F.sum("_cap").over(below), F.lit(0)))
        .withColumn("_open", F.sum("_w").over(here_on))
        .withColumn("_level", F.when(F.col("_w") * F.col("_left") <= F.col("_cap") * F.col("_open"), F.struct(F.col("_left").alias("l"), F.col("_open").alias("o"))))
        .withColumn("_level", F.first("_level", ignorenulls=True).over(by_fill.rowsBetween(Window.unboundedPreceding, 0)))
    )
    target = F.when(F.col("_level").isNull(), F.col("_cap").cast("double")).otherwise(F.col("_w") * F.col("_level.l") / F.col("_level.o"))
    return rows.select("source", "source_size", target.cast("double").alias("target"))


def size_of(text) -> F.col:
    """Words of a text; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def mixed(docs: DataFrame, seed: int = 0, weights=WEIGHTS, share: float = 1.5, most: int = 2) -> DataFrame:
    """All columns of docs and _size, _source_size, _target, _copies, which docs must not have (see `wrapped`)."""
    sizes = docs.groupBy("source").agg(F.sum(size_of(F.col("text"))).alias("source_size"))
    targets = source_targets(sizes, weights, share, most).select(F.col("source").alias("_of"), F.col("source_size").alias("_source_size"), F.col("target").alias("_target"))
    targets = stored(targets, "targets")
    if targets.count() <= MOST_SOURCES:
        targets = F.broadcast(targets)
    rows = docs.withColumn("_size", size_of(F.col("text"))).join(targets, F.col("source").eqNullSafe(F.col("_of")), "left").drop("_of")
    rate = F.when(F.col("_source_size") > 0, F.col("_target") / F.col("_source_size")).otherwise(F.lit(0.0))
    draw = F.conv(F.substring(F.md5(F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.lit(str(seed)), F.md5(F.coalesce(F.col("text"), F.lit(""))))), 1, 8), 16, 10).cast("long") / F.lit(2.0**32)
    copies = F.floor(rate) + F.when(draw < rate - F.floor(rate), 1).otherwise(0)
    return rows.withColumn("_copies", copies.cast("long"))


def mix_report(docs: DataFrame, **kw) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken, copies."""
    rows = mixed(docs.select("doc_id", "text", "source"), **kw)
    return rows.select("doc_id", F.col("_size").alias("size"), F.col("_source_size").alias("source_size"), F.col("_target").alias("target"), (F.col("_size") * F.col("_copies")).alias("taken"), F.col("_copies").alias("copies"))


def mix(docs: DataFrame, **kw) -> DataFrame:
    """The mix itself: each document as often as it is taken, with its own columns."""
    rows = mixed(wrapped(docs, "doc_id", "text", "source"), **kw).filter("_copies > 0")
    return unwrapped(rows.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies").cast("int")))), docs.columns)
