"""Connected components of a graph of links, by rounds of large and small stars.

Each round is a handful of aggregations and equi-joins; nothing is collected but whether all is stars now. A node with very many neighbours is pre-aggregated and its join
can be split by adaptive execution.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.llm.common import stored_small, swept


def _stars(e: DataFrame) -> bool:
    """Whether every u has one v and no v is a u, so that each v is its nodes' least."""
    ends = e.select(F.col("u").alias("x"), F.lit(1).alias("a"), F.lit(0).alias("b")).union(e.select("v", F.lit(0), F.lit(1)))
    each = ends.groupBy("x").agg(F.sum("a").alias("a"), F.max("b").alias("b"))
    return each.filter("a > 1 or (a > 0 and b > 0)").isEmpty()


def components(links: DataFrame, name: str = "components") -> DataFrame:
    """links (a, b) -> (node, component): every node that has a link, and the least node it can reach."""
    e = stored_small(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct(), name)
    while not _stars(e):
        both = e.select("u", "v").union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = stored_small(small.union(least.select("u", F.col("m").alias("v"))).distinct(), name)
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
