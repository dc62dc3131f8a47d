"""Dyadic form: rows as canonical nodes of a static segment tree, wholly in DataFrame operations.

At level l a row ends in node lo when lo is odd and in node hi - 1 when hi is odd, where [lo, hi) are
the whole nodes of size 2**l inside it; the nodes of all levels tile the row. Nodes aggregate by any
associative operator (so maximum and minimum too), and each elementary stretch reads the one node of every
level above it. No iteration, no Python; everything spills.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.operators.model import joined
from chronoagg.operators.sweep import constant_intervals


def nodes(rows: DataFrame, levels: int, origin: int, keep) -> DataFrame:
    """(keep, _l, _k): canonical nodes of rows shifted to start at 0."""
    s, e = F.col("_s") - origin, F.col("_e") - origin

    def at(level):
        size = F.call_function("shiftleft", F.lit(1).cast("long"), level)
        lo = F.call_function("shiftright", s + size - 1, level)
        hi = F.call_function("shiftright", e, level)
        first = F.when((lo < hi) & (lo % 2 == 1), F.struct(level.alias("_l"), lo.alias("_k")))
        last = F.when((lo < hi) & (hi % 2 == 1), F.struct(level.alias("_l"), (hi - 1).alias("_k")))
        return F.array(first, last)

    every = F.flatten(F.transform(F.sequence(F.lit(0), F.lit(levels)), at))
    # lo odd and hi odd can name one node twice; it is the same row, so it counts once.
    return rows.select(*keep, F.inline(F.array_distinct(F.filter(every, lambda x: x.isNotNull()))))


def dyadic_aggregate(rows: DataFrame, by, values: dict, extent: tuple[int, int], cuts=()) -> DataFrame:
    """(by, begin, end, n, <values>): values maps an output name to (column, "max"|"min"|"sum")."""
    lo, hi = extent
    levels = max(1, (hi - lo)).bit_length()
    by = list(by)
    fs = {"max": F.max, "min": F.min, "sum": F.sum}
    per_node = nodes(rows, levels, lo, [*by, *{c for c, _ in values.values()}])
    per_node = per_node.withColumn("_x", F.shiftleft(F.col("_l").cast("long"), 56).bitwiseOR(F.col("_k"))).groupBy(*by, "_x").agg(F.count("*").alias("n"), *(fs[k](c).alias(o) for o, (c, k) in values.items()))
    grid = constant_intervals(rows, by, cuts)
    up = F.transform(F.sequence(F.lit(0), F.lit(levels)), lambda level: F.shiftleft(level.cast("long"), 56).bitwiseOR(F.call_function("shiftright", F.col("begin") - lo, level)))
    asked = grid.select(*by, "begin", "end", F.explode(up).alias("_x"))
    met = joined(asked, per_node, [*by, "_x"])
    return met.groupBy(*by, "begin", "end").agg(F.sum("n").alias("n"), *(fs[k](o).alias(o) for o, (_, k) in values.items()))
