"""What SQL users get: a table function, an aggregate, a scalar function. `register` puts them in a session."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.udtf import AnalyzeResult
from pyspark.sql.types import LongType, StructType

from chronoagg.operators.stepfn import painted


class TemporalAgg:
    """temporal_agg(TABLE(rows) PARTITION BY ... ORDER BY begin): rows of BIGINT (begin, end, value) to
    (begin, end, n, total, hi), a partition at a time (rows without a value count in n only; other columns, those of PARTITION BY, come first); rows come in order of begin, pending ends are kept in a heap."""

    @staticmethod
    def analyze(rows):
        names = [f.name for f in rows.dataType.fields]
        if not {"s", "e", "v"} <= set(names):
            raise ValueError("temporal_agg takes a table with columns s, e and v")
        out = StructType([f for f in rows.dataType.fields if f.name not in ("s", "e", "v")])
        for n in ("begin", "end", "n", "total", "hi"):
            out = out.add(n, LongType())
        return AnalyzeResult(out)

    def __init__(self):
        self.rows, self.group = [], ()

    def eval(self, row):
        if not self.rows:
            self.group = tuple(x for c, x in row.asDict().items() if c not in ("s", "e", "v"))
        if row["s"] is not None and row["e"] is not None and row["s"] < row["e"]:
            self.rows.append((row["s"], row["e"], row["v"]))

    def terminate(self):
        if not self.rows:
            return
        s, e = (np.array([r[k] for r in self.rows], np.int64) for k in (0, 1))
        known = np.array([r[2] is not None for r in self.rows])
        v = np.array([r[2] or 0 for r in self.rows], np.int64)
        grid = np.unique(np.concatenate((s, e)))
        n, total, valued = (np.zeros(len(grid), np.int64) for _ in range(3))
        a, b = np.searchsorted(grid, s), np.searchsorted(grid, e)
        for acc, x in ((n, np.ones(len(s), np.int64)), (total, v), (valued, known.astype(np.int64))):
            np.add.at(acc, a, x)
            np.add.at(acc, b, -x)
        n, total, valued = np.cumsum(n), np.cumsum(total), np.cumsum(valued)
        hi = painted(s[known], e[known], v[known], fuse=False)
        most = hi.on(grid)[0] if hi is not None else total
        for i in range(len(grid) - 1):
            if n[i] > 0:
                yield *self.group, int(grid[i]), int(grid[i + 1]), int(n[i]), *((int(total[i]), int(most[i])) if valued[i] else (None, None))


def step_max():
    """Grouped aggregate: the maximum over time of (s, e, v) as array<struct<begin,end,val>>; for groups that fit a task."""

    @F.pandas_udf("array<struct<begin:bigint,end:bigint,val:bigint>>")
    def agg(s: pd.Series, e: pd.Series, v: pd.Series) -> list:
        ok = (s < e) & v.notna()
        f = painted(s[ok].to_numpy(np.int64), e[ok].to_numpy(np.int64), v[ok].to_numpy(np.int64))
        return [] if f is None else [{"begin": int(b), "end": int(x), "val": int(y)} for b, x, y in zip(*f.rows())]

    return agg


def locate_bucket(cuts):
    """Scalar function: number of cuts at or before a tick, for more cuts than an expression should hold."""
    edges = np.array(sorted(cuts), np.int64)

    @F.pandas_udf("int")
    def at(tick: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, tick.to_numpy(np.int64), "right").astype(np.int32))

    return at


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """temporal_agg (table function), step_max (aggregate); with sf_dir also the interval views."""
    spark.udtf.register("temporal_agg", F.udtf(TemporalAgg))
    spark.udf.register("step_max", step_max())
    if sf_dir:
        from chronoagg.sources.load import VIEWS

        for name in ("order_to_ship", "line_hold", "event_hold", "conv_span"):
            VIEWS[name](spark, sf_dir).createOrReplaceTempView(name)
