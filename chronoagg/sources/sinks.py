"""Where results and pieces go."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_buckets(pieces: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Pieces as Parquet in one folder a bucket: later reads of a period open only its buckets."""
    pieces.repartition("_b").write.mode(mode).partitionBy("_b").parquet(path)


def save_bucketed(df: DataFrame, name: str, n: int, by, sort=("_s",)) -> None:
    """A table hashed into n files by its group columns, so that later joins and windows on them need no shuffle."""
    df.write.mode("overwrite").bucketBy(n, *by).sortBy(*sort).saveAsTable(name)


def write_result(df: DataFrame, path: str, fmt: str = "parquet", partition_by=(), mode: str = "errorifexists") -> None:
    """A result as it lies: no gathering and no global sort."""
    w = df.write.format(fmt).mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)
