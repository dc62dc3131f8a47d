"""Bounded samples of labelled rows, and a small logistic fit, for the classifiers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.llm.common import crc_bucket, stored


def labelled(labels: DataFrame, label: str, learn) -> DataFrame:
    """(id, y) of the labelled rows that `learn` lets in. Rows without an id or a label are not learnt from."""
    return labels.select(F.col("doc_id").alias("id"), F.col(label).cast("int").alias("y")).filter(F.col("id").isNotNull() & F.col("y").isin(0, 1)).filter(learn)


def picked_rows(pool: DataFrame, per_class: int) -> DataFrame:
    """(id, y, part) of at most `per_class` rows of each class.

    Rows are taken in the order of a hash of their id; part (0 to 3) is a second hash, for holding rows
    out of a fit.
    """
    picked = None
    for y in (0, 1):
        part = pool.filter(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(per_class)
        picked = part if picked is None else picked.union(part)
    return stored(picked.select("id", "y", F.pmod(F.xxhash64("id", F.lit("part")), F.lit(4)).alias("part")), "sample")


def texts_of(docs: DataFrame, picked: DataFrame) -> DataFrame:
    """(y, part, text) of picked rows. Their ids are the side that is broadcast, so no text is shuffled."""
    return docs.select("doc_id", "text").join(F.broadcast(picked), F.col("doc_id") == F.col("id")).select("y", "part", F.coalesce("text", F.lit("")).alias("text"))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, learn, per_class: int) -> DataFrame:
    """(y, part, text) of at most `per_class` labelled rows of each class that `learn` lets in."""
    return texts_of(docs, picked_rows(labelled(labels, label, learn), per_class))


def fold(mod: int, held: int):
    """(condition on `id` for rows to learn from, condition on `doc_id` for rows held out)."""
    return crc_bucket("id", mod) != held, F.coalesce(crc_bucket("doc_id", mod) == held, F.lit(True))


def logistic_fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 50) -> np.ndarray:
    """Weights (bias last) by Newton steps, both classes weighing alike."""
    x = np.column_stack([x, np.ones(len(x))])
    n1 = max(1, int(y.sum()))
    weight = np.where(y == 1, len(y) / (2.0 * n1), len(y) / (2.0 * max(1, len(y) - n1)))
    w = np.zeros(x.shape[1])
    keep = ridge * np.eye(x.shape[1])
    keep[-1, -1] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (weight * (y - p)) - keep @ w
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + keep
        step = np.linalg.solve(h, g)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w
