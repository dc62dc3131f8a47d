"""Operator 7: a quality classifier by a factorisation machine.

Features of a text: its words, hashed to WORDS places with weight log(1 + count), scaled to length
one; and statistics of its structure (upper-case, digit and symbol shares, word and line lengths,
repetition, share of distinct words and so on) and its length, each cut in bins at quantiles of the
sample, one feature a bin. The score is the logistic of

    bias + sum(w_i x_i) + 1/2 * sum over factors of ((sum v_if x_i)**2 - sum (v_if x_i)**2)

in which the last term is the sum of all pairwise interactions, computed in time linear in the
features. It is fitted by adaptive gradient steps to at most `per_class` labelled texts of each class, whole.

Cases: null and empty texts have zero statistics and no words; without labels of both classes
every score is 0; repeated rows get equal scores; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.llm.samples import fold, labelled_sample

WORDS, BINS, FACTORS, EPOCHS, PER_CLASS, MEMO = 1 << 14, 10, 8, 6, 3000, 200_000

_KIND = np.zeros(256, np.int64)  # 0 letter or beyond ASCII, 1 upper case, 2 digit, 3 space, 4 line feed, 5 stop, 6 other symbol
for _c in range(128):
    _s = chr(_c)
    _KIND[_c] = 1 if _s.isupper() else 2 if _s.isdigit() else 4 if _s == "\n" else 3 if _s.isspace() else 5 if _s in ".,;:" else 0 if _s.isalpha() else 6
STATISTICS = 16


class Extractor:
    """(hashed words, their weights, statistics) of texts."""

    def __init__(self):
        self.memo: dict[str, int] = {}

    def __call__(self, text: str | None):
        words = text.split() if text else []
        if not words:
            return np.empty(0, np.int64), np.empty(0), np.zeros(STATISTICS)
        memo = self.memo
        if len(memo) > MEMO:
            memo.clear()
        for w in set(words):
            if w not in memo:
                memo[w] = zlib.crc32(w.lower().encode("utf-8", "surrogatepass")) & 0x7FFFFFFF
        codes = np.array([memo[w] for w in words])
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        own, counts = np.unique(codes, return_counts=True)
        place, back = np.unique(own % WORDS, return_inverse=True)
        x = np.log1p(np.bincount(back, counts))
        raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
        kinds = np.bincount(_KIND[raw], minlength=7)
        lines = [s for s in text.split("\n") if s]
        n, chars = len(words), max(1, len(raw))
        s = np.array([
            kinds[1] / max(1, kinds[0] + kinds[1]), kinds[2] / chars, kinds[5] / chars, kinds[6] / chars, kinds[4] / chars,
            np.bincount(raw, minlength=256)[33] / chars, sizes.mean(), sizes.std(), len(own) / n, len(own) / np.sqrt(n),
            (codes[1:] == codes[:-1]).mean() if n > 1 else 0.0, counts.max() / n, len(set(lines)) / max(1, len(lines)),
            n / max(1, len(lines)), np.log1p(n), (sizes == 1).mean(),
        ])
        return place, x / np.sqrt((x * x).sum()), s


@dataclass
class FactorisationMachine:
    cuts: np.ndarray  # STATISTICS x (BINS - 1)
    bias: float
    w: np.ndarray
    v: np.ndarray

    def features(self, place, x, s):
        bins = (s[:, None] >= self.cuts).sum(1)
        return np.concatenate([place, WORDS + np.arange(STATISTICS) * BINS + bins]), np.concatenate([x, np.full(STATISTICS, STATISTICS**-0.5)])

    def raw(self, i, x) -> float:
        a = self.v[i] * x[:, None]
        return float(self.bias + self.w[i] @ x + 0.5 * ((a.sum(0) ** 2) - (a * a).sum(0)).sum())

    def score(self, got) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.raw(*self.features(*got)), -30, 30))))

    @classmethod
    def fitted(cls, rows, seed: int = 1, rate: float = 0.1, ridge: float = 1e-4) -> FactorisationMachine:
        """rows: (y, place, x, statistics); both classes weigh alike."""
        rng = np.random.default_rng(seed)
        size = WORDS + STATISTICS * BINS
        cuts = np.quantile(np.array([r[3] for r in rows]), np.arange(1, BINS) / BINS, axis=0).T
        m = cls(cuts, 0.0, np.zeros(size), rng.normal(0, 0.05, (size, FACTORS)))
        share = np.mean([r[0] for r in rows])
        weight = (0.5 / (1 - share), 0.5 / share)
        data = [(r[0], *m.features(*r[1:])) for r in rows]
        gw, gv, gb = np.full(size, 1e-6), np.full((size, FACTORS), 1e-6), 1e-6
        for _ in range(EPOCHS):
            for k in rng.permutation(len(data)):
                y, i, x = data[k]
                a = m.v[i] * x[:, None]
                sums = a.sum(0)
                z = m.bias + m.w[i] @ x + 0.5 * ((sums**2) - (a * a).sum(0)).sum()
                g = weight[y] * (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y)
                dw = g * x + ridge * m.w[i]
                dv = g * x[:, None] * (sums - a) + ridge * m.v[i]
                gw[i] += dw * dw
                gv[i] += dv * dv
                gb += g * g
                m.w[i] -= rate * dw / np.sqrt(gw[i])
                m.v[i] -= rate * 0.5 * dv / np.sqrt(gv[i])
                m.bias -= rate * g / np.sqrt(gb)
        return m


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", learn=None, per_class: int = PER_CLASS) -> FactorisationMachine | None:
    sample = labelled_sample(docs, labels, label, fold(3, 1)[0] if learn is None else learn, per_class)

    def extract(batches):
        import pyarrow as pa

        of = Extractor()
        for batch in batches:
            got = [of(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([g[k].astype(kind).tobytes() for g in got], pa.binary()) for k, kind in enumerate(("<i4", "<f4", "<f8")))], ["y", "place", "x", "s"])

    # At most WORDS features a text, so what comes to the driver is bounded by the sample's size.
    got = sample.select("y", "text").mapInArrow(extract, "y int, place binary, x binary, s binary").toPandas()
    rows = sorted((y, bytes(p), bytes(x), bytes(s)) for y, p, x, s in got.itertuples(index=False))
    if not 0 < sum(r[0] for r in rows) < len(rows):
        return None
    return FactorisationMachine.fitted([(y, np.frombuffer(p, "<i4").astype(np.int64), np.frombuffer(x, "<f4").astype(float), np.frombuffer(s, "<f8")) for y, p, x, s in rows])


def scored(docs: DataFrame, model: FactorisationMachine | None, name: str = "_score") -> DataFrame:
    """All columns of docs, and `name`, which docs must not have."""
    from pyspark.sql import types as T

    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        import pyarrow as pa

        m, of = sent.value, Extractor()
        for batch in batches:
            text = batch.column(batch.schema.names.index("text"))
            score = [m.score(of(t.as_py())) if m else 0.0 for t in text]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score, pa.float64())], [*batch.schema.names, name])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def quality(docs: DataFrame, labels: DataFrame, **kw) -> DataFrame:
    """Per document: doc_id, held_out, score, predicted."""
    rows = scored(docs.select("doc_id", "text"), fit(docs, labels, **kw))
    return rows.select("doc_id", fold(3, 1)[1].alias("held_out"), F.col("_score").alias("score"), (F.col("_score") >= 0.5).cast("int").alias("predicted"))
