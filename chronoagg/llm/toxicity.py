"""Operator 6: toxicity by two class-conditional Kneser-Ney models.

An expression is a white-space chunk, lower-cased, without punctuation at its ends, between a start and
an end sign. One character model of order ORDER is fitted to toxic texts and one to ordinary texts. Orders
above SHARED use the class's own counts: occurrences at the top (and for histories that begin at the
start sign), numbers of different left neighbours below, with absolute discounting. Orders up to SHARED
use counts pooled over all documents, with and without a label, so that a rare expression is judged by
what both share and not by chance.

The log-likelihood ratio of an expression is the sum of its characters' ratios. A text is described
by three length-normalised comparisons (ratio per character): of the whole text, of its worst stretch
of WINDOW expressions, and of its worst expression. A logistic curve fitted to a held-out quarter of
the sample turns them into a score from 0 to 1.

N-grams are counted over all rows: without labels up to order SHARED + 1, by class over all labelled rows
that `learn` lets in. Only the logistic curve takes a sample, of at most `per_class` texts of each class;
the quarter of it that the curve is fitted to is not counted by class.

N-grams are packed, 21 bits a character, in two longs, and looked up by a 64-bit hash of them.

Cases: null and empty texts get the score of an all-zero description; without labels of both
classes every score is 0.5 less than nothing is known of: 0; repeated rows get equal scores; an empty
table gives no rows; other columns pass through `keep_clean`.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.llm.common import batches_of, fresh, release, stored, swept
from chronoagg.llm.jaccard import _mix
from chronoagg.llm.samples import fold, labelled, logistic_fit, picked_rows, texts_of

ORDER, SHARED, WINDOW, DISCOUNT = 6, 2, 12, 0.75
PER_CLASS, MEMO, LONGEST = 3000, 150_000, 64
# Sizes that bound memory, not results.
COUNTED, AT_ONCE, TOGETHER, TEXTS, SEND_LABELS = 400_000, 50_000, 200, 500, 5_000_000
START, END = "\x02", "\x03"
EDGES = "".join(chr(c) for c in range(33, 127) if not chr(c).isalnum()) + "«»„“”‘’…–—¿¡"


def expression(chunk: str) -> str:
    return START + chunk.lower().strip(EDGES) + END


def grams_of(words: Counter) -> Counter:
    """Character n-grams of all orders, ending at each position after the start sign."""
    out: Counter = Counter()
    for word, times in words.items():
        e = expression(word)
        for i in range(1, len(e)):
            for j in range(max(0, i - ORDER + 1), i + 1):
                out[e[j : i + 1]] += times
    return out


_U = np.uint64
_BITS = 21


def _mask(n: int):
    return _U((1 << _BITS * n) - 1)


def packed(expressions: list[str]):
    """Per character of all expressions in a row: its place in its expression, and it with the two before it, packed."""
    sizes = np.fromiter(map(len, expressions), np.int64, len(expressions))
    codes = np.frombuffer("".join(expressions).encode("utf-32-le", "surrogatepass"), "<u4").astype(_U) + _U(1)
    place = np.arange(len(codes)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    three = codes.copy()
    three[1:] |= codes[:-1] << _U(_BITS)
    three[2:] |= codes[:-2] << _U(2 * _BITS)
    return sizes, place, three


def ending(three: np.ndarray, at: np.ndarray, n: int):
    """(hi, lo) of the n-grams that end at `at`."""
    if n <= 3:
        return np.zeros(len(at), _U), three[at] & _mask(n)
    return three[at - 3] & _mask(n - 3), three[at]


def key_of(hi: np.ndarray, lo: np.ndarray) -> np.ndarray:
    return _mix(lo + _mix(hi) * _U(0x9E3779B97F4A7C15))


def gram_key(gram: str) -> np.ndarray:
    _, _, three = packed([gram])
    return key_of(*ending(three, np.array([len(gram) - 1]), len(gram)))


class Table:
    """Values by 64-bit keys, which are spread evenly: a key's leading bits say where to look."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        order = np.argsort(keys)
        self.keys, self.values = keys[order], values[order].astype(np.float32)
        bits = max(1, int(len(keys)).bit_length())
        self.shift = _U(64 - bits)
        self.start = np.searchsorted(self.keys, np.arange(1 << bits, dtype=_U) << self.shift).astype(np.int64 if len(keys) >> 31 else np.int32)

    def find(self, keys: np.ndarray):
        """(whether a key is there, its value or 0)."""
        there, out = np.zeros(len(keys), bool), np.zeros(len(keys))
        left, at = np.arange(len(keys)), self.start[(keys >> self.shift).astype(np.int64)].astype(np.int64)
        while len(left):
            inside = at < len(self.keys)
            left, at = left[inside], at[inside]
            own = self.keys[at]
            same = own == keys[left]
            there[left[same]], out[left[same]] = True, self.values[at[same]]
            more = own < keys[left]
            left, at = left[more], at[more] + 1
        return there, out


@dataclass
class KneserNeyPair:
    """Log-ratios of seen n-grams and log-ratios of what histories leave to lower orders."""

    ratio: Table
    backoff: Table

    @classmethod
    def fitted(cls, counts: dict[str, tuple[int, int]]) -> KneserNeyPair:
        """counts: n-gram -> (occurrences in ordinary, in toxic texts)."""
        hi, lo = np.zeros(len(counts), _U), np.zeros(len(counts), _U)
        for i, g in enumerate(counts):
            _, _, three = packed([g])
            hi[i : i + 1], lo[i : i + 1] = ending(three, np.array([len(g) - 1]), len(g))
        a, b = np.array(list(counts.values()), np.int64).reshape(-1, 2).T
        return cls.of_counts(hi, lo, a, b, a + b)

    @classmethod
    def of_counts(cls, hi: np.ndarray, lo: np.ndarray, a: np.ndarray, b: np.ndarray, whole: np.ndarray) -> KneserNeyPair:
        """Packed n-grams with their occurrences in ordinary, in toxic and, up to order SHARED + 1, in all texts."""
        n = sum((x >= _U(1 << _BITS * k)).astype(np.int8) for x in (lo, hi) for k in range(3))
        keys = key_of(hi, lo)
        # First character, history (without the last) and tail (without the first).
        top = np.where(n > 3, hi, lo)
        shift = ((n.astype(_U) - _U(1)) % _U(3)) * _U(_BITS)
        first, cut = top >> shift, top & ((_U(1) << shift) - _U(1))
        tail = np.where(n > 3, key_of(cut, lo), key_of(np.zeros_like(cut), cut))
        begins = first == ord(START) + 1
        del top, shift, first, cut
        before = key_of(hi >> _U(_BITS), (lo >> _U(_BITS)) | ((hi & _mask(1)) << _U(2 * _BITS)))
        order = np.argsort(keys)
        below = np.minimum(np.searchsorted(keys, tail, sorter=order), max(0, len(keys) - 1))
        below = order[below]
        known = (keys[below] == tail) & (n > 1)
        del order, tail

        def left(which):
            return np.bincount(below[known & which], minlength=len(keys))

        pooled = left(whole > 0)
        own = []
        for c in (a, b):
            own.append(np.where(n <= SHARED, np.where(pooled > 0, pooled, whole), np.where((n == ORDER) | begins, c, left(c > 0))))
        used = (n <= SHARED) | (a + b > 0)  # what is seen without a label only serves the shared orders
        histories, by = np.unique(before[used], return_inverse=True)
        del before, pooled
        rest, mass = [], []
        for c in own:
            t, kinds = (np.bincount(by, x[used], minlength=len(histories)) for x in (c, c > 0))
            mass.append(t)
            rest.append(np.where(t > 0, DISCOUNT * kinds / np.maximum(t, 1), 1.0))
        backoff = Table(histories, np.log(rest[1] / rest[0]))
        place = np.zeros(len(keys), np.int64)
        place[used] = by
        prob = np.full((2, len(keys)), 1e-6)
        for m in range(1, ORDER + 1):
            i = np.flatnonzero(used & (n == m))
            h = place[i]
            for k in (0, 1):
                lower = 1 / max(1, len(i)) if m == 1 else np.where(known[i], prob[k][below[i]], 1e-6)
                prob[k][i] = np.maximum(own[k][i] - DISCOUNT, 0) / np.maximum(mass[k][h], 1) + rest[k][h] * lower
        return cls(Table(keys[used], np.log(prob[1][used] / prob[0][used])), backoff)

    def of(self, chunk: str) -> float:
        """Log-likelihood ratio (toxic to ordinary) of an expression."""
        return float(self.of_all([chunk])[0])

    def of_all(self, chunks: list[str]) -> np.ndarray:
        sizes, place, three = packed([expression(c) for c in chunks])
        total, left = np.zeros(len(place)), np.flatnonzero(place > 0)
        for n in range(ORDER, 0, -1):
            here = left[place[left] + 1 >= n]
            there, r = self.ratio.find(key_of(*ending(three, here, n)))
            total[here[there]] += r[there]
            lost = here[~there]
            if n > 1:
                total[lost] += self.backoff.find(key_of(*ending(three, lost - 1, n - 1)))[1]
            left = np.concatenate((left[place[left] + 1 < n], lost))
        return np.add.reduceat(total, np.cumsum(sizes) - sizes) if len(sizes) else np.zeros(0)


class Describer:
    """Descriptions of texts; remembers the ratios of short chunks."""

    def __init__(self, pair: KneserNeyPair):
        self.pair, self.memo = pair, {}

    def all(self, texts: list) -> np.ndarray:
        out = [x for at in range(0, len(texts), TOGETHER) for x in self.some(texts[at : at + TOGETHER])]
        return np.array(out).reshape(-1, 3)

    def some(self, texts: list):
        split = [t.split() if t else [] for t in texts]
        memo, once = self.memo, {}
        every = set().union(*split)
        new = [c for c in every if c not in memo]
        if len(memo) + len(new) > MEMO:
            memo.clear()
            new = list(every)
        for at in range(0, len(new), AT_ONCE):
            part = new[at : at + AT_ONCE]
            for c, r in zip(part, self.pair.of_all(part).tolist()):
                (memo if len(c) <= LONGEST else once)[c] = r
        for chunks in split:
            yield self.one(chunks, [memo[c] if c in memo else once[c] for c in chunks] if once else list(map(memo.__getitem__, chunks)))

    def one(self, chunks: list[str], got: list[float]) -> tuple[float, float, float]:
        if not chunks:
            return 0.0, 0.0, 0.0
        r = np.array(got)
        n = np.fromiter(map(len, chunks), np.float64, len(chunks)) + 1
        sr, sn = np.concatenate(([0], np.cumsum(r))), np.concatenate(([0], np.cumsum(n)))
        w = min(WINDOW, len(r))
        worst = ((sr[w:] - sr[:-w]) / (sn[w:] - sn[:-w])).max()
        return float(sr[-1] / sn[-1]), float(worst), float((r / np.maximum(n, 5)).max())


@dataclass
class ToxicityModel:
    pair: KneserNeyPair
    weights: np.ndarray | None
    scale: np.ndarray | None = None
    sent: Broadcast | None = None  # the pair, where it was sent already

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.weights is None:
            return np.zeros(len(x))
        z = (x / self.scale) @ self.weights[:-1] + self.weights[-1]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def described(rows: DataFrame, sent) -> DataFrame:
    """(y, a, b, c) of rows (y, text)."""

    def run(batches):
        import pyarrow as pa

        describe = Describer(sent.value)
        for batch in batches:
            x = describe.all(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x[:, k]) for k in range(3))], ["y", "a", "b", "c"])

    return rows.mapInArrow(run, "y int, a double, b double, c double")


def gram_counts(rows: DataFrame) -> DataFrame:
    """(hi, lo, a, b, whole) of rows (y0, y1, text): packed n-grams with their occurrences in ordinary, toxic and all texts."""

    def grams(words: list[Counter]):
        import pyarrow as pa

        names = list(words[0].keys() | words[1].keys() | words[2].keys())
        for start in range(0, len(names), AT_ONCE):
            part = names[start : start + AT_ONCE]
            times = np.array([[w[c] for w in words] for c in part], np.int64)
            sizes, place, three = packed([expression(c) for c in part])
            word = np.repeat(np.arange(len(part)), sizes)
            for n in range(1, ORDER + 1):
                ends = (place > 0) & (place + 1 >= n)
                if n > SHARED + 1:
                    ends &= (times[:, 0] + times[:, 1] > 0)[word]
                ends = np.flatnonzero(ends)
                hi, lo = ending(three, ends, n)
                _, one, by = np.unique(key_of(hi, lo), return_index=True, return_inverse=True)
                sums = [np.bincount(by, times[word[ends], k], minlength=len(one)).astype(np.int64) for k in range(3)]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (hi[one].astype(np.int64), lo[one].astype(np.int64), *sums)], ["hi", "lo", "a", "b", "whole"])

    def count(batches):
        words = [Counter(), Counter(), Counter()]
        for batch in batches:
            for y0, y1, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                chunks = (text.as_py() or "").split()
                for k, y in enumerate((y0, y1, True)):
                    if y:
                        words[k].update(chunks)
                if len(words[2]) >= COUNTED:
                    yield from grams(words)
                    words = [Counter(), Counter(), Counter()]
        yield from grams(words)
        words.clear()
        release()

    found = rows.mapInArrow(count, "hi long, lo long, a long, b long, whole long")
    return found.groupBy("hi", "lo").agg(*(F.sum(c).alias(c) for c in ("a", "b", "whole")))


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", learn=None, per_class: int = PER_CLASS) -> ToxicityModel:
    spark = docs.sparkSession
    pool = labelled(labels, label, fold(5, 0)[0] if learn is None else learn)
    picked = picked_rows(pool, per_class)
    sample = texts_of(docs, picked)

    # The rows that the curve is fitted to are not counted by class.
    by_id = pool.groupBy("id").agg(F.max(F.col("y") == 0).alias("y0"), F.max(F.col("y") == 1).alias("y1"))
    known = stored(by_id.join(F.broadcast(picked.filter("part = 0")), "id", "left_anti"), "labelled")
    if known.count() <= SEND_LABELS:
        known = F.broadcast(known)
    rows = docs.select("doc_id", "text").join(known, F.col("doc_id") == F.col("id"), "left").select("y0", "y1", "text")
    with batches_of(spark, TEXTS):
        got = gram_counts(rows).toArrow()
    columns = []
    while got.num_columns:  # a column at a time, so that the table is not held twice
        columns.append(got.column(0).to_numpy())
        got = got.remove_column(0)
    hi, lo, *counts = columns
    pair = KneserNeyPair.of_counts(hi.view(_U), lo.view(_U), *counts)
    del got, columns, hi, lo, counts
    release()
    swept(spark)
    sent = spark.sparkContext.broadcast(pair)
    for rows in (sample.filter("part = 0"), sample):  # a very small sample has no quarter with both classes
        with batches_of(spark, TEXTS):
            x = described(rows.select("y", "text"), sent).toPandas()
        y = x.pop("y").to_numpy()
        if 0 < y.sum() < len(y):
            scale = np.maximum(x.to_numpy().std(0), 1e-9)
            return ToxicityModel(pair, logistic_fit(x.to_numpy() / scale, y), scale, sent)
    return ToxicityModel(pair, None, sent=sent)


def scored(docs: DataFrame, model: ToxicityModel, name: str = "_score") -> DataFrame:
    """All columns of docs, and `name`, which docs must not have."""
    from pyspark.sql import types as T

    sent = docs.sparkSession.sparkContext.broadcast(model.pair) if model.sent is None else model.sent
    curve = ToxicityModel(None, model.weights, model.scale)  # the pair is sent once

    def run(batches):
        import pyarrow as pa

        describe = Describer(sent.value)
        for batch in batches:
            at = batch.schema.names.index("text")
            x = describe.all(batch.column(at).to_pylist())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(curve.score(x))], [*batch.schema.names, name])
        describe.memo.clear()
        release()

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def toxicity(docs: DataFrame, labels: DataFrame, **kw) -> DataFrame:
    """Per document: doc_id, held_out, score, predicted."""
    rows = scored(docs.select("doc_id", "text"), fit(docs, labels, **kw))
    return rows.select("doc_id", fold(5, 0)[1].alias("held_out"), F.col("_score").alias("score"), (F.col("_score") >= 0.5).cast("int").alias("predicted"))


def keep_clean(docs: DataFrame, labels: DataFrame, train: DataFrame | None = None, **kw) -> DataFrame:
    """The documents that are not rejected (score under 0.5), with their own columns."""
    model = fit(docs if train is None else train, labels, **kw)
    name = fresh("_score", docs.columns)
    return scored(docs, model, name).filter(F.col(name) < 0.5).drop(name)
