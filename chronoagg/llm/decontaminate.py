"""Operator 4: benchmark decontamination by word windows.

Texts are normalised (A-Z lower-cased, words are runs of ASCII letters and digits and of anything
beyond ASCII). Every benchmark text gives its windows of `size` consecutive words; a shorter one, if
it has words, is one window. The windows go to every task as a hash set; a task maps document words to
numbers of benchmark words and looks up only those windows whose words all occur in the benchmark, so
nearly all of a clean text costs one dictionary probe a word. Keys of the set are the windows' whole
word sequences, so a hit is exact.

The benchmark is sent in blocks of at most BLOCK_BYTES of text, each a broadcast of proven size and
a pass of its own over the rows as they stream through; a single text is one block however long.

Cases: null texts have no words and are clean; rows are judged one by one, so repeated ids and
rows keep their own results; empty tables give no rows (no benchmark: everything is clean); an item
with a null id marks words but is not named; other columns pass through `remove_contaminated`.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.llm.common import fresh

BLOCK_BYTES = 32 << 20

#: Every ASCII byte that is no letter or digit becomes a space; bytes beyond ASCII stay.
_TABLE = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().translate(_TABLE).split() if text else []


class WindowSet:
    """Benchmark windows of one block, keyed by the numbers of their words."""

    def __init__(self, items, size: int):
        self.numbers: dict[bytes, int] = {}
        self.windows: dict[int, dict[bytes, list]] = {}
        for item, text in items:
            ids = np.array([self.numbers.setdefault(w, len(self.numbers) + 1) for w in words_of(text)], np.uint32)
            if len(ids):
                n = min(size, len(ids))
                held = self.windows.setdefault(n, {})
                for i in range(len(ids) - n + 1):
                    held.setdefault(ids[i : i + n].tobytes(), []).append(item)

    def hits(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set]:
        """([start, end) word ranges, items) of all occurring windows."""
        get = self.numbers.get
        ids = np.array([get(w, 0) for w in words], np.uint32)
        ranges, found = [], set()
        known = np.concatenate(([0], np.cumsum(ids != 0)))
        for n, held in self.windows.items():
            if len(ids) >= n:
                for i in np.flatnonzero(known[n:] - known[:-n] == n):
                    items = held.get(ids[i : i + n].tobytes())
                    if items is not None:
                        ranges.append((int(i), int(i) + n))
                        found.update(items)
        return ranges, found


def merge_ranges(ranges) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for s, e in sorted(ranges):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def _blocks(benchmark: DataFrame, size: int) -> list:
    """Benchmark texts in blocks of bounded size; the blocks' number follows the benchmark's bytes."""
    items = benchmark.select(F.col("item_id").alias("item_id"), F.col("text").alias("text")).filter("text is not null")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n = int(total // BLOCK_BYTES) + 1
    for k in range(n):
        part = items.filter(F.pmod(F.xxhash64("text"), F.lit(n)) == k) if n > 1 else items
        yield WindowSet([(r.item_id, r.text) for r in part.toLocalIterator()], size)


FOUND = ("_ranges", "_items", "n_words")


def match_benchmark(docs: DataFrame, benchmark: DataFrame, size: int = 10, found: tuple = FOUND) -> DataFrame:
    """All columns of docs, and those named by `found`, which docs must not have: word ranges hit, items
    (ids as strings, sorted), number of words."""
    from pyspark.sql import types as T

    spark = docs.sparkSession
    out = docs.select("*", F.array().cast("array<array<long>>").alias(found[0]), F.array().cast("array<string>").alias(found[1]), F.lit(0).cast("long").alias(found[2]))
    for block in _blocks(benchmark, size):
        sent = spark.sparkContext.broadcast(block)

        def scan(batches, sent=sent):
            import pyarrow as pa

            windows = sent.value
            for batch in batches:
                names = batch.schema.names
                text, ranges, items, n_words = [], [], [], []
                before = zip(*(batch.column(len(names) - 3 + k).to_pylist() for k in (0, 1)))
                for value, (r0, i0) in zip(batch.column(names.index("text")), before):
                    words = words_of(value.as_py())
                    got, found = windows.hits(words)
                    n_words.append(len(words))
                    ranges.append([list(r) for r in merge_ranges([*map(tuple, r0), *got])] if got else r0)
                    items.append(sorted({*i0, *(str(x) for x in found if x is not None)}))
                cols = [batch.column(k) for k in range(len(names) - 3)]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(ranges, pa.list_(pa.list_(pa.int64()))), pa.array(items, pa.list_(pa.string())), pa.array(n_words, pa.int64())], names)

        out = out.mapInArrow(scan, T.StructType(out.schema.fields))
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, size: int = 10) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    rows = match_benchmark(docs.select("doc_id", "text"), benchmark, size)
    hit = F.aggregate("_ranges", F.lit(0).cast("long"), lambda a, r: a + r[1] - r[0])
    return rows.select(
        "doc_id", "n_words", hit.alias("n_hit"), F.size("_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("_items", ","), 256).alias("items_sha256"), (hit > 0).alias("contaminated"),
    )


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, size: int = 10) -> DataFrame:
    """The documents in which no benchmark window occurs, with their own columns."""
    found = tuple(fresh(c, docs.columns) for c in FOUND)
    rows = match_benchmark(docs, benchmark, size, found)
    return rows.filter(F.size(found[0]) == 0).drop(*found)


def digest_of(items) -> str:
    """What items_sha256 holds, for tests."""
    return hashlib.sha256(",".join(sorted(map(str, items))).encode()).hexdigest()
