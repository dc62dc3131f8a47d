"""Operator 3: how many tokens each section of a text holds, from one encoding of the whole text.

A text is encoded once; each token has a code-point span [start, end) in it. Sections are
consecutive spans of the text. A token belongs to the section that holds most of its code points;
of sections that hold as many, to the earliest. A token without code points belongs to the section
its start lies in. So every token is counted once and the counts of a document add up to its tokens.

Cases: null and empty texts have one empty section with no tokens; repeated rows are all
counted; an empty table gives no rows; other columns are ignored; sections at the text's end that hold
nothing count 0.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chronoagg.llm.common import encoder


def allocate(spans: np.ndarray, starts: np.ndarray, n_chars: int) -> np.ndarray:
    """Tokens per section. starts: where sections begin, from 0, rising (equal: an empty section)."""
    counts = np.zeros(len(starts), np.int64)
    if not len(spans):
        return counts
    last = np.maximum(spans[:, 1] - 1, spans[:, 0])
    a = np.searchsorted(starts, spans[:, 0], "right") - 1
    b = np.searchsorted(starts, last, "right") - 1
    inside = a == b
    np.add.at(counts, a[inside], 1)
    ends = np.append(starts[1:], n_chars)
    for (s, e), i, j in zip(spans[~inside], a[~inside], b[~inside]):
        held = np.minimum(ends[i : j + 1], e) - np.maximum(starts[i : j + 1], s)
        counts[i + int(np.argmax(held))] += 1  # the first of equals
    return counts


def section_starts(text: str, pattern: re.Pattern | None, width: int | None = None) -> np.ndarray:
    """A section begins at 0 and after each match of `pattern`, or at every `width` code points."""
    if width:
        return np.arange(0, max(len(text), 1), width)
    return np.array([0, *(m.end() for m in pattern.finditer(text))])


def attribute_tokens(docs: DataFrame, tokenizer: str, pattern: str = "\n", width: int | None = None) -> DataFrame:
    """Rows (doc_id, section, start, end, n_tokens), sections numbered from 0 in text order."""
    compiled = re.compile(pattern)

    def count(batches):
        import pyarrow as pa

        enc = encoder(tokenizer, spans=True)
        for batch in batches:
            cols: list[list] = [[], [], [], []]
            ids: list = []
            for doc_id, value in zip(batch.column(0).to_pylist(), batch.column(1)):
                text = value.as_py() or ""
                starts = section_starts(text, compiled, width)
                counts = allocate(enc.encode_spans(text)[1], starts, len(text))
                ids += [doc_id] * len(starts)
                for c, v in zip(cols, (np.arange(len(starts)), starts, np.append(starts[1:], len(text)), counts)):
                    c.append(v)
            if ids:
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *(pa.array(np.concatenate(c).astype(np.int64)) for c in cols)], ["doc_id", "section", "start", "end", "n_tokens"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"))
    return rows.mapInArrow(count, "doc_id long, section long, start long, end long, n_tokens long")
