"""Helpers shared by the document operators: shared folders, text splitting, tokenizer chunks."""

from __future__ import annotations

import contextlib
import json
import os
import re
import struct
import tempfile
import uuid

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the contracts: space and U+0009 to U+000D. bytes.split() splits at exactly these.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh folder URI that driver and executors both see.

    The cluster names the parent in spark.checkpoint.dir; only where that is unset
    (a single machine, as in tests) is a local folder used.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        base = "file://" + os.path.join(tempfile.gettempdir(), "chronoagg-shared")
    if "://" not in base and not base.startswith("file:"):
        base = "file://" + os.path.abspath(base)
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage: write to the shared folder as Parquet and read back."""
    spark = df.sparkSession
    path = shared_dir(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def kept(df: DataFrame) -> DataFrame:
    """Kept on executors' disks; what a lost executor held is computed again from its short lineage."""
    return df.persist(StorageLevel.DISK_ONLY)


def stored_small(df: DataFrame, name: str, rows_a_file: int = 200_000) -> DataFrame:
    """`stored` for results that may be far smaller than what they come from: as few files as their rows need."""
    held = kept(df)
    n = held.count()
    out = stored(held.repartition(max(1, n // rows_a_file)), name)
    held.unpersist()
    return out


@contextlib.contextmanager
def batches_of(spark: SparkSession, rows: int):
    """Within: Arrow batches of at most `rows` rows, so that whole texts in flight take little memory."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    was = spark.conf.get(key)
    spark.conf.set(key, str(min(rows, int(was)) if int(was) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, was)


def filesystem(uri: str):
    """(pyarrow filesystem, path in it) of a URI."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[len("file:") :].lstrip("/")
    return fs.FileSystem.from_uri(uri)


def release() -> None:
    """Give memory that Python has freed back to the system, where the C library can: a worker that is
    idle between tasks, or does smaller ones next, should not keep what its largest one took."""
    import ctypes
    import gc

    gc.collect()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def swept(spark: SparkSession) -> None:
    """Have the driver collect its garbage, and with it the shuffle files and broadcasts that nothing refers to any more.
    Between many small jobs they else stay until its heap is full."""
    import gc

    gc.collect()
    spark.sparkContext._jvm.System.gc()


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of a plan's size, from file sizes; runs nothing."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def fresh(name: str, columns) -> str:
    """`name`, made longer until no column has it (Spark does not tell cases apart)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def wrapped(docs: DataFrame, *more) -> DataFrame:
    """All columns of docs in one, `row`, and more: so that no name a stage uses can meet one of docs."""
    return docs.select(F.struct("*").alias("row"), *more)


def unwrapped(rows: DataFrame, columns) -> DataFrame:
    """The rows as they were before `wrapped`."""
    return rows.select(*(F.col("row").getField(c).alias(c) for c in columns))


def crc_bucket(col, mod: int):
    """crc32 of the id's decimal text, modulo `mod`: the fold rule of the labelled operators."""
    return F.crc32(F.col(col).cast("string").cast("binary")) % F.lit(mod)


def ascii_lower(col):
    """Lower-case A-Z only."""
    return F.translate(col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def batch_columns(batch, *names):
    """Python lists of the named columns of an Arrow record batch."""
    return [batch.column(batch.schema.get_field_index(n)).to_pylist() for n in names]


#: Fixed value: how the pattern of a pre-tokenizer ends that parts letters, digits and other signs.
APART = r"[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: A stop after another sign, with which it is one run.
_RUN = re.compile(r" (?:(?<=[^\w \t\n\v\f\r\x85\xa0] )|(?<=_ ))[.,][ \n]")
_STOP = re.compile(r"(?<=[^\W_])[.,](?=[ \n]|$)")


class ChunkEncoder:
    """Encode whole texts with a `tokenizers` file, remembering the ids of white-space chunks.

    For a tokenizer that drops white space, and whose normaliser and pre-tokenizer never
    look across it, the ids of a text are those of its chunks (split at space and line
    feed) in a row. So each distinct chunk is encoded once by the library and whole texts are put together
    from the results; `tests/llm` compares with encoding whole texts directly. A tokenizer
    that keeps white space is detected at start, and texts are then encoded directly.
    """

    def __init__(self, path: str, limit: int = 200_000, longest: int = 48, spans: bool = False):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        # Two generations: a full memo becomes the old one, from which what is still used moves back.
        self.limit, self.longest, self.spans, self.memo, self.old = limit, longest, spans, {}, {}
        probe = "Ab c'd  e\n1x é"
        whole = self.tok.encode(probe, add_special_tokens=False).ids
        parts = [i for c in probe.replace("\n", " ").split(" ") for i in self.tok.encode(c, add_special_tokens=False).ids]
        self.by_chunk = whole == parts
        made = json.loads(self.tok.to_str())
        steps = [n["type"] for n in (made["normalizer"] or {}).get("normalizers", [])]
        first = ((made["pre_tokenizer"] or {}).get("pretokenizers") or [{}])[0]
        # Letters, digits and other signs part ways before anything is looked up, and case goes.
        self.plain = steps == ["NFC", "Replace", "Lowercase"] and first.get("pattern", {}).get("Regex", "").endswith(APART)

    def _pack(self, e):
        if not self.spans:
            return struct.pack(f"<{len(e)}I", *e.ids)
        return np.column_stack([np.array(e.ids, "<u4"), np.array(e.offsets, "<u4").reshape(-1, 2)]).tobytes()

    def _known(self, chunks: list[str]) -> dict:
        """A dictionary that has every chunk; chunks over `longest` are in it for this call only."""
        new = set(chunks).difference(self.memo)
        if not new:
            return self.memo
        if len(self.memo) + len(new) > self.limit:
            self.old, self.memo = self.memo, {}
            new = set(chunks)
        memo, old = self.memo, self.old
        again = [c for c in new if c in old]
        for c in again:
            memo[c] = old[c]
        new = list(new.difference(again))
        batch = self.tok.encode_batch if self.spans else self.tok.encode_batch_fast
        long = {}
        for at in range(0, len(new), 4096):
            part = new[at : at + 4096]
            for c, e in zip(part, batch(part, add_special_tokens=False)):
                if len(c) <= self.longest:
                    memo[c] = self._pack(e)
                else:
                    long[c] = self._pack(e)
        return {c: long[c] if c in long else memo[c] for c in set(chunks)} if long else memo

    def _prepared(self, text: str) -> str:
        """Fewer distinct chunks for the same ids: lower case, and full stops and commas after a letter or
        digit as chunks of their own. Only for texts of Latin-1 (no combining marks, and case is plain)
        and a tokenizer that lower-cases and parts signs from letters itself."""
        if not self.plain:
            return text
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return text
        low = text.lower()
        if self.spans:
            return low
        apart = low.replace(". ", " . ").replace(", ", " , ").replace(".\n", " .\n")
        return _STOP.sub(r" \g<0>", low) if _RUN.search(apart) else apart

    def encode(self, text: str) -> bytes:
        """All ids of the text as little-endian unsigned 32-bit integers."""
        if not self.by_chunk:
            return np.array(self.tok.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        chunks = self._prepared(text).replace("\n", " ").split(" ")
        return b"".join(map(self._known(chunks).__getitem__, chunks))

    def encode_spans(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """(ids, code-point spans [start, end) of each token in the whole text)."""
        if not self.by_chunk:
            e = self.tok.encode(text, add_special_tokens=False)
            return np.array(e.ids, dtype="<u4"), np.array(e.offsets, dtype=np.int64).reshape(-1, 2)
        chunks = self._prepared(text).replace("\n", " ").split(" ")
        got = list(map(self._known(chunks).__getitem__, chunks))
        sizes = np.fromiter(map(len, chunks), np.int64, len(chunks))
        starts = np.concatenate(([0], np.cumsum(sizes + 1)[:-1]))
        counts = np.fromiter(map(len, got), np.int64, len(got)) // 12
        rows = np.frombuffer(b"".join(got), "<u4").reshape(-1, 3)
        return rows[:, 0], rows[:, 1:].astype(np.int64) + np.repeat(starts, counts)[:, None]


_ENCODERS: dict = {}


def forget_encoders() -> None:
    """Drop all encoders of this worker with what they remember, so that an idle worker is small."""
    _ENCODERS.clear()
    release()


def encoder(path: str, spans: bool = False, memo: int = 200_000) -> ChunkEncoder:
    """One encoder per Python worker and file, so that its memo of at most two times `memo` chunks outlives a task."""
    key = (path, spans, memo)
    if key not in _ENCODERS:
        _ENCODERS[key] = ChunkEncoder(path, memo, spans=spans)
    return _ENCODERS[key]
