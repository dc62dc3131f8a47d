"""Operator 1: token ids in binary shards of independent zstandard frames.

A shard is one file:

* data: for each document one zstandard frame (more for a document of over FRAME_IDS ids), holding
  its ids as little-endian unsigned 32-bit integers;
* a skippable frame (magic 0x184D2A50) with the document index: per document its id (int64, with a
  flag byte for null), its first frame (uint64) and its count of ids (uint64);
* a skippable frame (magic 0x184D2A5E) with the seek table: per frame its compressed size,
  decompressed size and the low 32 bits of the xxh64 of its content, then the number of frames, a
  descriptor byte (0x80: checksums present) and the magic 0x8F92EAB1. This is the published
  seekable layout, so any zstandard reader can read the file front to back.

Documents are range-partitioned and sorted by doc_id (nulls first; equal ids by text), one shard per
partition. A shard is written under an attempt's own name and moved into place when whole, so a lost
or repeated task leaves either nothing or the same complete file.

Cases: null text is empty; an empty text has the end id alone; repeated rows and repeated ids are all
written; an empty table gives no shard or empty shards and no rows; columns other than those named are
ignored, whatever they are called; a text of any length is encoded whole.
"""

from __future__ import annotations

import json
import struct
import uuid
import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronoagg.llm.common import batches_of, encoder, filesystem, forget_encoders, release, shared_dir

# Fixed values of the file format.
INDEX_MAGIC, SEEK_MAGIC, SEEK_FOOTER = 0x184D2A50, 0x184D2A5E, 0x8F92EAB1
CHECKSUM_FLAG = 0x80
FRAME_IDS = 1 << 26

_DOC = np.dtype([("doc_id", "<i8"), ("null", "u1"), ("frame", "<u8"), ("n", "<u8")])
_SEEK = np.dtype([("packed", "<u4"), ("size", "<u4"), ("check", "<u4")])


def _skippable(magic: int, body: bytes) -> bytes:
    return struct.pack("<II", magic, len(body)) + body


class ShardWriter:
    """Streams documents into one shard; holds only the two indexes in memory."""

    def __init__(self, out, level: int = 3):
        import xxhash
        import zstandard

        self.out, self.pack, self.hash = out, zstandard.ZstdCompressor(level=level, write_content_size=True), xxhash.xxh64_intdigest
        self.docs: list[tuple] = []
        self.frames: list[tuple] = []
        self.ids = 0

    def add(self, doc_id: int | None, ids: bytes) -> None:
        n = len(ids) // 4
        self.docs.append((doc_id or 0, doc_id is None, len(self.frames), n))
        for at in range(0, max(len(ids), 1), 4 * FRAME_IDS):
            part = ids[at : at + 4 * FRAME_IDS]
            packed = self.pack.compress(part)
            self.frames.append((len(packed), len(part), self.hash(part) & 0xFFFFFFFF))
            self.out.write(packed)
        self.ids += n

    def finish(self) -> None:
        docs, frames = np.array(self.docs, _DOC), np.array(self.frames, _SEEK)
        self.out.write(_skippable(INDEX_MAGIC, docs.tobytes()))
        foot = struct.pack("<IBI", len(frames), CHECKSUM_FLAG, SEEK_FOOTER)
        self.out.write(_skippable(SEEK_MAGIC, frames.tobytes() + foot))


class ShardReader:
    """Random access to one shard: reads the two tails, then only the frames asked for."""

    def __init__(self, f):
        import zstandard

        self.f, self.unpack = f, zstandard.ZstdDecompressor()
        size = f.size() if callable(getattr(f, "size", None)) else f.seek(0, 2)
        n, flag, magic = struct.unpack("<IBI", self._at(size - 9, 9))
        if magic != SEEK_FOOTER or flag != CHECKSUM_FLAG:
            raise ValueError("not a token shard: the seek table's footer is missing")
        table = size - 9 - n * _SEEK.itemsize
        self.frames = np.frombuffer(self._at(table, n * _SEEK.itemsize), _SEEK)
        self.starts = np.concatenate(([0], np.cumsum(self.frames["packed"].astype(np.int64))))
        head = int(self.starts[-1])
        magic, length = struct.unpack("<II", self._at(head, 8))
        if magic != INDEX_MAGIC:
            raise ValueError("not a token shard: the document index is missing")
        self.docs = np.frombuffer(self._at(head + 8, length), _DOC)

    def _at(self, offset: int, n: int) -> bytes:
        self.f.seek(offset)
        return self.f.read(n)

    def __len__(self) -> int:
        return len(self.docs)

    def doc_id(self, i: int) -> int | None:
        return None if self.docs[i]["null"] else int(self.docs[i]["doc_id"])

    def read(self, i: int) -> bytes:
        """The ids of the i-th document; decompresses its frames alone and checks each."""
        import xxhash

        first = int(self.docs[i]["frame"])
        last = int(self.docs[i + 1]["frame"]) if i + 1 < len(self.docs) else len(self.frames)
        out = []
        for k in range(first, last):
            part = self.unpack.decompress(self._at(int(self.starts[k]), int(self.frames[k]["packed"])), max_output_size=int(self.frames[k]["size"]))
            if xxhash.xxh64_intdigest(part) & 0xFFFFFFFF != int(self.frames[k]["check"]):
                raise ValueError(f"frame {k} fails its checksum")
            out.append(part)
        return b"".join(out)


@dataclass
class TokenFiles:
    """A written set of shards: folder and, in document order, (file, documents, ids)."""

    folder: str
    shards: list[tuple[str, int, int]]


def write_token_files(docs: DataFrame, tokenizer: str, folder: str | None = None, end_id: int = 2, level: int = 3, memo: int = 500_000, forget: bool = False) -> TokenFiles:
    """Encode every whole text, append `end_id`, write shards in ascending doc_id order.

    memo: chunks remembered by each Python worker (some 200 bytes each, twice); more saves time, never changes ids.
    forget: drop them at the end of each task, for jobs that do other work in the same workers.
    """
    spark = docs.sparkSession
    folder = folder or shared_dir(spark, "tokens")
    fs, root = filesystem(folder)
    fs.create_dir(root, recursive=True)
    tail = struct.pack("<I", end_id)

    def write(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        fs, root = filesystem(folder)
        enc, writer, name, part = encoder(tokenizer, memo=memo), None, "", TaskContext.get().partitionId()
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                if writer is None:
                    name = f"{root}/.part-{part:06d}-{uuid.uuid4().hex}"
                    out = fs.open_output_stream(name)
                    writer, first = ShardWriter(out, level), doc_id
                writer.add(doc_id, enc.encode(text.as_py() or "") + tail)
                last = doc_id
        if writer is not None:
            writer.finish()
            out.close()
            fs.move(name, f"{root}/part-{part:06d}.tok")
            del batch, text
            if forget:
                forget_encoders()
            yield pa.RecordBatch.from_pydict({"part": [part], "file": [f"part-{part:06d}.tok"], "n_docs": [len(writer.docs)], "n_ids": [writer.ids], "first": pa.array([first], pa.int64()), "last": pa.array([last], pa.int64())})

    rows = (
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"))
        .withColumn("_t", F.xxhash64("text"))
        .repartitionByRange("doc_id", "_t")
        .sortWithinPartitions("doc_id", "_t")
        .select("doc_id", "text")
    )
    with batches_of(spark, 500):
        done = rows.mapInArrow(write, "part long, file string, n_docs long, n_ids long, first long, last long").collect()
    done.sort(key=lambda r: r.part)
    ends = [(r.first, r.last) for r in done]
    if any(b[0] is not None and a[1] is not None and a[1] > b[0] for a, b in zip(ends, ends[1:])):
        raise RuntimeError("shards are not in ascending order of doc_id")
    shards = [(r.file, r.n_docs, r.n_ids) for r in done]
    with fs.open_output_stream(f"{root}/manifest.json") as out:
        out.write(json.dumps({"end_id": end_id, "shards": shards}).encode())
    return TokenFiles(folder, shards)


def read_token_files(spark: SparkSession, files: TokenFiles) -> DataFrame:
    """Per document: doc_id, start, n_tokens, ids (binary). Nothing but shard names comes from the driver."""
    return _read(spark, files, "doc_id long, start long, n_tokens long, ids binary", lambda ids: ids)


def read_token_digests(spark: SparkSession, files: TokenFiles) -> DataFrame:
    """Per document: doc_id, start, n_tokens, ids_crc32, from the ids read back."""
    return _read(spark, files, "doc_id long, start long, n_tokens long, ids_crc32 long", lambda ids: zlib.crc32(ids) & 0xFFFFFFFF)


def _read(spark: SparkSession, files: TokenFiles, schema: str, of) -> DataFrame:
    base, rows = 0, []
    for file, n_docs, n_ids in files.shards:
        rows.append((file, base))
        base += n_ids
    folder, name = files.folder, schema.split(",")[-1].split()[0]

    def read(batches):
        import pyarrow as pa

        fs, root = filesystem(folder)
        for batch in batches:
            for file, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                with fs.open_input_file(f"{root}/{file}") as f:
                    shard = ShardReader(f)
                    for at in range(0, len(shard), 2000):
                        got = {"doc_id": [], "start": [], "n_tokens": [], name: []}
                        for i in range(at, min(at + 2000, len(shard))):
                            ids = shard.read(i)
                            for k, v in zip(got, (shard.doc_id(i), start, len(ids) // 4, of(ids))):
                                got[k].append(v)
                            start += len(ids) // 4
                        kinds = {"ids": pa.binary()}
                        yield pa.RecordBatch.from_arrays([pa.array(v, kinds.get(k, pa.int64())) for k, v in got.items()], list(got))
        release()

    table = spark.createDataFrame(rows, "file string, base long")
    return table.repartition(max(1, len(rows))).mapInArrow(read, schema)
