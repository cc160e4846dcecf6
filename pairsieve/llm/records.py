"""Token ids as length-delimited binary records with an offset index.

A data file is a header and then frames:

* header: 8 bytes ``PSREC1`` + id width in bytes (2 or 4) + zero byte;
* frame: payload length (u64), masked checksum of those 8 bytes (u32), payload, masked checksum of
  the payload (u32), all little endian;
* payload: 1 byte (1 if there is a doc_id), doc_id (i64), the ids at the file's width.

The checksum is CRC-32 rotated right by 15 bits plus a constant, so that checksums of data which
hold checksums stay sound. The index is a Parquet table (file, row, doc_id, offset, length, n_tokens,
start_in_file); readers may take its rows in any order.

Rows are written in ascending doc_id order (null ids first; ties of ids by a checksum of the text, then by the text), over
files numbered in that order. Null texts are empty: their record holds the end id alone. Very long texts are encoded whole.
Repeated rows give repeated records. Extra columns are ignored. An empty table gives an empty index.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.bpe import special_strings, split_words, tokenizer_json, worker_coder
from pairsieve.runtime import bound_arrow, qualified, work_path, written

# Fixed values of the file format.
MAGIC = b"PSREC1"
MASK_DELTA = 0xA282EAD8
HEAD, TAIL, ID = "<QI", "<I", "<Bq"
HEAD_BYTES, ID_BYTES = 12, 9

INDEX = "file int, row long, doc_id long, offset long, length long, n_tokens long, start_in_file long"


def masked(raw) -> int:
    """CRC-32 of the bytes, rotated and shifted."""
    crc = zlib.crc32(raw)
    return (((crc >> 15) | (crc << 17 & 0xFFFFFFFF)) + MASK_DELTA) & 0xFFFFFFFF


def frame(payload: bytes) -> bytes:
    size = struct.pack("<Q", len(payload))
    return b"".join([size, struct.pack(TAIL, masked(size)), payload, struct.pack(TAIL, masked(payload))])


def unframe(raw) -> memoryview:
    """The payload of one frame; ValueError if a length or checksum is wrong."""
    raw = memoryview(raw)
    size, check = struct.unpack_from(HEAD, raw, 0)
    if masked(raw[:8]) != check:
        raise ValueError("the length of a record is damaged")
    payload = raw[HEAD_BYTES : HEAD_BYTES + size]
    if len(payload) != size or struct.unpack_from(TAIL, raw, HEAD_BYTES + size)[0] != masked(payload):
        raise ValueError("a record is damaged or cut short")
    return payload


def parse(payload, width: int) -> tuple[int | None, np.ndarray]:
    has, doc_id = struct.unpack_from(ID, payload, 0)
    return (doc_id if has else None), np.frombuffer(payload, f"<u{width}", offset=ID_BYTES)


def store_of(path: str):
    """(file system, path in it) of a URI that driver and executors share."""
    from pyarrow import fs

    scheme, _, rest = path.partition(":")
    if scheme == "file":
        return fs.LocalFileSystem(), "/" + rest.lstrip("/")
    return fs.FileSystem.from_uri(f"s3:{rest}" if scheme in ("s3a", "s3n") else path)


def file_name(part: int) -> str:
    return f"ids-{part:07d}.rec"


def write_records(
    docs: DataFrame, path: str, end_id: int = 0, text: str = "text", folder: str | None = None
) -> tuple[str, DataFrame]:
    """Encode ``docs`` and write the record files; returns (folder, index).

    Documents are range-partitioned and sorted by doc_id; each task encodes its share, meeting every
    distinct word once, and writes one file. A task writes under a name of its own attempt and
    renames at the end, so a repeated task leaves one whole file.
    """
    spark = docs.sparkSession
    bound_arrow(spark)
    folder = qualified(spark, folder or work_path(spark, "records"))
    spec = tokenizer_json(path)
    shared = spark.sparkContext.broadcast(spec)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text"))
    # Rows of one id go by their text, so a task that runs again writes the same file and the same index.
    ordered = docs.repartitionByRange("doc_id", F.crc32("text")).sortWithinPartitions("doc_id", F.crc32("text"), "text")
    ready = ordered.select("doc_id", split_words(F.col("text"), special_strings(spec)).alias("words"))

    def write(batches):
        coder = worker_coder(shared.value)
        width = 2 if coder.library.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
        task = TaskContext.get()
        part = task.partitionId()
        store, top = store_of(folder)
        store.create_dir(top, recursive=True)
        draft = f"{top}/.{file_name(part)}.{task.taskAttemptId()}"
        out, at, row, start = None, 0, 0, 0
        for batch in batches:
            for a, b, ids, bounds in coder.slices(batch.column("words")):
                if out is None:
                    out = store.open_output_stream(draft)
                    out.write(MAGIC + bytes([width, 0]))
                    at = 8
                index = []
                ids = ids.astype(f"<u{width}")
                end = np.array([end_id], f"<u{width}").tobytes()
                doc_ids = batch.column("doc_id").slice(a, b - a).to_pylist()
                for doc_id, x, y in zip(doc_ids, bounds[:-1], bounds[1:]):
                    payload = struct.pack(ID, doc_id is not None, doc_id or 0) + ids[x:y].tobytes() + end
                    raw = frame(payload)
                    out.write(raw)
                    n = int(y - x) + 1
                    index.append((part, row, doc_id, at, len(raw), n, start))
                    at, row, start = at + len(raw), row + 1, start + n
                columns = zip(*index)
                kinds = [pa.int32(), *[pa.int64()] * 6]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, k) for c, k in zip(columns, kinds)],
                    ["file", "row", "doc_id", "offset", "length", "n_tokens", "start_in_file"],
                )
        if out is not None:
            out.close()
            store.move(draft, f"{top}/{file_name(part)}")

    return folder, written(ready.mapInArrow(write, INDEX), "record-index", by="file")


def file_starts(index: DataFrame) -> DataFrame:
    """Ids before each file: one row per file, added up on the driver."""
    sums = index.groupBy("file").agg(F.sum("n_tokens").alias("n")).orderBy("file").collect()
    rows, before = [], 0
    for r in sums:
        rows.append((r["file"], before))
        before += r["n"]
    return index.sparkSession.createDataFrame(rows, "file int, before long")


def read_records(index: DataFrame, folder: str) -> DataFrame:
    """Records named by ``index``, in the order of its rows: doc_id, start, ids_crc32, n_tokens, ids.

    ``start`` counts the ids of all records before. Both checksums of each frame are tested.
    """
    spark: SparkSession = index.sparkSession
    bound_arrow(spark)
    folder = qualified(spark, folder)
    asked = index.join(file_starts(index), "file").select(
        "file", "offset", "length", (F.col("before") + F.col("start_in_file")).alias("start")
    )

    def read(batches):
        store, top = store_of(folder)
        name, source, width = None, None, 4
        for batch in batches:
            found = []
            cells = zip(*(batch.column(c).to_pylist() for c in ("file", "offset", "length", "start")))
            for file, offset, length, start in cells:
                if file != name:
                    name, source = file, store.open_input_file(f"{top}/{file_name(file)}")
                    head = source.read_at(8, 0)
                    if head[:6] != MAGIC:
                        raise ValueError(f"{file_name(file)} is not a record file")
                    width = head[6]
                doc_id, ids = parse(unframe(source.read_at(length, offset)), width)
                found.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), ids.astype("<i4")))
            if found:
                doc_ids, starts, sizes, sums, ids = zip(*found)
                lists = pa.ListArray.from_arrays(
                    pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(np.concatenate(ids))
                )
                yield pa.RecordBatch.from_arrays(
                    [pa.array(doc_ids, pa.int64()), *[pa.array(x, pa.int64()) for x in (starts, sizes, sums)], lists],
                    ["doc_id", "start", "n_tokens", "ids_crc32", "ids"],
                )

    return asked.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long, ids array<int>")
