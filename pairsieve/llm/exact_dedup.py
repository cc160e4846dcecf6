"""Exact deduplication by Grace hashing.

Texts are equal when their UTF-8 bytes are equal after A-Z became a-z; null counts as empty. Each map
task folds the copies that it meets, so a group of copies sends one row per task; rows are then
partitioned by a hash of the text, and each task splits its share into spill files, again and again by
further bits of the hash, until a share fits an open-addressing table that compares whole texts.
A group of copies is one entry of that table, however many rows it has.

Of equal texts the row with the largest doc_id stays; a null id is less than any other. Of repeated rows
(same id and text) one stays. Extra columns pass through ``drop_copies``. Empty tables give empty
results; very long texts only make shares split sooner.
"""

from __future__ import annotations

import pickle
import string
import tempfile
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from pairsieve.llm.texts import lower_ascii, spare
from pairsieve.runtime import bound_arrow, lean

#: Bytes of texts and rows that one table may hold before its share is split.
TABLE_BYTES = 48 << 20
#: Spill files of one split (a power of two) and the deepest split.
FAN_BITS, DEEPEST = 4, 12

_LOWER = bytes.maketrans(string.ascii_uppercase.encode(), string.ascii_lowercase.encode())


class ContentTable:
    """Open addressing with linear probing; one entry per distinct text.

    An entry is [hash, text, best key, rows, payload].
    """

    def __init__(self):
        self.slots, self.entries, self.bytes = [-1] * 1024, [], 0

    def add(self, entry: list) -> None:
        code, text = entry[0], entry[1]
        mask = len(self.slots) - 1
        at = (code ^ (code >> 29)) & mask
        while (k := self.slots[at]) >= 0:
            old = self.entries[k]
            if old[0] == code and old[1] == text:
                old[3] += entry[3]
                if entry[2] > old[2]:
                    old[2], old[4] = entry[2], entry[4]
                return
            at = (at + 1) & mask
        self.slots[at] = len(self.entries)
        self.entries.append(entry)
        self.bytes += 3 * len(text) + 400
        if 3 * len(self.entries) > 2 * len(self.slots):
            self.grow()

    def grow(self) -> None:
        self.slots = [-1] * (2 * len(self.slots))
        mask = len(self.slots) - 1
        for k, entry in enumerate(self.entries):
            at = (entry[0] ^ (entry[0] >> 29)) & mask
            while self.slots[at] >= 0:
                at = (at + 1) & mask
            self.slots[at] = k


class SpillFile:
    """Entries on the task's own disk; the file goes with the task."""

    def __init__(self):
        self.file, self.waiting = tempfile.TemporaryFile(), []

    def add(self, entry: list) -> None:
        self.waiting.append(entry)
        if len(self.waiting) >= 64:
            self.flush()

    def flush(self) -> None:
        pickle.dump(self.waiting, self.file, pickle.HIGHEST_PROTOCOL)
        self.waiting = []

    def read(self) -> Iterator[list]:
        self.flush()
        self.file.seek(0)
        try:
            while True:
                yield from pickle.load(self.file)
        except EOFError:
            self.file.close()


def grace(entries: Iterable[list], limit: int, depth: int = 0) -> Iterator[list]:
    """One entry per distinct text."""
    table, files = ContentTable(), None
    fan = (1 << FAN_BITS) - 1

    def route(entry):
        files[(entry[0] >> (FAN_BITS * depth)) & fan].add(entry)

    for entry in entries:
        if files:
            route(entry)
            continue
        table.add(entry)
        if table.bytes > limit and len(table.entries) > 1 and depth < DEEPEST:
            files = [SpillFile() for _ in range(fan + 1)]
            for held in table.entries:
                route(held)
            table = None
    if not files:
        yield from table.entries
        return
    for file in files:
        yield from grace(file.read(), limit, depth + 1)


def fold(entries: Iterable[list], limit: int) -> Iterator[list]:
    """Map-side: fold copies while they fit, and pass on what a full table holds."""
    table = ContentTable()
    for entry in entries:
        table.add(entry)
        if table.bytes > limit:
            yield from table.entries
            table = ContentTable()
    yield from table.entries


def _distinct(docs: DataFrame, text: str, order: str, limit: int) -> DataFrame:
    """One row per distinct text: the columns of its best row, then the hash and the number of copies under spare names."""
    spark = docs.sparkSession
    bound_arrow(spark)
    names = docs.columns
    code, rows = spare(names, "code"), spare(names, "rows")
    schema = T.StructType([*docs.schema.fields, *[T.StructField(n, T.LongType()) for n in (code, rows)]])
    arrow = to_arrow_schema(schema)
    at_text, at_order = names.index(text), names.index(order)

    def entries(batches):
        for batch in batches:
            columns = [c.to_pylist() for c in batch.columns]
            for *row, hashed, copies in zip(*columns):
                raw = (row[at_text] or "").encode().translate(_LOWER)
                best = (row[at_order] is not None, row[at_order] if row[at_order] is not None else 0)
                yield [hashed & 0xFFFFFFFFFFFFFFFF, raw, best, copies, row]

    def rows_of(found):
        waiting, size = [], 0
        for hashed, raw, _, copies, row in found:
            waiting.append((*row, hashed - (1 << 64) if hashed >> 63 else hashed, copies))
            size += len(raw) + 100
            if size > 4 << 20:
                yield batch_of(waiting)
                waiting, size = [], 0
        if waiting:
            yield batch_of(waiting)

    def batch_of(waiting):
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*waiting), arrow)], schema=arrow)

    start = docs.select(
        *[F.col(f"`{n}`") for n in names],
        F.xxhash64(lower_ascii(F.col(text))).alias(code),
        F.lit(1).cast("long").alias(rows),
    )
    folded = start.mapInArrow(lean(lambda b: rows_of(fold(entries(b), limit // 2))), schema)
    return folded.repartition(F.col(f"`{code}`")).mapInArrow(lean(lambda b: rows_of(grace(entries(b), limit))), schema)


def copy_groups(docs: DataFrame, text: str = "text", limit: int = TABLE_BYTES) -> DataFrame:
    """Per distinct text: sha (binary digest), keep_id, group_size."""
    found = _distinct(docs.select("doc_id", text), text, "doc_id", limit)
    sha = F.unhex(F.sha2(lower_ascii(F.col(text)), 256))
    return found.select(sha.alias("sha"), F.col("doc_id").alias("keep_id"), F.col(found.columns[-1]).alias("group_size"))


def verdicts(docs: DataFrame, text: str = "text", limit: int = TABLE_BYTES) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    Rows meet their group by the digest of the text in a join whose large keys Spark can split.
    """
    sha = F.unhex(F.sha2(lower_ascii(F.col(text)), 256))
    rows = docs.select("doc_id", sha.alias("sha")).groupBy("doc_id", "sha").agg(F.count(F.lit(1)).alias("n"))
    met = rows.join(copy_groups(docs, text, limit), "sha")
    best = F.col("doc_id").eqNullSafe(F.col("keep_id"))
    return met.select(
        "doc_id",
        "keep_id",
        "group_size",
        F.explode(F.transform(F.sequence(F.lit(1).cast("long"), F.col("n")), lambda k: best & (k == 1))).alias("kept"),
        F.lower(F.hex("sha")).alias("text_sha256"),
    )


def drop_copies(docs: DataFrame, text: str = "text", limit: int = TABLE_BYTES) -> DataFrame:
    """The rows that stay, with all their columns, in one shuffle of the texts distinct within a task."""
    return _distinct(docs, text, "doc_id", limit).select(*[F.col(f"`{n}`") for n in docs.columns])
