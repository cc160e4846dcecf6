"""Column expressions on texts that several operators share."""

from __future__ import annotations

import string

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: White space of the contracts: blank and the control characters from tab to carriage return.
BLANK = r"[\x20\x09-\x0D]+"


def lower_ascii(text: Column) -> Column:
    """A-Z in lower case, every other character as it is. Null is empty."""
    return F.translate(F.coalesce(text, F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def words_of(text: Column) -> Column:
    """Maximal runs without white space, in order. Null gives none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), BLANK), "")


def split_words(text: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """``words_of(lower_ascii(text))`` inside a worker: all words, and where those of each row begin, with the end."""
    trimmed = pc.ascii_trim_whitespace(pc.ascii_lower(text.cast(pa.string()).fill_null("")))
    split = pc.ascii_split_whitespace(trimmed)
    words, sizes = split.flatten(), np.diff(split.offsets.to_numpy().astype(np.int64))
    void = pc.binary_length(trimmed).to_numpy(zero_copy_only=False) == 0  # one empty word each
    if void.any():
        sizes, words = np.where(void, 0, sizes), words.filter(pc.greater(pc.binary_length(words), 0))
    return words, np.concatenate([[0], np.cumsum(sizes)])


def stretches(batches, column: str, size: int):
    """The rows of Arrow batches in batches of about ``size`` bytes of a text column, of one row at least."""
    held, used = [], 0
    for batch in batches:
        ends = np.cumsum(pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64) + 16)
        row, before = 0, 0
        while row < batch.num_rows:
            end = int(np.searchsorted(ends, before + size - used, "right"))
            if end == batch.num_rows:
                held.append(batch.slice(row))
                used += int(ends[-1]) - before
                break
            end = max(end, row if held else row + 1)
            yield pa.concat_batches([*held, batch.slice(row, end - row)])
            held, used, row, before = [], 0, end, int(ends[end - 1]) if end else 0
    if held:
        yield pa.concat_batches(held)


def id_share(doc_id: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; null ids give 0."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % parts, F.lit(0))


def frequent_rows(words: DataFrame, size: Column, limit: int) -> pa.Table:
    """Rows of a table of words (with a count ``n``) on the driver: the most frequent that fit ``limit``.

    A histogram by powers of two of the count (at most 64 rows) sets the least count, so what
    reaches the driver is bounded whatever the vocabulary.
    """
    tiers = (
        words.groupBy(F.floor(F.log2("n")).cast("int").alias("tier"))
        .agg(F.sum(size).alias("bytes"))
        .orderBy(F.desc("tier"))
        .collect()
    )
    least, used = None, 0
    for row in tiers:
        used += row["bytes"]
        if used > limit:
            break
        least = 1 << row["tier"]
    return words.where(F.col("n") >= least if least is not None else F.lit(False)).toArrow()


def spare(taken: list[str], stem: str) -> str:
    """A column name that none of the taken ones equals."""
    lower = {c.lower() for c in taken}
    while stem.lower() in lower:
        stem += "_"
    return stem


def checked_broadcast(side: DataFrame, rows: int = 100_000, size: Column | None = None, most: int = 64 << 20) -> DataFrame:
    """The side marked for broadcast if it has at most ``rows`` rows and ``most`` bytes by the expression ``size``; as it
    is beyond that, for a join by shuffle whose large keys Spark splits."""
    head = side.limit(rows + 1).agg(F.count(F.lit(1)), F.sum(size if size is not None else F.lit(0))).first()
    return F.broadcast(side) if head[0] <= rows and (head[1] or 0) <= most else side
