"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features of a text are the hashed words, pairs of neighbours and pairs with one word between, each counted
once. FTRL-proximal learning has a rate for each coordinate, and its L1 term leaves most weights at zero,
so the model is a short list of (index, weight) of at most 2**BITS entries, which is broadcast.

Learning uses a bounded sample of labelled rows: in the order of a hash of the id, TRAIN_ROWS at most and those whose
features come to TRAIN_FEATURES at most, so what the learning task holds is bounded however long texts are; scoring reads
every row and the whole text, very long ones in stretches of whole rows. Null and empty texts get the score of the bias alone.
Repeated rows get equal scores; ties of the hash go by the id. Rows with a null id are scored and count as not held out. Extra columns are ignored
by ``scored`` and kept by ``drop_toxic``. Without labelled rows of both kinds every score is the
share of label 1 (0 without any). Empty tables give empty results.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairsieve.llm.texts import id_share, spare
from pairsieve.runtime import bound_arrow, lean, trim, written

BITS = 20
#: Most labelled rows that the model learns from.
TRAIN_ROWS = 16_000
#: Most features of all rows that the model learns from (four bytes each), the first row always included.
TRAIN_FEATURES = 64_000_000
EPOCHS, ALPHA, BETA, L2 = 6, 1.0, 1.0, 0.1
#: L1 in units of the square root of the sample's rows, as the sums that it holds against grow like that.
L1_UNIT = 0.1
#: A coordinate takes part from so many documents of the sample on.
LEAST_DOCS = 3
REJECT_AT = 0.7

_PAIR, _SKIP = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F  # odd multipliers that mix two hashes


def word_hashes(text):
    """Hashes of the lower-cased letter and digit runs of a text."""
    words = F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")
    return F.transform(words, lambda w: F.xxhash64(w))


def features(values: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(owner, index) of all feature occurrences of the rows' words."""
    h = values.view(np.uint64)
    with np.errstate(over="ignore"):
        parts = [(owner, h ^ (h >> np.uint64(29)))]
        for gap, factor in ((1, _PAIR), (2, _SKIP)):
            if len(h) > gap:
                mixed = (h[:-gap] * np.uint64(factor)) ^ (h[gap:] >> np.uint64(7)) ^ h[gap:]
                mixed = (mixed ^ (mixed >> np.uint64(31))) * np.uint64(_PAIR)
                inside = owner[:-gap] == owner[gap:]
                parts.append((owner[:-gap][inside], (mixed ^ (mixed >> np.uint64(33)))[inside]))
    owners = np.concatenate([o for o, _ in parts])
    return owners, (np.concatenate([x for _, x in parts]) & np.uint64((1 << BITS) - 1)).astype(np.int64)


class Ftrl:
    """FTRL-proximal state; the bias is coordinate 2**BITS and has no L1 term."""

    def __init__(self, l1: float):
        self.l1, self.z, self.n = l1, np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, l1 = self.z[at], np.where(at == 1 << BITS, 0.0, self.l1)
        return np.where(
            np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((BETA + np.sqrt(self.n[at])) / ALPHA + L2)
        )

    def learn(self, at: np.ndarray, label: int) -> None:
        w = self.weights(at)
        g = 1 / (1 + math.exp(-max(-35.0, min(35.0, w.sum())))) - label
        grown = np.sqrt(self.n[at] + g * g)
        self.z[at] += g - (grown - np.sqrt(self.n[at])) / ALPHA * w
        self.n[at] += g * g


def learned(batches):
    """(at, w) of the model that the rows (id, label, at) of all batches make; features are held about once."""
    trim()
    held, docs_with = [], np.zeros(1 << BITS, np.int32)
    for batch in batches:
        lists = batch.column("at")
        bounds, values = lists.offsets.to_numpy(), lists.values.to_numpy()
        docs_with += np.bincount(values[bounds[0] : bounds[-1]], minlength=1 << BITS).astype(np.int32)  # once in a row
        held.append((batch.column("id").to_pylist(), batch.column("label").to_pylist(), bounds, values))
        del batch, lists, bounds, values
    rows, bias = [], np.array([1 << BITS], np.int32)
    held.reverse()
    while held:  # a batch goes once its rows have their own features
        ids, labels, bounds, values = held.pop()
        at = None
        for id_, label, x, y in zip(ids, labels, bounds[:-1], bounds[1:]):
            at = values[x:y]
            rows.append((id_, label, int(y - x), np.concatenate([at[docs_with[at] >= LEAST_DOCS], bias])))
        del ids, labels, bounds, values, at
    rows.sort(key=lambda r: (r[0] * 2654435761 % (1 << 32), r[0], r[2]))
    model = Ftrl(L1_UNIT * math.sqrt(len(rows)))
    positive = sum(r[1] for r in rows)
    if 0 < positive < len(rows):
        for _ in range(EPOCHS):
            for _, label, _, at in rows:
                model.learn(at, label)
        rows.clear()
        all_of = range(0, (1 << BITS) + 1, 1 << 16)
        w = np.concatenate([model.weights(np.arange(x, min(x + (1 << 16), (1 << BITS) + 1))) for x in all_of])
    else:
        w = np.zeros((1 << BITS) + 1)
        w[-1] = 35.0 if positive else -35.0
    kept = np.flatnonzero(w)
    if not len(kept) or kept[-1] != 1 << BITS:
        kept = np.append(kept, 1 << BITS)
    yield pa.RecordBatch.from_arrays([pa.array(kept), pa.array(w[kept])], ["at", "w"])


def train(docs: DataFrame, labels: DataFrame, text: str = "text", held_out_share: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """(indices, weights) of the model: non-zero coordinates, the bias last.

    The ids of the sample are broadcast (TRAIN_ROWS at most); one task learns from its rows.
    """
    spark = docs.sparkSession
    bound_arrow(spark)
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    known = known.where(id_share(F.col("doc_id"), 3) != held_out_share)
    sample = (
        known.groupBy("doc_id").agg(F.max("toxic").alias("label"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(TRAIN_ROWS)
        .withColumnRenamed("doc_id", "id")
    )
    texts = docs.select("doc_id", word_hashes(F.col(text)).alias("h"))
    rows = texts.join(F.broadcast(sample), F.col("doc_id") == F.col("id")).select("id", F.col("label").cast("int"), "h")

    def compact(batches):
        for batch in batches:
            lists = batch.column("h")
            bounds = lists.offsets.to_numpy().astype(np.int64)
            values = lists.values.to_numpy(zero_copy_only=False)
            found = []
            for x, y in zip(bounds[:-1], bounds[1:]):
                found.append(np.unique(features(np.array(values[x:y]), np.zeros(y - x, np.int64))[1]).astype(np.int32))
            lists = pa.ListArray.from_arrays(
                pa.array(np.concatenate([[0], np.cumsum([len(f) for f in found])]).astype(np.int32)),
                pa.array(np.concatenate([*found, np.zeros(0, np.int32)])),
            )
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("label"), lists], ["id", "label", "at"])

    packed = written(rows.mapInArrow(lean(compact), "id long, label int, at array<int>"), "toxicity-sample")
    order = [F.xxhash64("id").alias("h"), F.col("id"), F.size("at").alias("n")]
    used, last = 0, None
    for r in packed.select(*order).orderBy("h", "id", "n").limit(TRAIN_ROWS).collect():  # three numbers a row
        used += r["n"]
        if last is not None and used > TRAIN_FEATURES:
            break
        last = (r["h"], r["id"])
    if last is None:
        return np.array([1 << BITS]), np.array([-35.0])
    within = (F.xxhash64("id") < last[0]) | ((F.xxhash64("id") == last[0]) & (F.col("id") <= last[1]))
    packed = packed.where(within).coalesce(1)  # read where they lie; the learner orders them
    model = packed.mapInArrow(lean(learned), "at long, w double").toArrow()
    if not model.num_rows:
        return np.array([1 << BITS]), np.array([-35.0])
    return model["at"].to_numpy(), model["w"].to_numpy()


def scored(docs: DataFrame, model: tuple[np.ndarray, np.ndarray], text: str = "text", keep: list[str] | None = None, out: str = "score") -> DataFrame:
    """The score of every row as column ``out`` beside the columns ``keep`` (doc_id alone by default)."""
    spark = docs.sparkSession
    bound_arrow(spark)
    keep = keep or ["doc_id"]
    shared = spark.sparkContext.broadcast((model[0].astype(np.int32), model[1].astype(np.float64)))
    ready = docs.select(*[F.col(f"`{c}`") for c in keep], word_hashes(F.col(text)).alias(spare(keep, "h")))
    schema = T.StructType([*ready.schema.fields[:-1], T.StructField(out, T.DoubleType())])

    def score(batches):
        at, w = shared.value
        dense = np.zeros((1 << BITS) + 1)
        dense[at] = w
        for batch in batches:
            lists = batch.columns[-1]
            bounds = lists.offsets.to_numpy().astype(np.int64)
            values = lists.values.to_numpy(zero_copy_only=False)
            sums = np.full(len(lists), dense[-1])
            row = 0
            while row < len(lists):  # about a million words at a time
                end = max(row + 1, int(np.searchsorted(bounds, bounds[row] + (1 << 20), "right")) - 1)
                part = np.array(values[bounds[row] : bounds[end]])
                owner = np.repeat(np.arange(row, end), np.diff(bounds[row : end + 1]))
                owners, index = features(part, owner)
                live = dense[index] != 0
                once = np.unique((owners[live] << (BITS + 1)) | index[live])
                sums += np.bincount(once >> (BITS + 1), dense[once & ((1 << (BITS + 1)) - 1)], minlength=len(lists))
                row = end
            scores = 1 / (1 + np.exp(-np.clip(sums, -35, 35)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(scores)], schema.names)

    return ready.mapInArrow(lean(score), schema)


def drop_toxic(docs: DataFrame, labels: DataFrame, text: str = "text", at: float = REJECT_AT) -> DataFrame:
    """The rows whose score is under ``at``, with all their columns."""
    names = docs.columns
    out = spare(names, "score")
    return scored(docs, train(docs, labels, text), text, names, out).where(F.col(out) < at).select(*[F.col(f"`{n}`") for n in names])
