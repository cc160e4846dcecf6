"""Redundancy removal: near-duplicates by leave-one-out signatures, with the result of a sequential pass.

A sentence of N tokens has N signatures, the hashes of what is left when one token is taken out. In corpus order a
sentence stays if no earlier sentence that stays shares a signature with it. "Shares a signature" is
symmetric, so that is the lexicographically first maximal independent set of a graph, and rounds of
aggregations find it: a sentence that is first in all its buckets stays, sentences in a bucket of one
that stays go, and so on with the rest. Equal sentences share all signatures, so only the first of them can
stay: the others go before signatures are made, and a bucket holds distinct sentences alone. Buckets are only ever
aggregated to their minimum, so a bucket of any size is no burden on one task.

The hash of a token sequence is the sum of its word hashes times powers of a base (modulo 2^64), so that all signatures of a
sentence come from its running sums, in time linear in its length. Two bases and two word hashes make 128 bits, so chance
meetings stay rare at 10^12 signatures.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions import text as tx
from pairsieve.runtime import bound_arrow, cut, written

VARIANTS = ("leave_one_out", "with_full", "exact")


def stacked(pairs: DataFrame, lowercase: bool = False) -> DataFrame:
    """sid (2 * pair_id for the source, + 1 for the target), side and tokens; sid is the corpus order."""
    low = F.lower if lowercase else (lambda c: c)
    rows = pairs.select("pair_id", F.explode(F.array(
        F.struct(F.lit(0).alias("side"), F.col("src").alias("text")), F.struct(F.lit(1).alias("side"), F.col("tgt").alias("text"))
    )).alias("x"))
    text = tx.squeeze_ws(low(F.coalesce("x.text", F.lit(""))))
    return rows.select(
        (2 * F.col("pair_id") + F.col("x.side")).alias("sid"), F.col("x.side").alias("side"), text.alias("text")
    )


# Two odd 64-bit bases of the sequence hashes.
BASES = (0x9E3779B97F4A7C15, 0xD1B54A32D192ED03)


def sequence_hashes(words: np.ndarray, bounds: np.ndarray, variant: str, base: int) -> np.ndarray:
    """Signatures of all rows, one after another: per row one for each token left out, preceded by the whole (``with_full``),
    or the whole alone (``exact``). ``words``: 64-bit hashes of the tokens; ``bounds``: where rows begin and end."""
    sizes = np.diff(bounds)
    with np.errstate(over="ignore"):
        powers = np.cumprod(np.full(int(sizes.max(initial=0)) + 1, base, np.uint64), dtype=np.uint64)
        place = np.arange(len(words)) - np.repeat(bounds[:-1], sizes)
        terms = words.view(np.uint64) * powers[place]
        running = np.concatenate([np.zeros(1, np.uint64), np.cumsum(terms, dtype=np.uint64)])
        before = running[:-1] - np.repeat(running[bounds[:-1]], sizes)
        whole = running[bounds[1:]] - running[bounds[:-1]]
        behind = np.repeat(whole, sizes) - before - terms
        inverse = np.uint64(pow(base, -1, 1 << 64))
        left_out = before + behind * inverse
        # The number of tokens goes in, so that what a length leaves never meets another length by a null hash.
        full = (whole ^ sizes.astype(np.uint64)) * np.uint64(BASES[1])
        left_out = (left_out ^ np.repeat(sizes - 1, sizes).astype(np.uint64)) * np.uint64(BASES[1])
    if variant == "leave_one_out":
        return left_out
    if variant == "exact":
        return full
    out = np.empty(len(words) + len(sizes), np.uint64)
    firsts = bounds[:-1] + np.arange(len(sizes))
    rest = np.ones(len(out), bool)
    rest[firsts] = False
    out[firsts], out[rest] = full, left_out
    return out


def signatures(rows: DataFrame, variant: str = "leave_one_out", shared_sides: bool = True) -> DataFrame:
    """(v, h1, h2) of ``rows`` (v, text, side), each once per row; a blank text has none. Without ``shared_sides`` each side
    has a set of its own."""
    if variant not in VARIANTS:
        raise ValueError(f"variant must be one of {VARIANTS}")
    bound_arrow(rows.sparkSession)
    tokens = F.split("text", " ")
    salt = F.lit(0).cast("long") if shared_sides else F.xxhash64("side")

    def hashed(seed):
        return F.transform(tokens, lambda w: F.xxhash64(w, F.lit(seed))).alias(f"w{seed}")

    ready = rows.where("text IS NOT NULL AND text != ''").select("v", salt.alias("salt"), hashed(0), hashed(1))

    def hash_rows(batches):
        for batch in batches:
            columns = [batch.column("w0"), batch.column("w1")]
            bounds = columns[0].offsets.to_numpy().astype(np.int64)
            found = [
                sequence_hashes(c.values.slice(bounds[0], bounds[-1] - bounds[0]).to_numpy(zero_copy_only=False), bounds - bounds[0], variant, base)
                for c, base in zip(columns, BASES)
            ]
            sizes = np.diff(bounds)
            each = {"leave_one_out": sizes, "with_full": sizes + 1, "exact": np.ones_like(sizes)}[variant]
            row = np.repeat(np.arange(len(sizes)), each)
            found = [f ^ np.repeat(batch.column("salt").to_numpy().view(np.uint64), each) for f in found]
            # Once per row: neighbours that are equal tokens leave the same rest.
            order = np.lexsort((found[1], found[0], row))
            h1, h2, row = found[0][order], found[1][order], row[order]
            new = np.ones(len(row), bool)
            new[1:] = (np.diff(row) != 0) | (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])
            v = batch.column("v").take(pa.array(row[new]))
            yield pa.RecordBatch.from_arrays([v, pa.array(h1[new].view(np.int64)), pa.array(h2[new].view(np.int64))], ["v", "h1", "h2"])

    kind = rows.schema["v"].dataType.simpleString()
    return ready.mapInArrow(hash_rows, f"v {kind}, h1 long, h2 long")


def contested(sigs: DataFrame) -> DataFrame:
    """Signatures of buckets with two vertices or more; most buckets have one and leave here. ``sigs`` is read twice."""
    many = sigs.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("h1", "h2")
    return sigs.join(many, ["h1", "h2"], "left_semi")


def repeats(rows: DataFrame, shared_sides: bool = True) -> DataFrame:
    """(v): rows (v, text, side) whose text an earlier row has. Blank texts repeat nothing."""
    salt = F.lit(0) if shared_sides else F.xxhash64("side")
    hashed = rows.where("text IS NOT NULL AND text != ''").select("v", F.xxhash64("text", salt).alias("h1"), F.xxhash64("text", F.lit(7), salt).alias("h2"))
    first = hashed.groupBy("h1", "h2").agg(F.min("v").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1")
    return hashed.join(first, ["h1", "h2"]).where("v != first").select("v")


#: Live signatures that one task settles at the end, by the sequential pass itself.
LAST_ROWS = 200_000


def settled(live: DataFrame) -> DataFrame:
    """(v): the losers among few live signatures, by the sequential pass in one task."""

    def walk(batches):
        held = [[b.column(c).to_numpy(zero_copy_only=False) for c in ("v", "h1", "h2")] for b in batches]
        v, h1, h2 = (np.concatenate([np.zeros(0, np.int64), *x]) for x in (zip(*held) if held else ((), (), ())))
        order = np.argsort(v, kind="stable")
        v, keys = v[order], list(zip(h1[order].tolist(), h2[order].tolist()))
        starts = np.flatnonzero(np.concatenate([np.ones(min(1, len(v)), bool), v[1:] != v[:-1]]))
        seen, lost = set(), []
        for x, y in zip(starts, [*starts[1:], len(v)]):
            if any(k in seen for k in keys[x:y]):
                lost.append(v[x])
            else:
                seen.update(keys[x:y])
        yield pa.RecordBatch.from_arrays([pa.array(np.array(lost, np.int64))], ["v"])

    return live.select(F.col("v").cast("long").alias("v"), "h1", "h2").coalesce(1).mapInArrow(walk, "v long")


def greedy_losers(sigs: DataFrame) -> DataFrame:
    """(v): vertices that an earlier one which stays rules out, exactly as in a sequential pass.

    Every round decides at least the first undecided vertex of each connected part, and in practice nearly all; what a round
    leaves is written. Once LAST_ROWS signatures or fewer are live, one task walks them in order, so there is no
    bound on the rounds and nothing is ever left undecided.
    """
    live = written(contested(written(sigs, "signatures")), "live")
    lost = None
    while True:
        few = live.limit(LAST_ROWS + 1).count() <= LAST_ROWS
        if few:
            out = settled(live)
            return out if lost is None else lost.union(out)
        first = live.groupBy("h1", "h2").agg(F.min("v").alias("first"))
        marked = live.join(first, ["h1", "h2"])
        # Stays: first in each of its buckets.
        stay = marked.groupBy("v").agg(F.min((F.col("v") == F.col("first")).cast("int")).alias("all")).where("all = 1").select("v")
        stay = written(stay, "stay")
        taken = live.join(stay, "v", "left_semi").select("h1", "h2").distinct()
        out = live.join(taken, ["h1", "h2"], "left_semi").select("v").distinct().join(stay, "v", "left_anti")
        out = written(out, "out")
        lost = out if lost is None else lost.union(out)
        live = written(live.join(stay.union(out), "v", "left_anti"), "live")


def losers(rows: DataFrame, variant: str = "leave_one_out", shared_sides: bool = True) -> DataFrame:
    """(v): rows (v, text, side) that a sequential pass over v rejects; equal texts are met before signatures are made."""
    rows = written(rows, "vertices")
    again = written(repeats(rows, shared_sides), "repeats")
    return again.union(greedy_losers(signatures(rows.join(again, "v", "left_anti"), variant, shared_sides)))


def near_dedup(
    pairs: DataFrame,
    variant: str = "leave_one_out",
    unit: str = "sentence",
    shared_sides: bool = True,
    order: str | None = None,
    lowercase: bool = False,
    self_conflict: bool = True,
) -> DataFrame:
    """``pairs`` with ``redundant``.

    ``unit="sentence"``: each sentence is judged on its own, source before target, and a pair stays if both do.
    ``unit="pair"``: a pair adds and tests the signatures of both sides together; with ``self_conflict`` a
    pair whose own sides share a signature goes and adds nothing. ``order`` names a column to go by (largest
    first, ties by pair_id) in place of pair_id alone. Pair ids must be unique and not null.
    """
    if order is not None:
        from pairsieve.sources.views import numbered

        ranked = numbered(pairs.select("pair_id", (-F.col(order)).alias("__down")), "__down", "pair_id", name="__rank")
        ranks = ranked.select("pair_id", "__rank")
        inner = pairs.join(ranks, "pair_id")
        rows = stacked(inner.select(F.col("__rank").alias("pair_id"), "src", "tgt"), lowercase)
    else:
        rows = stacked(pairs.select("pair_id", "src", "tgt"), lowercase)
    if unit == "sentence":
        lost = losers(rows.withColumnRenamed("sid", "v"), variant, shared_sides).select(F.shiftright("v", 1).alias("key"))
    elif unit == "pair":
        by_pair = rows.select(F.shiftright("sid", 1).alias("v"), "side", "text")
        each = written(signatures(by_pair, variant, shared_sides), "pair-signatures")  # once per side
        sigs, own = each.distinct(), None
        if self_conflict and shared_sides:
            own = cut(each.groupBy("v", "h1", "h2").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("v").distinct())
            sigs = sigs.join(own, "v", "left_anti")
        lost = greedy_losers(sigs).select(F.col("v").alias("key"))
        if own is not None:
            lost = lost.union(own.select(F.col("v").alias("key")))
    else:
        raise ValueError("unit must be sentence or pair")
    lost = lost.distinct()
    if order is not None:
        lost = lost.join(ranks, lost["key"] == ranks["__rank"]).select(F.col("pair_id").alias("key"))
    return pairs.join(lost.withColumn("__lost", F.lit(True)), pairs["pair_id"] == F.col("key"), "left").select(
        *pairs.columns, F.col("__lost").isNotNull().alias("redundant")
    )


def exact_dedup(pairs: DataFrame, unit: str = "sentence") -> DataFrame:
    """The plain baseline: ``pairs`` with ``redundant`` by whole-sentence (or whole-pair) hashes, first one stays.

    Sentences: in one pass a sentence stays unless an equal one came before, on either side. One aggregation.
    """
    if unit == "pair":
        whole = F.struct(*[F.xxhash64("src", "tgt", F.lit(seed)) for seed in (1, 2)], F.col("src").isNull(), F.col("tgt").isNull())
        keyed = pairs.withColumn("__key", whole)
        first = keyed.groupBy("__key").agg(F.min("pair_id").alias("__first"))
        return keyed.join(first, "__key").select(*pairs.columns, (F.col("pair_id") != F.col("__first")).alias("redundant"))
    rows = stacked(pairs.select("pair_id", "src", "tgt")).where("text != ''")
    hashed = rows.select("sid", F.xxhash64("text").alias("h1"), F.xxhash64("text", F.lit(7)).alias("h2"))
    first = hashed.groupBy("h1", "h2").agg(F.min("sid").alias("first"))
    lost = hashed.join(first, ["h1", "h2"]).where("sid != first").select(F.shiftright("sid", 1).alias("key")).distinct()
    return pairs.join(lost.withColumn("__lost", F.lit(True)), pairs["pair_id"] == F.col("key"), "left").select(
        *pairs.columns, F.col("__lost").isNotNull().alias("redundant")
    )


def allpairs_baseline(pairs: DataFrame, max_dist: int = 1, most: int = 2000) -> DataFrame:
    """The quadratic comparison that signatures replace: (a, b) sentence ids within a word distance. For tests: it
    refuses more than ``most`` pairs."""
    if pairs.limit(most + 1).count() > most:
        raise ValueError(f"the quadratic baseline takes {most} pairs at most")
    rows = stacked(pairs).select("sid", F.split("text", " ").alias("w"))
    a, b = rows.toDF("a", "wa"), rows.toDF("b", "wb")
    near = tx.word_distance(F.col("wa"), F.col("wb"), max_dist) >= 0
    return a.join(b, F.col("a") < F.col("b")).where(near).select("a", "b")


def near_dedup_batch(batch: DataFrame, store: DataFrame | None, variant: str = "leave_one_out") -> tuple[DataFrame, DataFrame]:
    """(batch with ``redundant``, new signatures): a batch against the stored signatures of all earlier ones.

    A sentence that meets a stored signature goes and adds none; the others are judged among themselves. Batches in
    order give the result of one pass over everything.
    """
    rows = stacked(batch.select("pair_id", "src", "tgt")).withColumnRenamed("sid", "v")
    sigs = written(signatures(rows, variant), "batch-signatures")
    old = sigs.select("v").limit(0) if store is None else sigs.join(store, ["h1", "h2"], "left_semi").select("v").distinct()
    old = cut(old)
    fresh = sigs.join(old, "v", "left_anti")
    lost = cut(old.union(greedy_losers(fresh)).distinct())
    added = sigs.join(lost, "v", "left_anti").select("h1", "h2").distinct()
    keys = lost.select(F.shiftright("v", 1).alias("key")).distinct().withColumn("__lost", F.lit(True))
    judged = batch.join(keys, batch["pair_id"] == F.col("key"), "left")
    return judged.select(*batch.columns, F.col("__lost").isNotNull().alias("redundant")), added


def dedup_cost(pairs: DataFrame, variant: str = "leave_one_out") -> DataFrame:
    """One row: sentences, signatures, contested signatures, and the comparisons of the quadratic form avoided."""
    rows = stacked(pairs).withColumnRenamed("sid", "v")
    sigs = written(signatures(rows, variant), "signatures")
    n = rows.agg(F.count(F.lit(1)).alias("sentences"))
    s = sigs.agg(F.count(F.lit(1)).alias("signatures"))
    c = contested(sigs).agg(F.count(F.lit(1)).alias("contested"))
    one = n.crossJoin(s).crossJoin(c)  # three single rows
    return one.withColumn("comparisons_avoided", F.floor(F.col("sentences") * (F.col("sentences") - 1) / 2))
