"""Word-translation lexicon with uniform alignments, trained by expectation-maximisation, and its scores.

Training numbers the words and keeps a pair as the numbers of its words. While the lexicon has BROADCAST_ROWS entries at most, an
iteration is one job: every task adds up the expected counts of its pairs in arrays, and the table goes to the tasks as an
array. A larger lexicon stays in tables: rows (pair, f, e, multiplicities) stand for all alignments of a pair, and an iteration
is a join with the table, a sum within pairs and a sum per word pair. The null source word is the empty string.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.runtime import at_once, bound_arrow, dealt, lean, written

NULL_WORD = ""
#: Rows of a lexicon that may be broadcast; a larger one is joined by shuffle.
BROADCAST_ROWS = 2_000_000
#: Words of a lexicon that tasks hold to score pairs.
HELD_WORDS = 500_000
#: Expected counts that a task of the first iteration gathers before it adds up those of one entry.
GATHERED = 4_000_000
#: Pairs of words that a task scores at once.
CELLS = 1_000_000


def _tokens(col: str, null: bool) -> Column:
    tokens = F.array_remove(F.split(F.trim(F.coalesce(F.col(col), F.lit(""))), r"\s+"), "")
    return F.concat(F.array(F.lit(NULL_WORD)), tokens) if null else tokens


def _counts(pairs: DataFrame, col: str, word: str, n: str, null: bool) -> DataFrame:
    words = pairs.select("pair_id", F.explode(_tokens(col, null)).alias(word))
    return words.groupBy("pair_id", word).agg(F.count(F.lit(1)).alias(n))


def cooccurrence(pairs: DataFrame, src: str = "src", tgt: str = "tgt", null: bool = True) -> DataFrame:
    """(pair_id, f, e, nf, ne): distinct words of both sides of each pair, a sentence long at most on each side."""
    return _counts(pairs, src, "f", "nf", null).join(_counts(pairs, tgt, "e", "ne", False), "pair_id")


def train(
    pairs: DataFrame, src: str = "src", tgt: str = "tgt", iters: int = 5, null: bool = True, min_prob: float = 1e-6, trace: bool = False
):
    """(f, e, t): t(e given f) after ``iters`` iterations from a uniform start; with ``trace`` also the
    log-likelihoods before each iteration and at the end, which never fall. Entries under ``min_prob`` go at the end."""
    if iters and not trace:
        table = _train_in_arrays(pairs, src, tgt, iters, null)
        if table is not None:
            return table.where(F.col("t") >= min_prob)
    rows = written(cooccurrence(pairs, src, tgt, null), "cooccurrence")
    kinds = max(1, rows.select("e").distinct().count())
    lengths = rows.groupBy("pair_id", "f").agg(F.first("nf").alias("nf")).groupBy("pair_id").agg(F.sum("nf").alias("j"))
    table, history = None, []
    for _ in range(iters):
        weighed = _weighed(rows, table, kinds)
        if trace:
            history.append(_likelihood(weighed, lengths))
        share = weighed.select("f", "e", (F.col("nf") * F.col("ne") * F.col("t") / F.col("z")).alias("c"))
        counts = written(share.groupBy("f", "e").agg(F.sum("c").alias("c")), "expected-counts")
        sums = counts.groupBy("f").agg(F.sum("c").alias("total"))
        table = written(counts.join(sums, "f").select("f", "e", (F.col("c") / F.col("total")).alias("t")), "lexicon")
    if table is None:
        table = rows.select("f", "e").distinct().withColumn("t", F.lit(1.0 / kinds))
    if trace:
        history.append(_likelihood(_weighed(rows, table, kinds), lengths))
    table = table.where(F.col("t") >= min_prob)
    return (table, history) if trace else table


def _outer(batch, kinds: int):
    """Of a batch of numbered pairs, all cells (pair, e, f), the f of one e side by side: the entry (f * kinds + e), nf, ne, the first
    cell of each e, and the number of cells of each e."""
    (fs, nf, f_at), (es, ne, e_at) = (
        (c.flatten().field("id").to_numpy(), c.flatten().field("n").to_numpy(), np.diff(c.offsets.to_numpy()))
        for c in (batch.column("f"), batch.column("e"))
    )
    width = np.repeat(f_at, e_at)  # per e: the source words of its pair
    first = np.cumsum(width) - width
    begin = np.repeat(np.cumsum(f_at) - f_at, e_at)
    f = np.arange(int(width.sum())) - np.repeat(first - begin, width)
    return fs[f] * kinds + np.repeat(es, width), nf[f], np.repeat(ne, width), first, width


def _train_in_arrays(pairs: DataFrame, src: str, tgt: str, iters: int, null: bool) -> DataFrame | None:
    """(f, e, t), or None where words or entries are more than BROADCAST_ROWS."""
    spark = pairs.sparkSession
    bound_arrow(spark)
    words = pairs.select("pair_id", F.explode(F.array(
        F.struct(F.lit("f").alias("side"), _tokens(src, null).alias("w")), F.struct(F.lit("e").alias("side"), _tokens(tgt, False).alias("w"))
    )).alias("x")).select("pair_id", "x.side", F.explode("x.w").alias("word"))
    distinct = words.select("word").distinct().limit(BROADCAST_ROWS + 1)
    # Numbered from 0 in one task, BROADCAST_ROWS at most.
    numbers = written(distinct.coalesce(1).select("word", F.monotonically_increasing_id().alias("id")), "word-numbers", compact=False)
    kinds = max(1, numbers.count())
    if kinds > BROADCAST_ROWS:
        return None
    counted = words.join(numbers, "word").groupBy("pair_id", "side", "id").agg(F.count(F.lit(1)).alias("n"))
    cells = {s: F.collect_list(F.when(F.col("side") == s, F.struct("id", "n"))).alias(s) for s in ("f", "e")}  # a sentence long at most
    coded = counted.groupBy("pair_id").agg(*cells.values()).where("size(f) > 0 AND size(e) > 0")
    coded = written(coded.select("f", "e").repartition(spark.sparkContext.defaultParallelism), "numbered-pairs", compact=False)
    entries = chance = None
    for turn in range(iters):
        sent = spark.sparkContext.broadcast((entries, chance))

        def expect(batches, sent=sent):
            entries, chance = sent.value
            totals = None if entries is None else np.zeros(len(entries))
            held, waiting = [], 0

            def settled():
                keys, place = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
                return [(keys, np.bincount(place, np.concatenate([c for _, c in held]), len(keys)))]

            for batch in batches:
                key, nf, ne, first, width = _outer(batch, kinds)
                if not len(key):
                    continue
                at = None if entries is None else np.searchsorted(entries, key)
                weight = nf * (1.0 if entries is None else chance[at])
                share = weight * ne / np.repeat(np.add.reduceat(weight, first), width)
                if entries is not None:
                    totals += np.bincount(at, share, len(entries))
                    continue
                held.append((key, share))
                waiting += len(key)
                if waiting > GATHERED:
                    held = settled()
                    waiting = 0
            if held:
                found = settled()[0]
            elif totals is None:
                return
            else:
                found = entries[totals > 0], totals[totals > 0]
            for k in range(0, len(found[0]), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(x[k : k + 100_000]) for x in found], ["k", "c"])

        counts = coded.mapInArrow(expect, "k long, c double").groupBy("k").agg(F.sum("c").alias("c"))
        if turn == iters - 1:
            break
        got = counts.limit(BROADCAST_ROWS + 1).toArrow()
        if got.num_rows > BROADCAST_ROWS:
            return None
        order = np.argsort(got.column("k").to_numpy())
        entries, c = got.column("k").to_numpy()[order], got.column("c").to_numpy()[order]
        chance = c / np.bincount(entries // kinds, c)[entries // kinds]
    counts = written(counts, "expected-counts")
    named = counts.select(F.expr(f"k div {kinds}").alias("fk"), (F.col("k") % kinds).alias("ek"), "c")
    sums = named.groupBy("fk").agg(F.sum("c").alias("total"))
    f, e = numbers.toDF("f", "fk"), numbers.toDF("e", "ek")
    table = named.join(sums, "fk").join(f, "fk").join(e, "ek")
    return written(table.select("f", "e", (F.col("c") / F.col("total")).alias("t")), "lexicon")


def _weighed(rows: DataFrame, table: DataFrame | None, kinds: int) -> DataFrame:
    """Rows with t and z, the sum of t over the source words of the pair."""
    met = rows.withColumn("t", F.lit(1.0 / kinds)) if table is None else rows.join(table, ["f", "e"])
    within = Window.partitionBy("pair_id", "e")  # the source words of one pair
    return met.withColumn("z", F.sum(F.col("nf") * F.col("t")).over(within))


def _likelihood(weighed: DataFrame, lengths: DataFrame) -> float:
    each = weighed.groupBy("pair_id", "e").agg(F.first("ne").alias("ne"), F.first("z").alias("z"))
    total = each.join(lengths, "pair_id").agg(F.sum(F.col("ne") * F.log(F.col("z") / F.col("j")))).first()[0]
    return float(total or 0.0)


def score(pairs: DataFrame, table: DataFrame, src: str = "src", tgt: str = "tgt", out: str = "lp_lex_s2t", floor: float = 1e-7, null: bool = True) -> DataFrame:
    """(pair_id, out): log probability of the target side given the source side; unseen pairs of words have ``floor`` in all.

    A lexicon of BROADCAST_ROWS entries and HELD_WORDS words at most goes to the tasks as arrays, and a pair is scored where it
    is. With a larger one, source words are joined with the lexicon rows.
    """
    held = _held(table)
    logs = _joined_logs(pairs, table, src, tgt, floor, null) if held is None else _held_logs(pairs, held, src, tgt, floor, null)
    return logs.select("pair_id", (F.col("l") - F.col("i") * F.log(F.col("j") + F.lit(1 if null else 0))).alias(out))


def _held(table: DataFrame) -> tuple | None:
    """(words, keys, t): key = number of f * words + number of e, in order; None for a large lexicon."""
    got = table.select("f", "e", F.col("t").cast("double").alias("t")).where("f IS NOT NULL AND e IS NOT NULL").limit(BROADCAST_ROWS + 1).toArrow().combine_chunks()
    if got.num_rows > BROADCAST_ROWS:
        return None
    both = pa.chunked_array([*got.column("f").chunks, *got.column("e").chunks], pa.string()).combine_chunks().dictionary_encode()
    if len(both.dictionary) > HELD_WORDS:
        return None
    code = both.indices.to_numpy().astype(np.int64)
    keys, place = np.unique(code[: got.num_rows] * len(both.dictionary) + code[got.num_rows :], return_inverse=True)
    return both.dictionary.to_pylist(), keys, np.bincount(place, got.column("t").fill_null(0.0).to_numpy(), len(keys))


def _held_logs(pairs: DataFrame, held: tuple, src: str, tgt: str, floor: float, null: bool) -> DataFrame:
    """(pair_id, l, i, j) by arrays; see ``_joined_logs``."""
    bound_arrow(pairs.sparkSession)
    sent = pairs.sparkSession.sparkContext.broadcast(held)

    def run(batches):
        words, keys, t = sent.value
        number, kinds = {w: k for k, w in enumerate(words)}, len(words)
        # One more entry for what the lexicon does not have.
        keys, t = np.append(keys, np.iinfo(np.int64).max), np.append(t, 0.0)

        def numbered(column):
            coded = column.flatten().dictionary_encode()
            ids = np.fromiter((number.get(w, -1) for w in coded.dictionary.to_pylist()), np.int64, len(coded.dictionary))
            return ids[coded.indices.to_numpy()], np.diff(column.offsets.to_numpy())

        for batch in batches:
            (f, f_at), (e, e_at) = numbered(batch.column("f")), numbered(batch.column("e"))
            width = np.repeat(f_at, e_at)  # per target word: the source words of its pair
            begin = np.repeat(np.cumsum(f_at) - f_at, e_at)
            ends, z, x = np.cumsum(width), np.empty(len(e)), 0
            while x < len(e):  # by stretches of whole target words
                y = max(x + 1, int(np.searchsorted(ends, ends[x] - width[x] + CELLS, "right")))
                n = width[x:y]
                first = np.cumsum(n) - n
                fs, es = f[np.arange(int(n.sum())) - np.repeat(first - begin[x:y], n)], np.repeat(e[x:y], n)
                key = np.where((fs < 0) | (es < 0), -1, fs * kinds + es)
                at = np.searchsorted(keys, key)
                z[x:y] = np.add.reduceat(np.where(keys[at] == key, t[at], 0.0), first)
                x = y
            row = np.repeat(np.arange(batch.num_rows), e_at)
            logs = np.bincount(row, np.log(np.maximum(z, floor)), batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column("pair_id"), pa.array(logs), pa.array(e_at.astype(np.int64)), batch.column("j")], ["pair_id", "l", "i", "j"])

    ready = pairs.select("pair_id", _tokens(src, null).alias("f"), _tokens(tgt, False).alias("e"), _size(src).alias("j"))
    kind = pairs.schema["pair_id"].dataType.simpleString()
    ready = dealt(ready.where("pair_id IS NOT NULL AND size(f) > 0 AND size(e) > 0"), "pair_id")
    return ready.mapInArrow(lean(run), f"pair_id {kind}, l double, i long, j int")


def _size(src: str) -> Column:
    return F.size(F.array_remove(F.split(F.trim(F.col(src)), r"\s+"), ""))


def _joined_logs(pairs: DataFrame, table: DataFrame, src: str, tgt: str, floor: float, null: bool) -> DataFrame:
    """(pair_id, l, i, j): the sum of logs over the target words, their number and that of the source words."""
    small = table.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    rows = cooccurrence(pairs, src, tgt, null)
    met = rows.join(F.broadcast(table) if small else table, ["f", "e"], "left")
    each = met.groupBy("pair_id", "e").agg(F.first("ne").alias("ne"), F.sum(F.col("nf") * F.coalesce("t", F.lit(0.0))).alias("z"))
    logs = each.groupBy("pair_id").agg(
        F.sum(F.col("ne") * F.log(F.greatest("z", F.lit(floor)))).alias("l"), F.sum("ne").alias("i")
    )
    return logs.join(pairs.select("pair_id", _size(src).alias("j")), "pair_id")


def train_both(pairs: DataFrame, **how) -> tuple[DataFrame, DataFrame]:
    """Lexicons source to target and target to source."""
    return tuple(at_once(lambda sides: train(pairs, *sides, **how), (("src", "tgt"), ("tgt", "src"))))


def score_both(pairs: DataFrame, s2t: DataFrame, t2s: DataFrame, floor: float = 1e-7) -> DataFrame:
    """``pairs`` with lp_lex_s2t and lp_lex_t2s."""
    one = score(pairs, s2t, "src", "tgt", "lp_lex_s2t", floor)
    two = score(pairs, t2s, "tgt", "src", "lp_lex_t2s", floor)
    return pairs.join(one, "pair_id", "left").join(two, "pair_id", "left")


def retrain(curated: DataFrame, ranked: DataFrame, k: int = 500_000, **how) -> tuple[DataFrame, DataFrame]:
    """Lexicons of the curated pairs and the ``k`` best of ``ranked`` (pair_id, src, tgt, score)."""
    best = ranked.orderBy(F.desc("score"), "pair_id").limit(k).select("pair_id", "src", "tgt")
    shifted = best.withColumn("pair_id", -1 - F.col("pair_id"))  # ids of the two corpora may meet
    return train_both(curated.select("pair_id", "src", "tgt").union(shifted), **how)
