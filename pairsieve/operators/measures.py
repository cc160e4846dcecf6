"""Cost and accuracy measures of filters, rankings and translations."""

from __future__ import annotations

from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.functions import text as tx
from pairsieve.runtime import bound_arrow, written


def bleu(df: DataFrame, hyp: str = "hyp", ref: str = "ref", n: int = 4, key: str = "seg_id") -> DataFrame:
    """One row: p1..pn (clipped precisions), bp and bleu in percent, over the whole set, cased.

    N-grams of both sides are counted per segment and met by an equi-join; one aggregation adds up.
    """

    def grams(col, name):
        words = df.select(key, F.split(F.trim(F.coalesce(F.col(col), F.lit(""))), r"\s+").alias("w"))
        words = words.select(key, F.array_remove("w", "").alias("w"))
        spans = F.flatten(F.transform(
            F.sequence(F.lit(1), F.lit(n)),
            lambda k: F.when(F.size("w") >= k, F.transform(
                F.sequence(F.lit(1), F.size("w") - k + 1), lambda i: F.struct(k.alias("k"), F.array_join(F.slice("w", i, k), " ").alias("g"))
            )).otherwise(F.array().cast("array<struct<k:int,g:string>>")),
        ))
        return words.select(key, F.explode(spans).alias("x")).groupBy(key, "x.k", "x.g").agg(F.count(F.lit(1)).alias(name))

    both = grams(hyp, "h").join(grams(ref, "r"), [key, "k", "g"], "left")
    sums = both.groupBy("k").agg(F.sum("h").alias("total"), F.sum(F.least("h", F.coalesce("r", F.lit(0)))).alias("hit"))
    sizes = df.agg(F.sum(tx.n_tokens(F.col(hyp))).alias("nh"), F.sum(tx.n_tokens(F.col(ref))).alias("nr"))
    precisions = [F.coalesce(F.max(F.when(F.col("k") == k, F.col("hit") / F.col("total"))), F.lit(0.0)).alias(f"p{k}") for k in range(1, n + 1)]
    one = sums.agg(*precisions).crossJoin(sizes)  # two single rows
    bp = F.when(F.col("nh") == 0, 0.0).when(F.col("nh") > F.col("nr"), 1.0).otherwise(F.exp(1 - F.col("nr") / F.col("nh")))
    least = F.least(*[F.col(f"p{k}") for k in range(1, n + 1)]) if n > 1 else F.col("p1")
    mean = F.exp(sum(F.log(F.greatest(F.col(f"p{k}"), F.lit(1e-300))) for k in range(1, n + 1)) / n)
    one = one.withColumn("bp", bp).withColumn("bleu", F.when(least > 0, 100 * F.col("bp") * mean).otherwise(0.0))
    return one.select(*[f"p{k}" for k in range(1, n + 1)], "bp", "bleu")


def edit_table(a: list[str], b: list[str]) -> list[list[int]]:
    rows = [list(range(len(b) + 1))]
    for i, x in enumerate(a, 1):
        row = [i]
        for j, y in enumerate(b, 1):
            row.append(min(rows[-1][j] + 1, row[j - 1] + 1, rows[-1][j - 1] + (x != y)))
        rows.append(row)
    return rows


def edit_distance(a: list[str], b: list[str]) -> int:
    return edit_table(a, b)[-1][-1]


def bit_masks(ref: list[str]) -> dict[str, int]:
    """Where each word of ``ref`` stands, as bits."""
    masks: dict[str, int] = {}
    for k, w in enumerate(ref):
        masks[w] = masks.get(w, 0) | 1 << k
    return masks


def bit_distance(hyp: list[str], masks: dict[str, int], size: int) -> int:
    """The word edit distance to a reference of ``size`` words, a column of its table at a time: rises and falls are bits."""
    if not size:
        return len(hyp)
    full, last = (1 << size) - 1, 1 << (size - 1)
    up, down, value = full, 0, size
    for w in hyp:
        eq = masks.get(w, 0)
        across = (((eq & up) + up) ^ up) | eq
        rise, fall = down | (full & ~(across | up)), up & across
        if rise & last:
            value += 1
        elif fall & last:
            value -= 1
        rise, fall, eq = rise << 1 | 1, fall << 1, eq | down
        up, down = full & (fall | ~(eq | rise)), full & rise & eq
    return value


def shift_edits(hyp: list[str], ref: list[str], longest: int = 10, farthest: int = 50) -> int:
    """Edits from hypothesis to reference with block shifts: as long as one helps, the shift that lowers the word
    edit distance most (a block of the hypothesis that occurs in the reference moves to its place there). Block length and distance are bounded
    as the measure itself defines them; a larger value gives a wider search."""
    masks = bit_masks(ref)
    shifts, now, best = 0, list(hyp), bit_distance(hyp, masks, len(ref))
    # No order of the words is nearer than this: shifts that cannot gain are not looked for.
    least = max(len(hyp), len(ref)) - (Counter(hyp) & Counter(ref)).total()
    if best < least + 2:
        return best
    spans: dict[tuple[str, ...], list[int]] = {}
    for size in range(1, min(longest, len(ref)) + 1):
        for j in range(len(ref) - size + 1):
            spans.setdefault(tuple(ref[j : j + size]), []).append(j)
    while best >= least + 2:
        found = _best_shift(now, best, least, spans, masks, len(ref), longest, farthest)
        if found is None:
            break
        best, now, shifts = found[0], found[1], shifts + 1
    return best + shifts


def _best_shift(now, best, least, spans, masks, size_ref, longest, farthest):
    """(edits, words) after the shift that gains most, the first of equals; None if none gains."""
    found, tried = None, set()
    for i in range(len(now)):
        for size in range(1, min(longest, len(now) - i) + 1):
            block = tuple(now[i : i + size])
            if block not in spans:
                break
            rest = now[:i] + now[i + size :]
            for j in spans[block]:
                if abs(j - i) > farthest or j == i:
                    continue
                moved = rest[:j] + list(block) + rest[j:]
                key = tuple(moved)
                if key in tried:
                    continue
                tried.add(key)
                d = bit_distance(moved, masks, size_ref)
                if d + 1 < best and (found is None or d < found[0]):
                    found = (d, moved)
                    if d == least:
                        return found
    return found


def ter(df: DataFrame, hyp: str = "hyp", ref: str = "ref", shifts: bool = True) -> DataFrame:
    """One row: edits, words (of the references) and ter in percent. Without shifts the edits are the word edit
    distance, which stays inside the JVM."""
    clean = {c: F.array_remove(F.split(F.trim(F.coalesce(F.col(c), F.lit(""))), r"\s+"), "") for c in (hyp, ref)}
    pairs = df.select(clean[hyp].alias("h"), clean[ref].alias("r"))
    if shifts:
        bound_arrow(df.sparkSession)

        def count(batches):
            for batch in batches:
                found = [shift_edits(h, r) for h, r in zip(batch.column("h").to_pylist(), batch.column("r").to_pylist())]
                sizes = [len(r) for r in batch.column("r").to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.int64()), pa.array(sizes, pa.int64())], ["e", "n"])

        each = pairs.mapInArrow(count, "e long, n long")
    else:
        each = pairs.select(tx.word_distance(F.col("h"), F.col("r")).cast("long").alias("e"), F.size("r").cast("long").alias("n"))
    sums = each.agg(F.coalesce(F.sum("e"), F.lit(0)).alias("edits"), F.coalesce(F.sum("n"), F.lit(0)).alias("words"))
    return sums.withColumn("ter", F.when(F.col("words") > 0, 100.0 * F.col("edits") / F.col("words")).otherwise(0.0))


def selected_length(selection: DataFrame, side: str = "tgt") -> DataFrame:
    """One row: pairs and mean tokens of a selection."""
    return selection.agg(F.count(F.lit(1)).alias("pairs"), F.avg(tx.n_tokens(F.col(side))).alias("mean_tokens"))


def noise_pr(judged: DataFrame, kept: str = "kept") -> DataFrame:
    """cls, pairs, kept and kept_share per planted class, and the row ``all`` with precision and recall of clean pairs."""
    per = judged.groupBy("cls").agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.col(kept).cast("long")).alias("kept"))
    rows = per.withColumn("kept_share", F.col("kept") / F.col("pairs"))
    clean = F.col("cls") == "clean"
    one = per.agg(
        F.lit("all").alias("cls"), F.sum("pairs").alias("pairs"), F.sum("kept").alias("kept"),
        (F.sum("kept") / F.sum("pairs")).alias("kept_share"),
        (F.sum(F.when(clean, F.col("kept"))) / F.sum("kept")).alias("precision"),
        (F.sum(F.when(clean, F.col("kept"))) / F.sum(F.when(clean, F.col("pairs")))).alias("recall"),
    )
    empty = F.lit(None).cast("double")
    return rows.select("cls", "pairs", "kept", "kept_share", empty.alias("precision"), empty.alias("recall")).union(one)


def auc(scored: DataFrame, score: str = "score", good: str = "clean") -> DataFrame:
    """One row: area under the curve of score against planted-clean, by rank sums over distinct scores.

    Scores are grouped first and range-sorted; running totals go within a range, and the totals of the ranges before it (one
    row per range, so at most the number of partitions) are added.
    """
    per = scored.groupBy(F.col(score).alias("s")).agg(
        F.sum((F.col("cls") == good).cast("long")).alias("g"), F.sum((F.col("cls") != good).cast("long")).alias("b")
    )
    ranged = written(per.repartitionByRange("s").withColumn("part", F.spark_partition_id()), "ranged-scores", compact=False)
    before, rows = 0, []
    for r in ranged.groupBy("part").agg(F.sum("b").alias("b")).orderBy("part").collect():
        rows.append((r["part"], before))
        before += r["b"]
    offsets = scored.sparkSession.createDataFrame(rows, "part int, base long")
    inside = F.coalesce(F.sum("b").over(Window.partitionBy("part").orderBy("s").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    met = ranged.withColumn("in", inside).join(F.broadcast(offsets), "part")  # one row per partition
    area = F.sum(F.col("g") * (F.col("base") + F.col("in") + 0.5 * F.col("b")))
    return met.agg(F.sum("g").alias("good"), F.sum("b").alias("bad"), area.alias("area")).select(
        "good", "bad", F.when((F.col("good") > 0) & (F.col("bad") > 0), F.col("area") / (F.col("good") * F.col("bad"))).alias("auc")
    )


def copy_share(selection: DataFrame) -> DataFrame:
    """One row: pairs, copies and their share: how many of the selected pairs are (near) copies."""
    copy = F.col("cls").isin("copy", "near_copy").cast("long")
    return selection.agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum(copy), F.lit(0)).alias("copies"), F.avg(copy).alias("share"))


def lexicon_accuracy(table: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: words and the share of those whose best translation is the planted one (truth: f, e).

    Probabilities equal to nine places are ties, which go to the last word in byte order."""
    best = table.where("f != ''").groupBy("f").agg(F.max_by("e", F.struct(F.round("t", 9), "e")).alias("best"))
    met = best.join(truth, "f")
    return met.agg(F.count(F.lit(1)).alias("words"), F.avg((F.col("best") == F.col("e")).cast("double")).alias("accuracy"))
