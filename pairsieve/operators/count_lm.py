"""Count language model: interpolated Kneser-Ney with three discounts per order, as tables.

A sentence is ``<s> w1 .. wn </s>``. The highest order has raw counts; a lower order counts the distinct words
to the left of an n-gram, except n-grams that start with ``<s>``, which keep raw counts. Pruned
n-grams give their mass to the back-off of their context, so contexts still add up to one.

The model is two tables, n-grams (k, h, w, p) and contexts (k, h, g): probability and back-off weight, with
``h`` the blank-joined context. Scoring looks every position up in all orders by equi-joins; small
tables are broadcast by their checked size, large ones meet the corpus by shuffle.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.runtime import bound_arrow, lean, written

START, STOP, UNKNOWN = "<s>", "</s>", "<unk>"
#: Rows of a model table that may be broadcast for scoring.
BROADCAST_ROWS = 2_000_000
#: Between the words of an n-gram while it is counted: before all other characters, so that n-grams that end alike sort together.
SEP = "\0"
#: N-grams that a task holds before it passes them on.
HELD_NGRAMS = 100_000
#: Discounts for orders whose counts of counts leave the formulas undefined.
FALLBACK = (0.5, 1.0, 1.5)


@dataclass
class CountLM:
    n: int
    ngrams: DataFrame
    contexts: DataFrame
    p_unknown: float
    discounts: dict[int, tuple[float, float, float]]


def without_first(h: str) -> Column:
    """A blank-joined context without its first word."""
    return F.when(F.instr(h, " ") > 0, F.expr(f"substring({h}, instr({h}, ' ') + 1)")).otherwise(F.lit(""))


def backward_ngrams(df: DataFrame, col: str, n: int) -> DataFrame:
    """(r, c): the longest n-gram that ends at each position, last word first and joined by SEP, with counts of parts of the text."""
    bound_arrow(df.sparkSession)

    def run(batches):
        met: Counter = Counter()

        def rows():
            return pa.RecordBatch.from_arrays([pa.array(list(met), pa.string()), pa.array(list(met.values()), pa.int64())], ["r", "c"])

        for batch in batches:
            for text in batch.column("t").to_pylist():
                t = [STOP, *reversed(escaped(text).split(" ")), START]
                met.update([SEP.join(t[i : i + n]) for i in range(len(t) - 1)])
                if len(met) > HELD_NGRAMS:
                    yield rows()
                    met.clear()
        yield rows()

    return df.where(f"{col} != ''").select(F.col(col).alias("t")).mapInArrow(lean(run), "r string, c long")


def escaped(text: str) -> str:
    """The text without SEP; ``unescaped`` brings it back."""
    return text.replace("\1", "\1\2").replace(SEP, "\1\1") if "\1" in text or SEP in text else text


def unescaped(word: str) -> str:
    return word.replace("\1\1", SEP).replace("\1\2", "\1") if "\1" in word else word


def summed_ngrams(batches, n: int):
    """(k, h, w, c, a) of all orders from the rows of ``backward_ngrams`` in order. N-grams that end alike follow each other, so
    only the path to the last one is held."""
    path: list[str] = []
    counts, left = [0] * (n + 2), [0] * (n + 2)
    out: list[list] = [[], [], [], [], []]

    def close(least):
        for d in range(len(path), least, -1):
            c, kinds = counts[d], left[d]
            keeps = d == n or kinds == 0 or (d > 1 and path[d - 1] == START)
            for column, value in zip(out, (d, " ".join(path[d - 1 : 0 : -1]), path[0], c, c if keeps else kinds)):
                column.append(value)
            counts[d - 1] += c
            left[d - 1] += 1
            counts[d] = left[d] = 0

    def rows():
        made = [pa.array(x, kind) for x, kind in zip(out, (pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int64()))]
        for column in out:
            column.clear()
        return pa.RecordBatch.from_arrays(made, ["k", "h", "w", "c", "a"])

    last = None
    for batch in batches:
        for r, c in zip(batch.column("r").to_pylist(), batch.column("c").to_pylist()):
            if r != last:
                words = [unescaped(x) for x in r.split(SEP)]
                same = 0
                for x, y in zip(path, words):
                    if x != y:
                        break
                    same += 1
                close(same)
                path[same:] = words[same:]
                last = r
            counts[len(path)] += c
        if len(out[0]) > HELD_NGRAMS:
            yield rows()
    close(0)
    yield rows()


def counted(df: DataFrame, col: str = "text", n: int = 5) -> DataFrame:
    """(k, h, w, c, a): raw and adjusted counts of the n-grams of orders 1..n of token strings, sentence marks included.

    Only the longest n-gram at each position is counted from text. Every other one that does not begin its sentence has one word
    more to the left, so a lower order is the sum of the next one over that word, and the rows summed are its kinds. N-grams
    meet by their last two words, so that one shuffle and one sort give all orders but the first, whose parts are added.
    """
    tail = F.substring_index("r", SEP, 2)
    met = backward_ngrams(df, col, n).repartition(tail).sortWithinPartitions("r")
    run = lean(lambda batches: summed_ngrams(batches, n))
    found = written(met.mapInArrow(run, "k int, h string, w string, c long, a long"), "summed-ngrams", compact=False)
    words = found.where("k = 1").groupBy("k", "h", "w").agg(F.sum("c").alias("c"), F.sum("a").alias("a"))
    return found.where("k > 1").union(words)


def ngrams(df: DataFrame, col: str = "text", n: int = 5) -> DataFrame:
    """(k, h, w, c): raw counts alone."""
    return counted(df, col, n).drop("a")


def discounts_of(counts: DataFrame) -> DataFrame:
    """(k, n1, n2, n3, n4): numbers of n-grams by adjusted count; one row per order."""
    return counts.groupBy("k").agg(*[F.sum((F.col("a") == j).cast("long")).alias(f"n{j}") for j in (1, 2, 3, 4)])


def kn_discounts(n1: int, n2: int, n3: int, n4: int, modified: bool = True) -> tuple[float, float, float]:
    """The discounts of one, two, and three or more occurrences."""
    if not n1 or not n2 or (modified and not n3):
        return FALLBACK
    y = n1 / (n1 + 2 * n2)
    if not modified:
        return y, y, y
    found = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3)
    return found if all(0 <= d <= j for j, d in enumerate(found, 1)) else FALLBACK


def smoothed(own: DataFrame) -> DataFrame:
    """(k, h, w, cut, p) of n-grams from two words on, from their own mass ``u`` (of pairs: the probability) and the share ``g`` of the
    next lower order. Sorted from the last word on, an n-gram follows the one without its first word."""
    bound_arrow(own.sparkSession)
    gram = F.concat_ws(" ", "h", "w")
    rare = F.contains(gram, F.lit("\1")) | F.contains(gram, F.lit(SEP))
    safe = F.when(rare, F.replace(F.replace(gram, F.lit("\1"), F.lit("\1\2")), F.lit(SEP), F.lit("\1\1"))).otherwise(gram)
    keyed = own.select("k", "h", "w", "cut", "u", "g", F.array_join(F.reverse(F.split(safe, " ")), SEP).alias("r"))
    met = keyed.repartition(F.substring_index("r", SEP, 2)).sortWithinPartitions("r").drop("r")

    def run(batches):
        path: list[float] = [0.0, 0.0]
        for batch in batches:
            found = []
            for k, u, g in zip(*(batch.column(c).to_pylist() for c in ("k", "u", "g"))):
                del path[k:]
                path.append(u if k == 2 else u + g * path[-1])
                found.append(path[-1])
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("k", "h", "w", "cut")), pa.array(found, pa.float64())], ["k", "h", "w", "cut", "p"])

    return met.mapInArrow(lean(run), "k int, h string, w string, cut boolean, p double")


def train(
    df: DataFrame, col: str = "text", n: int = 5, prune: dict[int, int] | None = None, prune_min_order: int | None = None,
    smoothing: str = "modified_kn", k_add: float = 0.5,
) -> CountLM:
    """A model of the token strings in ``col``.

    ``prune`` maps an order to the largest raw count that is pruned ({3: 1} by default: single trigrams);
    ``prune_min_order`` applies 1 to all orders from it on instead. ``smoothing`` is ``modified_kn``, ``kn`` (one
    discount per order) or ``add_k`` (a unigram baseline).
    """
    spark = df.sparkSession
    prune = {3: 1} if prune is None else prune
    if prune_min_order is not None:
        prune = {k: 1 for k in range(prune_min_order, n + 1)}
    if smoothing == "add_k":
        counts = written(ngrams(df, col, 1), "unigrams")
        total, kinds = counts.agg(F.sum("c"), F.count(F.lit(1))).first()
        low = (total or 0) + k_add * ((kinds or 0) + 1)
        table = counts.select("k", "h", "w", ((F.col("c") + k_add) / low).alias("p"))
        return CountLM(1, table, spark.createDataFrame([], "k int, h string, g double"), k_add / low, {})
    counts = written(counted(df, col, n), "ngram-counts", compact=False)
    d = {
        r["k"]: kn_discounts(r["n1"], r["n2"], r["n3"], r["n4"], smoothing == "modified_kn")
        for r in discounts_of(counts).collect()
    }
    for k in range(1, n + 1):
        d.setdefault(k, FALLBACK)
    off = F.coalesce(
        *[F.when((F.col("k") == k) & (F.least("a", F.lit(3)) == j), F.lit(d[k][j - 1])) for k in d for j in (1, 2, 3)]
    )
    pruned = F.lit(False)
    for k, most in prune.items():
        pruned = pruned | ((F.col("k") == k) & (F.col("c") <= most))
    marked = counts.withColumn("d", off).withColumn("cut", pruned)
    # What a context keeps back: the discounts, and all of what was pruned.
    kept_back = F.sum(F.when(F.col("cut"), F.col("a").cast("double")).otherwise(F.col("d")))
    contexts = written(
        marked.groupBy("k", "h").agg((kept_back / F.sum("a")).alias("g"), F.sum("a").alias("total")), "contexts", compact=False
    )
    # A sort compares the first key best: the order of an n-gram, as the first, would tell few rows apart.
    own = marked.join(contexts, ["h", "k"]).select(
        "k", "h", "w", "cut", "g", F.when(F.col("cut"), 0.0).otherwise((F.col("a") - F.col("d")) / F.col("total")).alias("u")
    )
    own = written(own, "own-mass", compact=False)
    words = own.where("k = 1").count() + 1  # the unknown word has a place too
    g1 = contexts.where("k = 1").select("g").first()
    p_unknown = (g1["g"] if g1 else 1.0) / words
    low = written(own.where("k = 1").select("k", "h", "w", "cut", (F.col("u") + p_unknown).alias("p")), "level-1", compact=False)
    table = low
    if n > 1:
        lower = low.select("w", F.col("p").alias("q"))
        pairs = own.where("k = 2").join(lower, "w").withColumn("u", F.col("u") + F.col("g") * F.col("q")).drop("q")
        table = low.unionByName(written(smoothed(pairs.unionByName(own.where("k > 2"))), "levels", compact=False))
    kept = table.where("NOT cut").select("k", "h", "w", "p")
    return CountLM(n, kept, contexts.where("k > 1").select("k", "h", "g"), p_unknown, d)


def token_scores(df: DataFrame, lm: CountLM, col: str = "text", key: str = "pair_id") -> DataFrame:
    """(key, i, lp, known): natural log probability of every position, the end mark included."""
    tokens = F.concat(F.array(F.lit(START)), F.split(col, " "), F.array(F.lit(STOP)))
    at = df.where(f"{col} != ''").select(key, tokens.alias("t")).select(key, "t", F.explode(F.sequence(F.lit(2), F.size("t"))).alias("i"))
    asked = at.select(key, "t", "i", F.explode(F.sequence(F.lit(1), F.least(F.lit(lm.n), F.col("i")))).alias("k")).select(
        key, "i", "k",
        F.array_join(F.slice("t", F.col("i") - F.col("k") + 1, F.col("k") - 1), " ").alias("h"),
        F.element_at("t", F.col("i")).alias("w"),
    )
    small = lm.ngrams.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    grams, contexts = (F.broadcast(x) if small else x for x in (lm.ngrams, lm.contexts))
    met = asked.join(grams, ["h", "w", "k"], "left").join(contexts, ["h", "k"], "left")
    # The longest n-gram that the model has; the back-offs of the longer contexts that it has.
    best = F.max(F.when(F.col("p").isNotNull(), F.struct("k", "p"))).alias("best")
    offs = F.collect_list(F.when(F.col("g").isNotNull(), F.struct("k", "g"))).alias("offs")  # n - 1 at most
    grouped = met.groupBy(key, "i").agg(best, offs)
    found = F.coalesce("best.k", F.lit(0))
    off = F.aggregate(F.filter("offs", lambda x: x["k"] > found), F.lit(0.0), lambda s, x: s + F.log(x["g"]))
    lp = F.log(F.coalesce("best.p", F.lit(lm.p_unknown))) + off
    return grouped.select(key, "i", lp.alias("lp"), F.col("best").isNotNull().alias("known"))


def score(df: DataFrame, lm: CountLM, col: str = "text", key: str = "pair_id", out: str = "lp") -> DataFrame:
    """(key, out, n_scored): log probability of each sentence, the end mark included. Blank sentences are absent."""
    return token_scores(df, lm, col, key).groupBy(key).agg(F.sum("lp").alias(out), F.count(F.lit(1)).alias("n_scored"))


def score_pairs(pairs: DataFrame, lm_src: CountLM, lm_tgt: CountLM) -> DataFrame:
    """``pairs`` with lp_lm_src and lp_lm_tgt."""
    out = pairs
    for side, lm in (("src", lm_src), ("tgt", lm_tgt)):
        found = score(pairs.select("pair_id", side), lm, side, out=f"lp_lm_{side}").drop("n_scored")
        out = out.join(found, "pair_id", "left")
    return out


def perplexity(df: DataFrame, lm: CountLM, col: str = "text", key: str = "pair_id", unknown: bool = True) -> DataFrame:
    """One row: tokens, lp, perplexity; ``unknown=False`` leaves words out that the model does not know."""
    scored = token_scores(df, lm, col, key)
    if not unknown:
        scored = scored.where("known")
    sums = scored.agg(F.count(F.lit(1)).alias("tokens"), F.sum("lp").alias("lp"))
    return sums.withColumn("perplexity", F.exp(-F.col("lp") / F.col("tokens")))
