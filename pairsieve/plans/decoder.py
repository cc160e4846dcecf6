"""A cheap translation system for judging selections: lexicon, bigram language model and beam search.

Models of HELD_ROWS rows and HELD_WORDS words at most go whole, as arrays, to the tasks that translate. With larger ones every sentence gets the slice of the
models that its words can need by joins, so no model is held whole anywhere: a sentence has at most OPTIONS translations per
word, and bigrams between the options of places that can follow each other. The translations are the same.
"""

from __future__ import annotations

import heapq
import math
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.operators import count_lm, lexicon
from pairsieve.runtime import bound_arrow, written

#: Translations kept per source word.
OPTIONS = 8
#: Log probability of a word that the lexicon does not know and that stays as it is.
COPIED = -8.0
#: Rows of the options and of the bigrams that a task may hold, in arrays, and their words.
HELD_ROWS, HELD_WORDS = 2_000_000, 500_000
#: Bigrams that a task keeps in dictionaries, those of the words that it met last.
MET_ROWS = 300_000


@dataclass
class Decoder:
    best: DataFrame  # f, e, lt
    grams: DataFrame  # h, w, c
    totals: DataFrame  # h, total
    size: int
    held: Broadcast | None = None  # Held


def train(selection: DataFrame, iters: int = 4) -> Decoder:
    """The models of a selection (pair_id, src, tgt), as tables."""
    table = lexicon.train(selection, iters=iters).where("f != ''")
    ranked = table.withColumn("r", F.row_number().over(Window.partitionBy("f").orderBy(F.desc("t"), F.desc("e")))).where(F.col("r") <= OPTIONS)
    best = written(ranked.select("f", "e", F.log("t").alias("lt")), "decoder-options")
    grams = count_lm.ngrams(selection.select(F.col("tgt").alias("text")), "text", 2).where("k = 2").select("h", "w", "c")
    grams = written(grams, "decoder-bigrams")
    totals = grams.groupBy("h").agg(F.sum("c").alias("total"))
    return Decoder(best, grams, totals, max(1, best.select("f").distinct().count()), _held(best, grams))


@dataclass
class Held:
    """Models as arrays. Rows are in order of key: the number of f or h, times the number of words, plus that of e or w."""

    words: list[str]
    option_keys: np.ndarray
    option_logs: np.ndarray
    gram_keys: np.ndarray
    gram_counts: np.ndarray
    totals: dict[str, int]  # by h

    def rows(self, k: int, keys: np.ndarray, values: np.ndarray):
        """(word, value) of the rows whose first word has number ``k``."""
        x, y = np.searchsorted(keys, (k * len(self.words), (k + 1) * len(self.words)))
        return [(self.words[w], v) for w, v in zip((keys[x:y] - k * len(self.words)).tolist(), values[x:y].tolist())]


class Follow:
    """The counts of the words after a word as a dictionary, made when a task first asks for it."""

    def __init__(self, held: Held, number: dict[str, int]):
        self.held, self.number, self.met, self.used = held, number, {}, 0

    def get(self, h: str, default: dict) -> dict:
        found = self.met.get(h)
        if found is None:
            k = self.number.get(h)
            found = default if k is None else dict(self.held.rows(k, self.held.gram_keys, self.held.gram_counts))
            if self.used + len(found) > MET_ROWS:
                self.met, self.used = {}, 0
            self.met[h] = found
            self.used += len(found) + 1
        return found


def _held(best: DataFrame, grams: DataFrame) -> Broadcast | None:
    """The models as arrays, or None if they have more than HELD_ROWS rows or HELD_WORDS words."""
    found = [df.limit(HELD_ROWS + 1).toArrow() for df in (best, grams)]
    if any(t.num_rows > HELD_ROWS for t in found):
        return None
    sides = [c for t, names in zip(found, (("f", "e"), ("h", "w"))) for name in names for c in t.column(name).chunks]
    coded = pa.chunked_array(sides, pa.string()).combine_chunks().dictionary_encode()
    words = coded.dictionary.to_pylist()
    if len(words) > HELD_WORDS:
        return None
    code, n = coded.indices.to_numpy().astype(np.int64), found[0].num_rows
    f, e, (h, w) = code[:n], code[n : 2 * n], np.split(code[2 * n :], 2)
    counts = found[1].column("c").to_numpy()
    totals = np.bincount(h, counts, len(words)).astype(np.int64)
    options, follow = f * len(words) + e, h * len(words) + w
    one, two = np.argsort(options), np.argsort(follow)
    held = Held(
        words, options[one], found[0].column("lt").to_numpy()[one], follow[two], counts[two], {words[k]: int(totals[k]) for k in np.flatnonzero(totals)}
    )
    return best.sparkSession.sparkContext.broadcast(held)


def search(places: list[list[tuple[str, float]]], follow: dict | Follow, totals: dict, size: int, beam: int, monotone: bool) -> str:
    """The best translation of a sentence: per place its options with their log probabilities, best first."""
    memo: dict[tuple[str, str], float] = {}
    floor = 0.1 * size
    live = [(0.0, count_lm.START, (), 0)]
    for k in range(len(places)):
        fresh = []
        for at, (value, last, _, used) in enumerate(live):
            counts, total = follow.get(last, {}), totals.get(last, 0) + floor
            near = (k,) if monotone else [j for j in (k - 1, k, k + 1) if 0 <= j < len(places) and not used >> j & 1]
            for j in near:
                for e, lt in places[j]:
                    step = memo.get((last, e))
                    if step is None:
                        step = memo[last, e] = math.log((counts.get(e, 0) + 0.1) / total)
                    fresh.append((value + lt + step, at, e, j))
        if not fresh:
            continue
        if len(fresh) > beam:
            least = heapq.nlargest(beam, [x[0] for x in fresh])[-1]
            fresh = [x for x in fresh if x[0] >= least]
        grown = [(v, e, (*live[at][2], e), live[at][3] | 1 << j) for v, at, e, j in fresh]
        live = sorted(grown, key=lambda x: (-x[0], x[2]))[:beam]
    return " ".join(live[0][2])


def translate(heldout: DataFrame, decoder: Decoder, beam: int = 12, monotone: bool = True) -> DataFrame:
    """(seg_id, hyp, ref): the sources of ``heldout`` (pair_id, src, tgt) translated.

    Word by word in source order; the best ``beam`` prefixes by lexicon and bigram log probabilities stay. With
    ``monotone=False`` two neighbouring words may also swap, which makes a second, slower evaluator.
    """
    bound_arrow(heldout.sparkSession)
    if decoder.held is not None:
        return _translate_held(heldout, decoder, beam, monotone)
    reach = 1 if monotone else 3  # a swap before and a swap behind
    words = heldout.select(F.col("pair_id").alias("seg_id"), F.posexplode(F.split(F.trim(F.coalesce("src", F.lit(""))), r"\s+")).alias("at", "f")).where("f != ''")
    met = words.join(decoder.best, "f", "left").select("seg_id", "at", F.coalesce("e", "f").alias("e"), F.coalesce("lt", F.lit(COPIED)).alias("lt"))
    options = written(met, "decoder-places")
    before = options.select("seg_id", F.col("at").alias("p"), F.col("e").alias("h")).union(
        options.select("seg_id", F.lit(-1).alias("p"), F.lit(count_lm.START).alias("h"))
    ).distinct()
    step = F.col("at") - F.col("p")
    band = (F.col("p") == -1) | ((step != 0) & (F.abs(step) <= reach))
    asked = before.join(options.select("seg_id", "at", F.col("e").alias("w")), "seg_id").where(band).select("seg_id", "h", "w").distinct()
    found = asked.join(decoder.grams, ["h", "w"]).groupBy("seg_id").agg(F.collect_list(F.struct("h", "w", "c")).alias("grams"))
    sums = asked.select("seg_id", "h").distinct().join(decoder.totals, "h").groupBy("seg_id").agg(F.collect_list(F.struct("h", "total")).alias("totals"))
    places = options.groupBy("seg_id").agg(F.collect_list(F.struct("at", "lt", "e")).alias("places"))
    ready = heldout.select(F.col("pair_id").alias("seg_id"), F.col("tgt").alias("ref")).join(places, "seg_id", "left")
    ready = ready.join(found, "seg_id", "left").join(sums, "seg_id", "left")
    size = decoder.size

    def one(places, grams, totals):
        follow: dict[str, dict] = defaultdict(dict)
        for g in grams or ():
            follow[g["h"]][g["w"]] = g["c"]
        at: dict[int, list] = {}
        for x in sorted(places or (), key=lambda x: (x["at"], -x["lt"], x["e"])):
            at.setdefault(x["at"], []).append((x["e"], x["lt"]))
        return search([at[k] for k in sorted(at)], follow, {t["h"]: t["total"] for t in totals or ()}, size, beam, monotone)

    def run(batches):
        for batch in batches:
            cells = zip(*(batch.column(c).to_pylist() for c in ("places", "grams", "totals")))
            yield pa.RecordBatch.from_arrays([batch.column("seg_id"), pa.array([one(*c) for c in cells], pa.string()), batch.column("ref")], ["seg_id", "hyp", "ref"])

    return ready.mapInArrow(run, "seg_id long, hyp string, ref string")


def _translate_held(heldout: DataFrame, decoder: Decoder, beam: int, monotone: bool) -> DataFrame:
    """``translate`` with the models held by the tasks."""
    words = F.filter(F.split(F.trim(F.coalesce("src", F.lit(""))), r"\s+"), lambda w: w != "")
    dealt = heldout.select(F.col("pair_id").alias("seg_id"), words.alias("f"), F.col("tgt").alias("ref"))
    dealt = dealt.repartition(heldout.sparkSession.sparkContext.defaultParallelism, "seg_id")
    sent, size = decoder.held, decoder.size

    def run(batches):
        held = sent.value
        number = {w: k for k, w in enumerate(held.words)}
        best, follow = {}, Follow(held, number)

        def options(f):
            rows = held.rows(number[f], held.option_keys, held.option_logs) if f in number else []
            return sorted(rows or [(f, COPIED)], key=lambda x: (-x[1], x[0]))

        for batch in batches:
            found = []
            for words in batch.column("f").to_pylist():
                for f in words:
                    if f not in best:
                        best[f] = options(f)
                found.append(search([best[f] for f in words], follow, held.totals, size, beam, monotone))
            yield pa.RecordBatch.from_arrays([batch.column("seg_id"), pa.array(found, pa.string()), batch.column("ref")], ["seg_id", "hyp", "ref"])

    return dealt.mapInArrow(run, "seg_id long, hyp string, ref string")
