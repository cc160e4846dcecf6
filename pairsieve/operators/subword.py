"""Joint subword merges: learning, segmentation of distinct words, and the vocabulary threshold.

A word is its characters with the end mark ``</w>`` on the last. Merges join the most frequent neighbouring
symbols over the histogram of distinct words; ties go to the first pair in code-point order.
"""

from __future__ import annotations

import heapq
from collections import Counter, defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.runtime import bound_arrow, written

END = "</w>"
#: Words of a histogram that the driver learns merges from; a larger one stays in Spark, with the same merges.
HISTOGRAM_WORDS = 300_000
#: Most frequent pairs that one distributed round looks at.
ROUND_PAIRS = 4096


def word_histogram(df: DataFrame, cols: list[str]) -> DataFrame:
    """(word, n) over the token-string columns: one shuffle, partial sums first."""
    words = df.select(F.explode(F.concat(*[F.split(F.coalesce(F.col(c), F.lit("")), " ") for c in cols])).alias("word"))
    return words.where("word != ''").groupBy("word").agg(F.count(F.lit(1)).alias("n"))


def merges_of(counts: dict[str, int], n_merges: int, min_pair: int = 2) -> list[tuple[str, str]]:
    """The merge list of a histogram; pair counts are kept up to date from the words that a merge touches."""
    words = [[*w[:-1], w[-1] + END] for w in counts]
    weight = list(counts.values())
    pairs: Counter = Counter()
    where: dict[tuple[str, str], set[int]] = defaultdict(set)
    for k, symbols in enumerate(words):
        for p in zip(symbols, symbols[1:]):
            pairs[p] += weight[k]
            where[p].add(k)
    # Entries whose count has changed since are passed over when they come up.
    queue = [(-n, p) for p, n in pairs.items()]
    heapq.heapify(queue)
    merges = []
    while len(merges) < n_merges and queue:
        n, best = heapq.heappop(queue)
        if pairs.get(best, 0) != -n:
            continue
        if -n < min_pair:
            break
        merges.append(best)
        changed = set()
        for k in list(where[best]):
            old = words[k]
            for p in zip(old, old[1:]):
                pairs[p] -= weight[k]
                where[p].discard(k)
                changed.add(p)
            words[k] = joined(old, best)
            for p in zip(words[k], words[k][1:]):
                pairs[p] += weight[k]
                where[p].add(k)
                changed.add(p)
        for p in changed:
            if pairs[p] > 0:
                heapq.heappush(queue, (-pairs[p], p))
            else:
                del pairs[p]
    return merges


def safe_merges(counts: list[tuple[tuple[str, str], int]], least: int) -> list[tuple[str, str]]:
    """The merges that a one-by-one pass would make next, from pair counts in descending order (ties by pair).

    A merge changes counts only of pairs that hold one of its symbols, and what it makes anew is never more frequent than
    such a pair. So the next pair is the next merge too, as long as no pair that shares a symbol with an earlier merge of
    the round is as frequent. Pairs under ``least`` (the least count that the list is complete for) are left for later.
    """
    of_symbol: dict[str, list] = defaultdict(list)
    for pair, n in counts:
        for symbol in set(pair):
            of_symbol[symbol].append((pair, n))
    merges, used, shared = [], set(), least
    for pair, n in counts:
        if merges and (n <= shared or used & set(pair)):
            break
        merges.append(pair)
        used |= set(pair)
        shared = max([shared, *(m for symbol in set(pair) for other, m in of_symbol[symbol] if other != pair)])
        if pair[0] == pair[1]:  # overlapping occurrences: what is made anew has no other pair over it
            break
    return merges


def distributed_merges(histogram: DataFrame, n_merges: int, min_pair: int = 2) -> list[tuple[str, str]]:
    """The merges of ``merges_of`` for a histogram (word, n) that no single machine holds.

    Each round sums pair counts over all words in Spark, takes the merges that cannot influence each other, and
    writes the words with them. ROUND_PAIRS counts and the merges themselves reach the driver.
    """
    bound_arrow(histogram.sparkSession)
    mark = F.concat(F.substring("word", -1, 1), F.lit(END))
    letters = F.filter(F.split(F.expr("substring(word, 1, length(word) - 1)"), ""), lambda c: c != "")
    table = written(histogram.select("n", F.concat(letters, F.array(mark)).alias("s")), "symbols")
    merges: list[tuple[str, str]] = []
    while len(merges) < n_merges:
        neighbours = F.arrays_zip(F.expr("slice(s, 1, size(s) - 1)").alias("a"), F.expr("slice(s, 2, size(s) - 1)").alias("b"))
        pairs = table.where("size(s) > 1").select("n", F.explode(neighbours).alias("p")).groupBy("p.a", "p.b").agg(F.sum("n").alias("n"))
        rows = pairs.where(F.col("n") >= min_pair).orderBy(F.desc("n"), "a", "b").limit(ROUND_PAIRS).collect()
        if not rows:
            break
        least = rows[-1]["n"] if len(rows) == ROUND_PAIRS else 0
        fresh = safe_merges([((r["a"], r["b"]), r["n"]) for r in rows], least)[: n_merges - len(merges)]
        merges += fresh

        def merge(batches, fresh=fresh):
            for batch in batches:
                found = []
                for symbols in batch.column("s").to_pylist():
                    there = set(zip(symbols, symbols[1:]))
                    for pair in fresh:
                        if pair in there:
                            symbols = joined(symbols, pair)
                    found.append(symbols)
                yield pa.RecordBatch.from_arrays([batch.column("n"), pa.array(found, pa.list_(pa.string()))], ["n", "s"])

        table = written(table.mapInArrow(merge, "n long, s array<string>"), "symbols", compact=False)
    return merges


def joined(symbols: list[str], pair: tuple[str, str]) -> list[str]:
    """The symbols with every occurrence of the pair as one symbol, from the left."""
    out, k = [], 0
    while k < len(symbols):
        if k + 1 < len(symbols) and (symbols[k], symbols[k + 1]) == pair:
            out.append(symbols[k] + symbols[k + 1])
            k += 2
        else:
            out.append(symbols[k])
            k += 1
    return out


def learn_merges(df: DataFrame, cols: list[str], n_merges: int = 20_000, min_pair: int = 2, most_words: int = HISTOGRAM_WORDS) -> DataFrame:
    """(rank, left, right): joint merges over all columns and all their words. A histogram of more than ``most_words`` words
    stays in Spark; the merges are the same."""
    histogram = written(word_histogram(df, cols), "histogram")
    if histogram.limit(most_words + 1).count() <= most_words:
        merges = merges_of({r["word"]: r["n"] for r in histogram.collect()}, n_merges, min_pair)
    else:
        merges = distributed_merges(histogram, n_merges, min_pair)
    rows = [(k, a, b) for k, (a, b) in enumerate(merges)]
    return df.sparkSession.createDataFrame(rows, "rank int, left string, right string")


class Segmenter:
    """Subwords of words by merge rank; with a vocabulary, rare subwords are split again."""

    def __init__(self, merges: list[tuple[str, str]], vocab: set[str] | None = None):
        self.rank = {p: k for k, p in enumerate(merges)}
        self.parts = {a + b: (a, b) for a, b in reversed(merges)}
        self.vocab = vocab
        self.memo: dict[str, list[str]] = {}

    def __call__(self, word: str) -> list[str]:
        if word not in self.memo:
            if len(self.memo) > 200_000:
                self.memo.clear()
            self.memo[word] = self.split(word)
        return self.memo[word]

    def split(self, word: str) -> list[str]:
        if not word:
            return []
        symbols = [*word[:-1], word[-1] + END]
        while len(symbols) > 1:
            best = min(zip(symbols, symbols[1:]), key=lambda p: self.rank.get(p, 1 << 60))
            if best not in self.rank:
                break
            symbols = joined(symbols, best)
        return symbols if self.vocab is None else [x for s in symbols for x in self.undo(s)]

    def undo(self, symbol: str) -> list[str]:
        """A symbol out of the vocabulary falls back to what it was merged from."""
        if symbol in self.vocab or symbol not in self.parts:
            return [symbol]
        a, b = self.parts[symbol]
        return self.undo(a) + self.undo(b)


def segmented_words(words: DataFrame, merges: DataFrame, vocab: set[str] | None = None) -> DataFrame:
    """``words`` (with ``word``) plus ``subwords``: every distinct word is segmented once."""
    spark = words.sparkSession
    bound_arrow(spark)
    # The merge table is a parameter of the model (20,000 rows by default).
    table = [(r["left"], r["right"]) for r in merges.orderBy("rank").collect()]
    sent = spark.sparkContext.broadcast((table, vocab))

    def run(batches):
        cut = Segmenter(*sent.value)
        for batch in batches:
            found = [cut(w or "") for w in batch.column("word").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(found, pa.list_(pa.string()))], [*batch.schema.names, "subwords"]
            )

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in words.schema)
    return words.mapInArrow(run, f"{fields}, subwords array<string>")


def segment(df: DataFrame, col: str, merges: DataFrame, vocab: set[str] | None = None, key: str = "pair_id", out: str = "subwords") -> DataFrame:
    """``df`` with ``out``: the subwords of the token string ``col``, through a table of its distinct words."""
    words = df.select(F.explode(F.split(F.coalesce(F.col(col), F.lit("")), " ")).alias("word")).where("word != ''").distinct()
    table = written(segmented_words(words, merges, vocab), "subwords")
    rows = df.select(key, F.posexplode(F.split(F.coalesce(F.col(col), F.lit("")), " ")).alias("at", "word"))
    met = rows.join(table, "word").groupBy(key).agg(F.array_sort(F.collect_list(F.struct("at", "subwords"))).alias("x"))
    back = met.select(key, F.flatten(F.col("x.subwords")).alias(out))
    empty = F.array().cast("array<string>")
    return df.join(back, key, "left").withColumn(out, F.coalesce(out, empty))


def subword_strings(pairs: DataFrame, merges: DataFrame, vocab: set[str] | None = None, cols: tuple[str, ...] = ("src", "tgt")) -> DataFrame:
    """``pairs`` with the token strings of ``cols`` as blank-joined subwords: the input of neural models."""
    out = pairs
    for col in cols:
        cut = segment(pairs.select("pair_id", col), col, merges, vocab).select("pair_id", F.array_join("subwords", " ").alias("__cut"))
        out = out.join(cut, "pair_id").withColumn(col, F.col("__cut")).drop("__cut")
    return out


def vocab_threshold(df: DataFrame, cols: list[str], merges: DataFrame, k: int | None = 50) -> set[str] | None:
    """Subwords that occur at least ``k`` times when the columns are segmented; None for ``k=None``.

    At most one subword per merge and per character, so the set is bounded by the model.
    """
    if k is None:
        return None
    words = segmented_words(word_histogram(df, cols), merges)
    counts = words.select(F.explode("subwords").alias("s"), "n").groupBy("s").agg(F.sum("n").alias("n"))
    return {r["s"] for r in counts.where(F.col("n") >= k).collect()}


def with_subwords(pairs: DataFrame, merges: DataFrame, vocab: set[str] | None = None) -> DataFrame:
    """``pairs`` with s_src and s_tgt, the numbers of subwords: only the lengths of distinct words are joined."""
    words = word_histogram(pairs, ["src", "tgt"]).select("word")
    table = written(segmented_words(words, merges, vocab).select("word", F.size("subwords").alias("k")), "subword-lengths")
    rows = pairs.select("pair_id", F.explode(F.array(
        F.struct(F.lit("src").alias("side"), F.col("src").alias("text")), F.struct(F.lit("tgt").alias("side"), F.col("tgt").alias("text"))
    )).alias("x")).select("pair_id", "x.side", F.explode(F.split("x.text", " ")).alias("word"))
    sums = rows.join(table, "word").groupBy("pair_id").agg(
        F.sum(F.when(F.col("side") == "src", F.col("k")).otherwise(0)).alias("s_src"),
        F.sum(F.when(F.col("side") == "tgt", F.col("k")).otherwise(0)).alias("s_tgt"),
    )
    met = pairs.join(sums, "pair_id", "left")
    return met.withColumns({c: F.coalesce(F.col(c), F.lit(0)) for c in ("s_src", "s_tgt")})
