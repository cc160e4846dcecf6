"""Language-model scores: a log-bilinear model trained with noise-contrastive estimation.

Words fall into classes: each of the VOCAB most frequent training words is a class of its own, all
others go to one of RARE classes by their ending, and the end of a text is a class. The log-bilinear
part scores a class after the class before it (an inner product of two learned vectors plus a bias); batched
matrix products over all classes normalise it once for every context. A rare word then has its smoothed
share among the words of its class, so probabilities of all words add up to one.

What is learned from: every training document. Word counts and counts of neighbouring classes are summed over
the whole corpus. The corpus is dealt into shards of about SHARD_PAIRS pairs, so their number grows with it; every shard
takes the same number of steps in each of ROUNDS parallel rounds, whose weights are averaged by groups of GROUP shards.
So the pairs drawn are a fixed share of the corpus at every size (ROUNDS * STEPS * BATCH of SHARD_PAIRS).

The unigram base is add-half smoothing over training tokens. Counts of the most frequent words (a
checked size) are broadcast; rarer words are joined by shuffle. Null texts are empty: one end token. Very long texts are
scored whole, in stretches of whole rows. Workers split texts themselves, a stretch at a time, since rows of words from Spark cost
more CPU than all else; bytes that are no UTF-8 are replaced before. Words with equal counts (ties) rank by the word. Repeated rows are scored each time.
A null id counts as remainder 0. Extra columns are ignored. Empty tables give empty results; without training rows all
classes are equally likely.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.texts import frequent_rows, id_share, split_words, stretches
from pairsieve.runtime import bound_arrow, lean, repeatable, written

VOCAB, RARE = 2048, 512
#: Letters at the end of a rare word that choose its class.
ENDING = 3
DIM, ROUNDS, STEPS, BATCH, NOISE, RATE = 24, 3, 250, 2048, 96, 0.1
#: Neighbouring pairs of a shard, and shards whose weights are added together in one step.
SHARD_PAIRS, GROUP = 40_000_000, 64
#: Bytes of words and counts that are broadcast.
TABLE_BYTES = 24 << 20
#: Bytes of texts that a worker splits at once to count words, and to count pairs or score.
COUNT_BYTES, SLICE_BYTES = 16 << 20, 4 << 20

END, CLASSES = VOCAB + RARE, VOCAB + RARE + 1
START = CLASSES  # a context only


def rare_class(word: str) -> int:
    return VOCAB + zlib.crc32(word[-ENDING:].encode()) % RARE


class Classes:
    """Classes and counts of words inside a worker."""

    def __init__(self, top: list[str], counts: dict[str, int] | None = None):
        self.top = pa.array(top, pa.string())
        self.counts = counts or {}

    def of(self, distinct: pa.Array) -> np.ndarray:
        """The class of each word; ``rare_class`` by the distinct endings."""
        found = pc.index_in(distinct, value_set=self.top).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        endings = pc.utf8_slice_codeunits(distinct, -ENDING, None).dictionary_encode()
        kinds = np.array([rare_class(w) for w in endings.dictionary.to_pylist()], np.int64)
        return np.where(found >= 0, found, kinds[endings.indices.to_numpy()])

    @staticmethod
    def chain(classes: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(context, target, end position per row): each row's classes with START before and END after."""
        sizes = np.diff(bounds)
        total = len(classes) + len(sizes)
        ends = np.cumsum(sizes + 1) - 1
        target = np.full(total, END)
        inner = np.ones(total, bool)
        inner[ends] = False
        target[inner] = classes
        context = np.concatenate([[START], target[:-1]])
        context[np.concatenate([[0], ends[:-1] + 1])] = START
        return context, target, ends


def coded_words(text: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(distinct words, code of each word, first word of each row and the end) of texts."""
    words, bounds = split_words(text)
    coded = words.dictionary_encode()
    return coded.dictionary, coded.indices.to_numpy(), bounds


def text_rows(docs: DataFrame, text: str, parts: int, held: int) -> DataFrame:
    valid = F.make_valid_utf8(F.coalesce(F.col(text).cast("string"), F.lit("")))
    return docs.select("doc_id", (id_share(F.col("doc_id"), parts) == held).alias("held_out"), valid.alias("text"))


def word_counts(rows: DataFrame) -> DataFrame:
    """(word, n) over the training rows, written to the shared folder."""

    def count(batches):
        for batch in stretches(batches, "text", COUNT_BYTES):
            found = pc.value_counts(split_words(batch.column("text"))[0])
            for k in range(0, len(found), 100_000):
                yield pa.RecordBatch.from_arrays(found.slice(k, 100_000).flatten(), ["word", "n"])

    words = rows.where(~F.col("held_out")).select("text").mapInArrow(lean(count), "word string, n long")
    return written(words.groupBy("word").agg(F.sum("n").alias("n")), "word-counts")


def pair_counts(rows: DataFrame, top: list[str], shards: int) -> DataFrame:
    """(shard, key, n): neighbouring classes over all training rows; key = context * CLASSES + target.

    Each task sums its own pairs before the shuffle, and its share of the corpus goes to one shard.
    """
    shared = rows.sparkSession.sparkContext.broadcast(top)

    def count(batches):
        classes, sums = Classes(shared.value), np.zeros((CLASSES + 1) * CLASSES, np.int64)
        shard = TaskContext.get().partitionId() % shards
        for batch in stretches(batches, "text", SLICE_BYTES):
            distinct, codes, bounds = coded_words(batch.column("text"))
            context, target, _ = classes.chain(classes.of(distinct)[codes], bounds)
            np.add.at(sums, context * CLASSES + target, 1)
        keys = np.flatnonzero(sums)
        for k in range(0, len(keys), 100_000):
            part = keys[k : k + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), shard)), pa.array(part), pa.array(sums[part])], ["shard", "key", "n"])

    ready = repeatable(rows).where(~F.col("held_out")).select("text")
    return written(ready.mapInArrow(lean(count), "shard long, key long, n long").groupBy("shard", "key").agg(F.sum("n").alias("n")), "pairs")


class LogBilinear:
    """Context vectors q, target vectors r and biases b; score(c, w) = q[c] . r[w] + b[w]."""

    def __init__(self, q: np.ndarray, r: np.ndarray, b: np.ndarray):
        self.q, self.r, self.b = q, r, b

    @classmethod
    def start(cls, unigram: np.ndarray, seed: int = 5) -> LogBilinear:
        random = np.random.default_rng(seed)
        shape = (CLASSES, DIM)
        q = random.normal(0, 0.1, (CLASSES + 1, DIM)).astype(np.float32)
        return cls(q, random.normal(0, 0.1, shape).astype(np.float32), np.log(unigram).astype(np.float32))

    def train(self, context, target, weight, unigram, steps: int, seed: int) -> None:
        """Noise-contrastive estimation with Adagrad; the noise words of a batch are shared by its pairs."""
        random = np.random.default_rng(seed)
        reach = np.cumsum(weight.astype(np.float64))
        noise_reach = np.cumsum(unigram)
        shift = (np.log(NOISE) + np.log(unigram)).astype(np.float32)
        sizes = [np.full_like(x, 1e-6) for x in (self.q, self.r, self.b)]
        for _ in range(steps):
            at = np.searchsorted(reach, random.random(BATCH) * reach[-1], "right").clip(max=len(reach) - 1)
            c, w = context[at], target[at]
            v = np.searchsorted(noise_reach, random.random(NOISE) * noise_reach[-1], "right").clip(max=CLASSES - 1)
            qc, rw, rv = self.q[c], self.r[w], self.r[v]
            true = np.einsum("ij,ij->i", qc, rw) + self.b[w] - shift[w]
            fake = qc @ rv.T + self.b[v] - shift[v]
            up = 1 / (1 + np.exp(np.clip(true, -30, 30)))  # towards the data
            down = 1 / (1 + np.exp(-np.clip(fake, -30, 30)))  # away from the noise
            self.step(self.q, sizes[0], c, up[:, None] * rw - down @ rv)
            self.step(self.r, sizes[1], np.concatenate([w, v]), np.concatenate([up[:, None] * qc, -(down.T @ qc)]))
            self.step(self.b, sizes[2], np.concatenate([w, v]), np.concatenate([up, -down.sum(axis=0)]))

    @staticmethod
    def step(values, sizes, at, gradient) -> None:
        rows, where = np.unique(at, return_inverse=True)
        total = np.zeros((len(rows), *values.shape[1:]), np.float32)
        np.add.at(total, where, gradient.astype(np.float32))
        sizes[rows] += total * total
        values[rows] += RATE * total / np.sqrt(sizes[rows])

    def log_probs(self) -> np.ndarray:
        """[contexts, classes] normalised log10 probabilities, by blocks of matrix products."""
        out = np.empty((CLASSES + 1, CLASSES), np.float32)
        for k in range(0, CLASSES + 1, 512):
            s = self.q[k : k + 512] @ self.r.T + self.b
            top = s.max(axis=1, keepdims=True)
            out[k : k + 512] = (s - top - np.log(np.exp(s - top).sum(axis=1, keepdims=True))) / np.log(10)
        return out


def averaged(parts: DataFrame, shards: int) -> tuple[np.ndarray, ...] | None:
    """The mean weights of the shards (shard, w: packed weights, size 1), added by groups until one is left."""

    def add(batches):
        total, size, group = None, 0, 0
        for batch in batches:
            for shard, w, n in zip(*(batch.column(c).to_pylist() for c in ("shard", "w", "size"))):
                w = np.frombuffer(w, np.float64)
                total, size, group = w if total is None else total + w, size + n, shard // GROUP
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([group], pa.int64()), pa.array([total.tobytes()]), pa.array([size], pa.int64())], ["shard", "w", "size"])

    while shards > GROUP:
        groups = -(-shards // GROUP)
        dealt = parts.repartition(groups, F.floor(F.col("shard") / GROUP)).sortWithinPartitions("shard")
        parts = written(dealt.mapInArrow(_by_group(add), "shard long, w binary, size long"), "weights")
        shards = groups
    rows = parts.orderBy("shard").collect()
    if not rows:
        return None
    mean = np.sum([np.frombuffer(r["w"], np.float64) for r in rows], axis=0) / sum(r["size"] for r in rows)
    cuts = np.cumsum([(CLASSES + 1) * DIM, CLASSES * DIM])
    q, r, b = np.split(mean.astype(np.float32), cuts)
    return q.reshape(-1, DIM), r.reshape(-1, DIM), b


def _by_group(add):
    """``add`` for each run of rows with one group: a partition may hold several."""

    def run(batches):
        held, at = [], None
        for batch in batches:
            groups = batch.column("shard").to_numpy() // GROUP
            starts = np.flatnonzero(np.diff(groups, prepend=-1))
            for x, y in zip(starts, [*starts[1:], len(groups)]):
                if groups[x] != at and held:
                    yield from add(held)
                    held = []
                at = groups[x]
                held.append(batch.slice(x, y - x))
        yield from add(held)

    return run


def train(pairs: DataFrame, unigram: np.ndarray, shards: int) -> LogBilinear:
    """Rounds of parallel training over the shards; after each the shards' weights are averaged."""
    spark = pairs.sparkSession
    model = LogBilinear.start(unigram)
    for turn in range(ROUNDS):
        sent = spark.sparkContext.broadcast((model.q, model.r, model.b))

        def learn(batches, sent=sent, turn=turn):
            columns = [[batch.column(c).to_numpy(zero_copy_only=False) for c in ("shard", "key", "n")] for batch in batches]
            if not columns:
                return
            shard_of, keys, n = (np.concatenate(c) for c in zip(*columns))
            order = np.lexsort((keys, shard_of))
            shard_of, keys, n = shard_of[order], keys[order], n[order]
            for shard in np.unique(shard_of):
                own, weight = keys[shard_of == shard], n[shard_of == shard]
                part = LogBilinear(*(x.copy() for x in sent.value))
                part.train(own // CLASSES, own % CLASSES, weight, unigram, STEPS, 1000 * turn + int(shard))
                w = np.concatenate([x.ravel() for x in (part.q, part.r, part.b)]).astype(np.float64)
                yield pa.RecordBatch.from_arrays([pa.array([int(shard)], pa.int64()), pa.array([w.tobytes()]), pa.array([1], pa.int64())], ["shard", "w", "size"])

        found = pairs.repartition(shards, "shard").mapInArrow(learn, "shard long, w binary, size long")
        weights = averaged(found if shards <= GROUP else written(found, "weights"), shards)
        if weights is None:
            break
        model = LogBilinear(*weights)
    return model


def scores(docs: DataFrame, text: str = "text", parts: int = 5, held: int = 1, limit: int = TABLE_BYTES) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every row."""
    spark = docs.sparkSession
    bound_arrow(spark)
    rows = text_rows(docs, text, parts, held)
    counts = word_counts(rows)
    trained = rows.where(~F.col("held_out")).count()
    sums = counts.agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).first()
    total, distinct = (sums["n"] or 0) + trained, sums["v"] + (trained > 0)
    known = frequent_rows(counts, F.octet_length("word") + 16, limit)
    order = [(r["n"], r["word"]) for r in counts.orderBy(F.desc("n"), "word").limit(VOCAB).collect()]
    top = [w for _, w in order]

    # Mass and number of words of each rare class; the top words are taken off on the driver.
    ending = F.substring("word", -ENDING, ENDING)
    mass, kinds = np.zeros(CLASSES, np.int64), np.zeros(CLASSES, np.int64)
    for r in counts.groupBy(F.pmod(F.crc32(ending), F.lit(RARE)).alias("c")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect():
        mass[VOCAB + r["c"]], kinds[VOCAB + r["c"]] = r["n"], r["v"]
    for k, (n, w) in enumerate(order):
        c = rare_class(w)
        mass[c] -= n
        kinds[c] -= 1
        mass[k] = n
    mass[END] = trained
    unigram = (mass + 0.5) / (mass.sum() + 0.5 * CLASSES)
    shards = max(1, -(-total // SHARD_PAIRS))
    model = train(pair_counts(rows, top, shards), unigram, shards)
    within = np.where(np.arange(CLASSES) < VOCAB, 1.0, mass + 0.5 * (kinds + 1))
    within[END] = 1.0
    base_low = np.log10(total + 0.5 * (distinct + 1))

    sent = spark.sparkContext.broadcast(
        ((model.q, model.r, model.b), top, dict(zip(known["word"].to_pylist(), known["n"].to_pylist())), np.log10(within))
    )
    def score(batches):
        weights, top, known_counts, log_within = sent.value
        table = LogBilinear(*weights).log_probs()
        classes = Classes(top, known_counts)
        for batch in stretches(batches, "text", SLICE_BYTES):
            distinct, codes, bounds = coded_words(batch.column("text"))
            get = classes.counts.get
            seen = np.fromiter((get(w, -1) for w in distinct.to_pylist()), np.int64, len(distinct))
            kind = classes.of(distinct)
            # A word that is not in the broadcast table waits for the join.
            waits = seen < 0
            log_count = np.where(waits, 0.0, np.log10(np.maximum(seen, 0) + 0.5))
            inside = np.where(kind < VOCAB, 0.0, log_count - log_within[kind])
            context, target, ends = classes.chain(kind[codes], bounds)
            n = np.diff(bounds)
            owner = np.repeat(np.arange(len(n)), n)

            def per_row(x, owner=owner, rows=len(n)):
                return np.bincount(owner, x, minlength=rows)

            lbl = np.add.reduceat(table[context, target].astype(np.float64), np.concatenate([[0], ends[:-1] + 1]))
            late = waits[codes]
            late_bounds = np.concatenate([[0], np.cumsum(per_row(late.astype(float)).astype(np.int64))])
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    batch.column("held_out"),
                    pa.array(n + 1),
                    pa.array(per_row((seen > 0)[codes].astype(float)).astype(np.int64) + (trained > 0)),
                    pa.array(per_row(log_count[codes]) + np.log10(trained + 0.5) - (n + 1) * base_low),
                    pa.array(lbl + per_row(inside[codes])),
                    pa.ListArray.from_arrays(pa.array(late_bounds.astype(np.int32)), distinct.take(pa.array(codes[late]))),
                ],
                ["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", "late"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    first = rows.mapInArrow(
        score,
        f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, base_score double, score double, late array<string>",
    )
    columns = [
        "doc_id", "held_out", "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), "base_score", "score"
    ]
    first = written(first.withColumn("row", F.monotonically_increasing_id()), "first-scores")
    late = first.where(F.size("late") > 0).select("row", F.explode("late").alias("word")).join(counts, "word", "left")
    found = late.groupBy("row").agg(
        F.sum(F.log10(F.coalesce("n", F.lit(0)) + 0.5)).alias("more"), F.sum((F.col("n") > 0).cast("long")).alias("met")
    )
    more, met = F.coalesce("more", F.lit(0.0)), F.coalesce("met", F.lit(0))
    return (
        first.join(found, "row", "left")
        .withColumns({"base_score": F.col("base_score") + more, "score": F.col("score") + more, "n_known": F.col("n_known") + met})
        .select(*columns)
    )
