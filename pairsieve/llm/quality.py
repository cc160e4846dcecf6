"""Quality rules on documents, and verdicts on their hosts.

Each document has plain figures and fails or passes each of five rules; two of them are the base rule. Failures are
summed per rule and host (the column ``source``). For each rule a beta prior, fitted to the hosts' rates by the method of
moments, shrinks the rate of small hosts; a host goes by a rule when its shrunk rate is over the prior's mean and
OUTLIER standard deviations, within HOST_LIMITS. Documents of a host that goes leave with it, whatever they are like.

Null and empty texts have no words and fail. Very long texts are counted whole. A null host is a host of its own. Repeated
rows count each time and come back each time; a rate that ties with its limit stays. Extra columns are ignored. Empty tables
give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.texts import checked_broadcast, words_of
from pairsieve.runtime import bound_arrow, written

# Fixed values of the base rule.
SYMBOLS = "#*$%&|<>"
LEAST_WORDS, MOST_REPEAT_PERCENT = 50, 50

#: Standard deviations of the prior over its mean that a host may fail, and the range that the limit stays in.
OUTLIER, HOST_LIMITS = 2.0, (0.3, 0.5)
#: Words handled together inside a worker.
SLICE_WORDS = 1_000_000


def repeat_words(words: pa.ListArray) -> list[int]:
    """Per row: words that lie in a three-word window found twice or more in the row."""
    offsets = words.offsets.to_numpy().astype(np.int64)
    counts, row, rows = [], 0, len(words)
    while row < rows:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + SLICE_WORDS, "right")) - 1)
        flat = words.values.slice(offsets[row], offsets[end] - offsets[row])
        bounds = offsets[row : end + 1] - offsets[row]
        coded = flat.dictionary_encode()
        code, kinds = coded.indices.to_numpy().astype(np.int64), max(1, len(coded.dictionary))
        owner = np.repeat(np.arange(end - row), np.diff(bounds))
        seen = np.zeros(len(code), bool)
        if len(code) > 2:
            inside = owner[:-2] == owner[2:]
            # Exact numbers for pairs and then for triples of words, so that no product overflows.
            _, pair = np.unique(code[:-1] * kinds + code[1:], return_inverse=True)
            window = pair[:-1] * kinds + code[2:]
            at = np.flatnonzero(inside)
            order = at[np.lexsort((window[at], owner[at]))]
            same = (window[order[1:]] == window[order[:-1]]) & (owner[order[1:]] == owner[order[:-1]])
            twice = np.zeros(len(order), bool)
            twice[1:] |= same
            twice[:-1] |= same
            hit = order[twice]
            for k in range(3):
                seen[hit + k] = True
        counts += np.bincount(owner[seen], minlength=end - row).tolist()
        row = end
    return counts


def figures(docs: DataFrame, text: str = "text", host: str = "source") -> DataFrame:
    """doc_id, host, n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words and base_failed of every row."""
    bound_arrow(docs.sparkSession)
    body = F.coalesce(F.col(text), F.lit(""))
    lines = docs.select("doc_id", F.col(host).alias("host"), body.alias("body"), words_of(body).alias("words")).select(
        "doc_id",
        "host",
        "words",
        F.length(F.translate("body", " \t\n\x0b\x0c\r", "")).cast("long").alias("word_chars"),
        (F.length("body") - F.length(F.translate("body", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        F.filter(F.split("body", "\n"), lambda x: F.length(F.translate(x, " \t\x0b\x0c\r", "")) > 0).alias("lines"),
    )
    counted = lines.select(
        "doc_id",
        "host",
        F.size("words").cast("long").alias("n_words"),
        "word_chars",
        "n_symbols",
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        "words",
    )

    def add_repeats(batches):
        for batch in batches:
            repeats = pa.array(repeat_words(batch.column("words")), pa.int64())
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:-1], repeats], [*batch.schema.names[:-1], "n_repeat_words"]
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    done = counted.mapInArrow(
        add_repeats,
        f"doc_id {kind}, host string, n_words long, word_chars long, n_symbols long, n_lines long, n_dup_lines long, n_repeat_words long",
    )
    return done.withColumn("base_failed", RULES["short"]() | RULES["repeats"]())


#: What fails a rule, by the figures of a document.
RULES = {
    "short": lambda: F.col("n_words") < LEAST_WORDS,
    "repeats": lambda: 100 * F.col("n_repeat_words") > MOST_REPEAT_PERCENT * F.col("n_words"),
    "symbols": lambda: 10 * F.col("n_symbols") > F.col("n_words"),
    "lines": lambda: 10 * F.col("n_dup_lines") > 3 * F.col("n_lines"),
    "lengths": lambda: (F.col("word_chars") < 2 * F.col("n_words")) | (F.col("word_chars") > 12 * F.col("n_words")),
}


def host_rates(rows: DataFrame, limits: tuple[float, float] = HOST_LIMITS) -> DataFrame:
    """host, rule, n, failed, shrunk (posterior mean of the failure rate), most (its limit) for every host and rule.

    The prior beta(a, b) of a rule has the mean of all rows and the spread of the hosts' rates beyond what
    binomial noise explains; one row of sums over the hosts fits it.
    """
    summed = rows.groupBy("host").agg(F.count(F.lit(1)).alias("n"), *[F.sum(fails().cast("long")).alias(rule) for rule, fails in RULES.items()])
    each = F.explode(F.array(*[F.struct(F.lit(rule).alias("rule"), F.col(rule).alias("failed")) for rule in RULES]))
    hosts = summed.select("host", "n", each.alias("x")).select("host", "n", "x.rule", "x.failed")
    rate = F.col("failed") / F.col("n")
    sums = hosts.groupBy("rule").agg(
        (F.sum("failed") / F.sum("n")).alias("mean"),
        F.sum(F.col("n") * rate * rate).alias("square"),
        F.sum("n").alias("rows"),
        F.count(F.lit(1)).alias("hosts"),
        F.sum(F.col("n").cast("double") * F.col("n")).alias("nn"),
    )
    spread = F.greatest(F.col("square") / F.col("rows") - F.col("mean") * F.col("mean"), F.lit(0.0))
    noise = F.col("mean") * (1 - F.col("mean"))
    between = (spread - noise * F.col("hosts") / F.col("rows")) / F.greatest(
        1 - F.col("nn") / (F.col("rows").cast("double") * F.col("rows")), F.lit(1e-9)
    )
    strength = F.when(between > 0, F.greatest(noise / between - 1, F.lit(1.0))).otherwise(F.lit(1e6))
    prior = sums.select(F.col("rule").alias("of"), "mean", F.least(strength, F.lit(1e6)).alias("strength"))
    shrunk = (F.col("failed") + F.col("mean") * F.col("strength")) / (F.col("n") + F.col("strength"))
    deviation = F.sqrt(F.col("mean") * (1 - F.col("mean")) / (F.col("strength") + 1))
    most = F.least(F.greatest(F.col("mean") + OUTLIER * deviation, F.lit(limits[0])), F.lit(limits[1]))
    met = hosts.join(F.broadcast(prior), F.col("rule") == F.col("of"))  # a row per rule
    return met.select("host", "rule", "n", "failed", shrunk.alias("shrunk"), most.alias("most"))


def host_verdicts(rates: DataFrame) -> DataFrame:
    """host, host_rate (the shrunk rate that is highest against its limit) and rejected of every host."""
    return rates.groupBy("host").agg(
        F.max(F.struct((F.col("shrunk") - F.col("most")).alias("over"), "shrunk")).getField("shrunk").alias("host_rate"),
        F.max(F.col("shrunk") > F.col("most")).alias("rejected"),
    )


def verdicts(docs: DataFrame, text: str = "text", host: str = "source", limits: tuple[float, float] = HOST_LIMITS) -> DataFrame:
    """The figures of every row with host_rate, host_rejected and kept."""
    rows = written(figures(docs, text, host), "figures")
    hosts = written(host_verdicts(host_rates(rows, limits)), "hosts").withColumnRenamed("host", "h")
    met = rows.join(checked_broadcast(hosts, size=F.octet_length("h") + 16), rows["host"].eqNullSafe(hosts["h"]))
    return met.select(
        *[c for c in rows.columns if c not in ("host", "n_lines")],
        "host_rate",
        F.col("rejected").alias("host_rejected"),
        (~F.col("base_failed") & ~F.col("rejected")).alias("kept"),
    )
