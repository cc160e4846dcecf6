"""Mixing sources to target weights by Poisson replication.

A source with n rows and target share w gets the mean repetition rate ``total * w / n``. Each document
draws a number of copies by inverting the Poisson distribution of its source at a point hashed from
a seed and the document, so the draw is the same on every run and every machine; it is exploded by that
number, and the copies are shuffled globally by a hash.

A source without a target gets weight 0 and leaves; a null source is a source of its own. Rows with a
null id draw by their text, null, empty or very long. Repeated rows (and ties of ids) draw the same number and are
dealt apart by their place in the input. Extra columns pass through: ``mix`` gives the columns of the input, whatever
their names; ``replicate`` adds ``rate``, ``n_copies`` and ``copy`` and replaces columns of these names. Empty
tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.texts import checked_broadcast
from pairsieve.runtime import repeatable, written

#: Entries of a distribution function that are added up together.
CHUNK = 256


def rates(
    docs: DataFrame, weights: dict[str | None, float] | None = None, temperature: float = 0.5, epochs: float = 1.0
) -> DataFrame:
    """source, n, rate and cdf: the Poisson distribution function of the rate at 0, 1, 2, ...

    ``weights`` gives relative target shares; without it a share goes with n to the power
    ``temperature``. ``epochs`` times the rows of the table are expected in all.
    """
    counts = docs.groupBy("source").agg(F.count(F.lit(1)).alias("n"))
    if weights is None:
        weighed = counts.withColumn("w", F.pow(F.col("n").cast("double"), F.lit(temperature)))
    else:
        given = docs.sparkSession.createDataFrame(list(weights.items()), "name string, w double")
        weighed = counts.join(given, counts["source"].eqNullSafe(given["name"]), "left").select(
            "source", "n", F.coalesce("w", F.lit(0.0)).alias("w")
        )
    totals = weighed.agg(F.sum("n").alias("rows"), F.sum("w").alias("mass"))
    rated = weighed.crossJoin(F.broadcast(totals)).withColumn(  # one row
        "rate", F.lit(epochs) * F.col("rows") * F.col("w") / (F.col("mass") * F.col("n"))
    )
    return rated.select("source", "n", "rate", poisson_cdf(F.col("rate")).alias("cdf"))


def poisson_cdf(rate: Column) -> Column:
    """Array of P(X <= k) for k from 0 until 12 standard deviations and 20 above the mean.

    Entries are added to a fixed-length array of terms by chunks of CHUNK, so that a long array is not copied at each step.
    """
    last = F.ceil(rate + 12 * F.sqrt(rate) + 20).cast("int")
    log_rate = F.log(F.greatest(rate, F.lit(1e-300)))

    def inside(state, k):
        log_factorial = state["lf"] + F.log(F.greatest(k, F.lit(1)).cast("double"))
        total = state["s"] + F.exp(k * log_rate - rate - log_factorial)
        return F.struct(log_factorial.alias("lf"), total.alias("s"), F.concat(state["part"], F.array(total)).alias("part"))

    def step(state, chunk):
        start = F.struct(state["lf"].alias("lf"), state["s"].alias("s"), F.array().cast("array<double>").alias("part"))
        ks = F.sequence(chunk, F.least(chunk + CHUNK - 1, last))
        return F.aggregate(
            ks, start, inside, lambda x: F.struct(x["lf"].alias("lf"), x["s"].alias("s"), F.concat(state["all"], x["part"]).alias("all"))
        )

    start = F.struct(F.lit(0.0).alias("lf"), F.lit(0.0).alias("s"), F.array().cast("array<double>").alias("all"))
    return F.aggregate(F.sequence(F.lit(0), last, F.lit(CHUNK)), start, step, lambda s: s["all"])


def point(seed: int, key: Column) -> Column:
    """A number in (0, 1) from 32 bits of a hash."""
    bits = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), key)), 1, 8), 16, 10).cast("double")
    return (bits + 0.5) / float(1 << 32)


def _copies(docs: DataFrame, weights, temperature: float, epochs: float, seed: int) -> DataFrame:
    """row (all columns of ``docs``), rate, n_copies and copy, dealt and ordered by a hash."""
    docs = repeatable(docs)
    table = written(rates(docs, weights, temperature, epochs), "rates").select("source", "rate", "cdf")
    key = F.coalesce(F.col("doc_id").cast("string"), F.md5(F.coalesce("text", F.lit(""))))
    drawn = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("source").alias("own"), key.alias("key"),
        F.monotonically_increasing_id().alias("place"),
    ).withColumn("u", point(seed, F.col("key")))
    side = checked_broadcast(table, size=8 * F.size("cdf"))
    met = drawn.join(side, F.col("own").eqNullSafe(F.col("source")))
    counted = met.select("row", "key", "place", "rate", F.size(F.filter("cdf", lambda c: c <= F.col("u"))).cast("long").alias("n_copies"))
    copies = counted.where("n_copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), "n_copies")))
    dealt = copies.withColumn("deal", F.xxhash64(F.lit(seed), "key", "copy", "place")).drop("key", "place")
    return dealt.repartition("deal").sortWithinPartitions("deal").drop("deal")


def replicate(
    docs: DataFrame,
    weights: dict[str | None, float] | None = None,
    temperature: float = 0.5,
    epochs: float = 1.0,
    seed: int = 17,
) -> DataFrame:
    """``docs`` with rate, n_copies and copy (1..n_copies), one row per copy, in a globally shuffled order."""
    docs = docs.drop("rate", "n_copies", "copy")
    copies = _copies(docs, weights, temperature, epochs, seed)
    return copies.select(*[F.col("row").getField(c).alias(c) for c in docs.columns], "rate", "n_copies", "copy")


def mix(
    docs: DataFrame,
    weights: dict[str | None, float] | None = None,
    temperature: float = 0.5,
    epochs: float = 1.0,
    seed: int = 17,
) -> DataFrame:
    """The copies that ``replicate`` makes, with the columns of ``docs`` alone, as they were."""
    copies = _copies(docs, weights, temperature, epochs, seed)
    return copies.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
