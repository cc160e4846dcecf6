"""Preparation of raw pairs: normalisation, tokens, frequent casing, and the repetition filter."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.functions import text as tx
from pairsieve.runtime import written

#: Words of a casing model that may be broadcast; a larger model is joined by shuffle.
BROADCAST_WORDS = 500_000


def normalize(text: Column, hash_to: str = "_") -> Column:
    """Raw text without invisible characters and without the reserved separator."""
    return tx.replace_hash(tx.strip_invisible(text), hash_to)


def learn_casing(df: DataFrame, cols: list[str], skip_initial: bool = False) -> DataFrame:
    """(lower, surface, n): the most frequent casing of each word of the token-string columns; ties go to the
    first in byte order. ``skip_initial`` leaves out the first word of each sentence, whose casing says little."""
    start = 2 if skip_initial else 1
    arrays = [F.slice(F.split(c, " "), start, F.size(F.split(c, " "))) for c in cols]
    words = df.select(F.explode(F.concat(*arrays)).alias("surface")).where("surface != ''")
    counts = words.groupBy(F.lower("surface").alias("lower"), "surface").agg(F.count(F.lit(1)).alias("n"))
    # The least negative count, then the least surface form: one struct orders both.
    best = counts.groupBy("lower").agg(F.min(F.struct((-F.col("n")).alias("k"), "surface")).alias("x"))
    return best.select("lower", F.col("x.surface").alias("surface"), (-F.col("x.k")).alias("n"))


def apply_casing(df: DataFrame, col: str, model: DataFrame, key: str = "pair_id") -> DataFrame:
    """``df`` with ``col`` (a token string) in its frequent casing; unknown words stay as they are.

    The words of the corpus meet the model in a join; the model side is broadcast when its checked size allows.
    ``key`` must be unique.
    """
    model = model.select("lower", "surface")
    small = model.limit(BROADCAST_WORDS + 1).count() <= BROADCAST_WORDS
    words = df.select(key, F.posexplode(F.split(col, " ")).alias("at", "w")).withColumn("lower", F.lower("w"))
    met = words.join(F.broadcast(model) if small else model, "lower", "left")
    cased = met.groupBy(key).agg(
        F.array_sort(F.collect_list(F.struct("at", F.coalesce("surface", "w").alias("w")))).alias("x")  # one sentence
    )
    joined = cased.select(key, F.array_join(F.col("x.w"), " ").alias("__cased"))
    return df.join(joined, key, "left").withColumn(col, F.coalesce("__cased", F.col(col))).drop("__cased")


def drop_repetitions(df: DataFrame, col: str = "text", run: int = 3) -> DataFrame:
    """Sentences (token strings) without ``run`` equal tokens in a row; for language-model training."""
    tokens = df.withColumn("__tok", F.split(col, " "))
    return tokens.where(~tx.has_run(F.col("__tok"), run)).drop("__tok")


def prepare(
    pairs: DataFrame, src_lang: str = "de", tgt_lang: str = "en", casing: bool = True, hash_to: str = "_", skip_initial: bool = False
) -> DataFrame:
    """Raw pairs (pair_id, src, tgt) to prepared ones: normalise, tokenize, unescape, squeeze, frequent casing."""
    ready = pairs
    for col, lang in (("src", src_lang), ("tgt", tgt_lang)):
        raw = normalize(F.coalesce(F.col(col), F.lit("")), hash_to)
        # Escapes are resolved before marks are parted, else an entity would fall into pieces.
        ready = ready.withColumn(col, tx.token_string(tx.unescape_entities(raw), lang))
    if not casing:
        return ready
    ready = written(ready, "prepared")
    for col in ("src", "tgt"):
        ready = apply_casing(ready, col, learn_casing(ready, [col], skip_initial))
    return ready
