"""Rules that may each veto a sentence pair, their cascade and its accounting.

A pair goes if either side breaks a rule. Rules R1 to R5 and R7 need only counts that
:func:`with_stats` adds once; R6 compares the sides. Thresholds are compared as integers, so no
engine's rounding decides a case at the bound. A null or blank side has no tokens and fails R1; the other
rules keep such pairs. The reported verdict is the first broken rule in the order R1..R7 whatever
order is evaluated, because these rules are pure functions of the pair.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.functions import text as tx

NAMES = ["R1", "R2", "R3", "R4", "R5", "R6", "R7", "R8"]


@dataclass(frozen=True)
class RuleConfig:
    """Thresholds; the defaults are those of the reference."""

    min_words: int = 3
    avg_lo: int = 2
    avg_hi: int = 20
    ratio: str = "1.7"
    ratio_smooth: int = 1
    max_tokens: int = 50
    max_subwords: int = 100
    copy_abs: int | None = 1
    copy_rel: str | None = "0.15"
    copy_lower: bool = True
    copy_normalizer: str = "sum"
    min_share: str = "0.6"
    alphabet_src: str = "letters"
    alphabet_tgt: str = "letters"


DEFAULT = RuleConfig()


def with_stats(pairs: DataFrame, cfg: RuleConfig = DEFAULT) -> DataFrame:
    """Adds n_, c_ (characters), w_ (words with a letter) and a_ (words with a standard letter) of both sides."""
    out = pairs
    for side, alphabet in (("src", cfg.alphabet_src), ("tgt", cfg.alphabet_tgt)):
        text = F.col(side)
        n = tx.n_tokens(text)
        out = out.withColumns(
            {
                f"n_{side}": n,
                f"c_{side}": tx.n_chars(text, n),
                f"w_{side}": tx.n_with_letter(text, alphabet),
                f"a_{side}": tx.n_with_letter(text, "ascii"),
            }
        )
    return out


def _both(make) -> Column:
    return make("src") & make("tgt")


def min_words(k: int = 3) -> Column:
    """R1 keeps pairs with at least ``k`` words that have a letter, on both sides."""
    return _both(lambda s: F.col(f"w_{s}") >= k)


def avg_word_length(lo: int = 2, hi: int = 20) -> Column:
    """R2 keeps an average token length from ``lo`` to ``hi`` characters, both bounds included."""
    return _both(lambda s: (F.col(f"c_{s}") >= lo * F.col(f"n_{s}")) & (F.col(f"c_{s}") <= hi * F.col(f"n_{s}")))


def length_ratio(max_ratio: str = "1.7", smooth: int = 1) -> Column:
    """R3 keeps pairs whose longer side is at most ``max_ratio`` times the shorter, after ``smooth`` is added to
    both lengths. ``smooth=0`` is the unsmoothed form."""
    r = Fraction(max_ratio)
    a, b = F.col("n_src") + smooth, F.col("n_tgt") + smooth
    return r.denominator * F.greatest(a, b) <= r.numerator * F.least(a, b)


def max_tokens(k: int = 50) -> Column:
    """R4 keeps sides of at most ``k`` tokens."""
    return _both(lambda s: F.col(f"n_{s}") <= k)


def max_subwords(k: int = 100) -> Column:
    """R5 keeps sides of at most ``k`` subwords (columns s_src and s_tgt, see :mod:`subword`)."""
    return _both(lambda s: F.col(f"s_{s}") <= k)


def word_token_ratio(min_share: str = "0.6") -> Column:
    """R7 keeps sides of which at least ``min_share`` of the tokens have a standard letter."""
    r = Fraction(min_share)
    return _both(lambda s: r.denominator * F.col(f"a_{s}") >= r.numerator * F.col(f"n_{s}"))


def copy_limit(n_src: Column, n_tgt: Column, cfg: RuleConfig = DEFAULT) -> Column:
    """The largest distance at which R6 still rejects."""
    size = n_src + n_tgt if cfg.copy_normalizer == "sum" else F.greatest(n_src, n_tgt)
    bounds = []
    if cfg.copy_abs is not None:
        bounds.append(F.lit(cfg.copy_abs))
    if cfg.copy_rel is not None:
        r = Fraction(cfg.copy_rel)
        bounds.append(F.floor(r.numerator * size / r.denominator).cast("int"))
    return F.greatest(*bounds) if len(bounds) > 1 else bounds[0]


def copy_distance(cfg: RuleConfig = DEFAULT) -> Column:
    """R6 keeps pairs whose word edit distance D is over ``copy_abs`` and over ``copy_rel`` of both lengths.

    D is at least the difference of the lengths, and at least the number of words of one side that the other lacks; between sides
    of one length it is at most the number of places where they differ. So most pairs never reach the distance, copies
    neither; the others use Spark's banded distance up to the limit. Pairs with a blank side are kept.
    """
    limit = copy_limit(F.col("n_src"), F.col("n_tgt"), cfg)
    low = (lambda c: F.lower(c)) if cfg.copy_lower else (lambda c: c)
    a, b = (F.split(F.trim(low(F.coalesce(F.col(s), F.lit("")))), r"\s+") for s in ("src", "tgt"))
    far = (F.abs(F.col("n_src") - F.col("n_tgt")) > limit) | (F.col("n_src") == 0) | (F.col("n_tgt") == 0)
    apart = (F.size(F.array_except(a, b)) > limit) | (F.size(F.array_except(b, a)) > limit)
    differ = F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda same: ~same))
    close = (F.col("n_src") == F.col("n_tgt")) & ((a == b) | (differ <= limit))
    return F.when(far, F.lit(True)).when(close, F.lit(False)).when(apart, F.lit(True)).otherwise(tx.word_distance(a, b, limit) < 0)


def keep_columns(cfg: RuleConfig = DEFAULT, subwords: bool = False, without: tuple[str, ...] = ()) -> dict[str, Column]:
    """Rule name -> condition that keeps a pair."""
    found = {
        "R1": min_words(cfg.min_words),
        "R2": avg_word_length(cfg.avg_lo, cfg.avg_hi),
        "R3": length_ratio(cfg.ratio, cfg.ratio_smooth),
        "R4": max_tokens(cfg.max_tokens),
    }
    if subwords:
        found["R5"] = max_subwords(cfg.max_subwords)
    found |= {"R6": copy_distance(cfg), "R7": word_token_ratio(cfg.min_share)}
    return {k: v for k, v in found.items() if k not in without}


def cascade(
    pairs: DataFrame, until: str = "R7", cfg: RuleConfig = DEFAULT, subwords: bool = False, without: tuple[str, ...] = ()
) -> DataFrame:
    """``pairs`` with their counts and ``rejected_by``: the first rule up to ``until`` that the pair breaks, or null.

    One CASE expression, so costly rules run only on pairs that the cheap ones leave. With ``subwords``
    the columns s_src and s_tgt must be there (see :func:`pairsieve.operators.subword.with_subwords`).
    """
    verdict = F.lit(None).cast("string")
    for name, keep in reversed(list(keep_columns(cfg, subwords, without).items())):
        if name <= until:
            verdict = F.when(~keep, F.lit(name)).otherwise(verdict)
    return with_stats(pairs, cfg).withColumn("rejected_by", verdict)


def filtered(pairs: DataFrame, until: str = "R7", cfg: RuleConfig = DEFAULT, **how) -> DataFrame:
    """The pairs that the cascade leaves, with the columns of ``pairs``."""
    return cascade(pairs, until, cfg, **how).where("rejected_by IS NULL").select(*pairs.columns)


def funnel(judged: DataFrame, steps: list[str] | None = None) -> DataFrame:
    """step, name, pairs, src_tokens, tgt_tokens, removed and removed_pct (of that step's input), from one aggregation.

    Row 0 is the whole corpus. ``judged`` has n_src, n_tgt and rejected_by.
    """
    steps = steps or NAMES
    place = F.coalesce(*[F.when(F.col("rejected_by") == s, F.lit(k)) for k, s in enumerate(steps, 1)], F.lit(len(steps) + 1))
    per = judged.groupBy(place.alias("gone")).agg(
        F.count(F.lit(1)).alias("p"), F.sum("n_src").alias("s"), F.sum("n_tgt").alias("t")
    )  # at most one row per step
    names = judged.sparkSession.createDataFrame(list(enumerate(["all", *steps])), "step int, name string")
    left = F.col("gone") > F.col("step")

    def total(c):
        return F.coalesce(F.sum(F.when(left, F.col(c))), F.lit(0)).cast("long")

    here = F.coalesce(F.sum(F.when(F.col("gone") == F.col("step"), F.col("p"))), F.lit(0)).cast("long")
    rows = names.crossJoin(F.broadcast(per)).groupBy("step", "name").agg(  # steps times steps rows
        total("p").alias("pairs"), total("s").alias("src_tokens"), total("t").alias("tgt_tokens"), here.alias("removed")
    )
    share = F.when(F.col("pairs") + F.col("removed") > 0, 100.0 * F.col("removed") / (F.col("pairs") + F.col("removed")))
    return rows.withColumn("removed_pct", F.round(F.coalesce(share, F.lit(0.0)), 6))


def rule_flags(pairs: DataFrame, cfg: RuleConfig = DEFAULT) -> DataFrame:
    """``pairs`` with one boolean per rule (true: broken), each rule alone on the whole input."""
    stats = with_stats(pairs, cfg)
    return stats.select(*pairs.columns, *[(~c).alias(n) for n, c in keep_columns(cfg).items()])


def rule_overlap(pairs: DataFrame, cfg: RuleConfig = DEFAULT) -> DataFrame:
    """Which rules fire together: broken (names joined by +), pairs."""
    names = list(keep_columns(cfg))
    flags = rule_flags(pairs, cfg)
    broken = F.concat_ws("+", *[F.when(F.col(n), F.lit(n)) for n in names])
    return flags.groupBy(broken.alias("broken")).agg(F.count(F.lit(1)).alias("pairs"))


def copy_histogram(pairs: DataFrame, n: int | None = None, cfg: RuleConfig = DEFAULT) -> DataFrame:
    """bucket (hundredths of D over both lengths, capped at 100), pairs: the view by which the copy bound is chosen.

    ``n`` limits the input to about that many pairs, chosen by hash.
    """
    stats = with_stats(pairs, cfg).where("n_src > 0 AND n_tgt > 0")
    if n is not None:
        stats = stats.orderBy(F.md5(F.col("pair_id").cast("string"))).limit(n)
    a, b = (F.split(F.trim(F.lower(s)), r"\s+") for s in ("src", "tgt"))
    d = stats.select(tx.word_distance(a, b).alias("d"), (F.col("n_src") + F.col("n_tgt")).alias("size"))
    bucket = F.least(F.floor(100 * F.col("d") / F.col("size")).cast("int"), F.lit(100))
    return d.groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("pairs"))
