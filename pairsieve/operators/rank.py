"""Scores of pairs, the full ranking, and selections up to a token budget."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.functions import text as tx

PENALTY = -1000.0
#: Buckets of one histogram step, and rows that one sort may take.
BUCKETS, SORT_ROWS = 4096, 100_000


def combine(df: DataFrame, cols: list[str], weights: list[float] | None = None, length_norm: str = "none", out: str = "score") -> DataFrame:
    """``df`` with the weighted mean of its log-probability columns.

    ``length_norm="tokens"`` divides by the tokens of both sides and an end mark each. A missing score of a
    pair that is not rejected is an error, never a zero.
    """
    weights = weights or [1.0] * len(cols)
    total = sum(F.col(c) * w for c, w in zip(cols, weights)) / sum(weights)
    if length_norm == "tokens":
        total = total / (tx.n_tokens(F.col("src")) + tx.n_tokens(F.col("tgt")) + 2)
    elif length_norm != "none":
        raise ValueError("length_norm must be none or tokens")
    if "rejected_by" in df.columns:
        missing = total.isNull() & F.col("rejected_by").isNull()
    else:
        missing = total.isNull()
    return df.withColumn(out, F.when(missing, F.raise_error(F.lit("a pair has no score"))).otherwise(total).cast("double"))


def penalize(df: DataFrame, penalty: float = PENALTY, score: str = "score") -> DataFrame:
    """Rejected pairs stay, with ``penalty`` added; without a model score they have the penalty alone."""
    rejected = F.col("rejected_by").isNotNull()
    return df.withColumn(score, F.when(rejected, F.coalesce(score, F.lit(0.0)) + penalty).otherwise(F.col(score)))


def rank(df: DataFrame, score: str = "score", strict_reject: bool = False) -> DataFrame:
    """``df`` with ``rank`` from 1: best score first, ties by pair_id. ``strict_reject`` puts all rejected pairs last
    even where a long pair's log probability is under the penalty."""
    from pairsieve.sources.views import numbered

    last = F.col("rejected_by").isNotNull().cast("int") if strict_reject else F.lit(0)
    keyed = df.withColumns({"__last": last, "__down": -F.col(score)})
    return numbered(keyed, "__last", "__down", "pair_id", name="rank").drop("__last", "__down")


def token_count(side: str = "tgt", unit: str = "tokens") -> Column:
    """Tokens (or subwords, columns s_src and s_tgt) of a side or of both."""
    def one(s):
        return F.col(f"s_{s}") if unit == "subwords" else tx.n_tokens(F.col(s))

    return (one("src") + one("tgt") if side == "both" else one(side)).cast("long")


def subsample(df: DataFrame, budget: int, side: str = "tgt", unit: str = "tokens", score: str = "score") -> DataFrame:
    """The best pairs, in order of score (ties by pair_id), whose running token total stays within ``budget``.

    A histogram of the score finds the bucket where the total crosses the budget; that bucket is cut again
    until it is small, first by score and then by pair_id, and only it is sorted. No global window.
    """
    rows = df.withColumns({"__n": token_count(side, unit), "__s": F.col(score).cast("double")}).where("__s IS NOT NULL")
    taken, left = F.lit(False), budget
    inside = F.lit(True)
    for key in ("__s", "pair_id"):
        down = key == "__s"
        while True:
            low, high, n, tokens = rows.where(inside).agg(F.min(key), F.max(key), F.count(F.lit(1)), F.sum("__n")).first()
            if not n:
                return rows.where(taken).drop("__n", "__s")
            if tokens <= left:
                return rows.where(taken | inside).drop("__n", "__s")
            if n <= SORT_ROWS or low == high:
                break
            width = (high - low) / BUCKETS
            step = F.floor((F.col(key) - F.lit(low)) / F.lit(width)).cast("long") if width else F.lit(0)
            step = F.least(step, F.lit(BUCKETS - 1))
            place = (F.lit(BUCKETS - 1) - step) if down else step
            sums = rows.where(inside).groupBy(place.alias("b")).agg(F.sum("__n").alias("n")).orderBy("b").collect()
            for r in sums:
                if r["n"] > left:
                    edge = r["b"]
                    break
                left -= r["n"]
            taken = taken | (inside & (place < edge))
            inside = inside & (place == edge)
            if len(sums) == 1:
                break
        if n <= SORT_ROWS:
            break
    edge_rows = rows.where(inside)
    running = F.sum("__n").over(Window.orderBy(F.desc("__s"), "pair_id").rowsBetween(Window.unboundedPreceding, 0))
    last = edge_rows.withColumn("__run", running).where(F.col("__run") <= left).drop("__run")  # SORT_ROWS at most
    return rows.where(taken).unionByName(last).drop("__n", "__s")


def random_score(seed: int, key: Column) -> Column:
    """A hash number of (seed, key) that any engine can rebuild."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), key.cast("string"))), 1, 12), 16, 10).cast("double")


def random_subsample(df: DataFrame, budget: int, seed: int = 1, side: str = "tgt", unit: str = "tokens") -> DataFrame:
    """Random pairs up to a token budget: the baseline without a ranking."""
    return subsample(df.withColumn("__r", random_score(seed, F.col("pair_id"))), budget, side, unit, "__r").drop("__r")


def budget_of(raw: DataFrame, share: float) -> int:
    """``share`` of the target tokens of the unfiltered corpus."""
    return int((raw.agg(F.sum(tx.n_tokens(F.col("tgt")))).first()[0] or 0) * share)
