"""The methods as SQL functions of a session."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VERDICT = r"""
CASE WHEN NOT (pf_letter_tokens(src) >= 3 AND pf_letter_tokens(tgt) >= 3) THEN 'R1'
     WHEN NOT (length(replace(src, ' ', '')) BETWEEN 2 * pf_tokens(src) AND 20 * pf_tokens(src)
           AND length(replace(tgt, ' ', '')) BETWEEN 2 * pf_tokens(tgt) AND 20 * pf_tokens(tgt)) THEN 'R2'
     WHEN 10 * (greatest(pf_tokens(src), pf_tokens(tgt)) + 1) > 17 * (least(pf_tokens(src), pf_tokens(tgt)) + 1) THEN 'R3'
     WHEN greatest(pf_tokens(src), pf_tokens(tgt)) > 50 THEN 'R4'
     WHEN pf_word_distance(lower(src), lower(tgt)) <= 1
       OR 20 * pf_word_distance(lower(src), lower(tgt)) <= 3 * (pf_tokens(src) + pf_tokens(tgt)) THEN 'R6'
     WHEN NOT (10 * pf_standard_tokens(src) >= 6 * pf_tokens(src) AND 10 * pf_standard_tokens(tgt) >= 6 * pf_tokens(tgt)) THEN 'R7' END
"""


def register(spark: SparkSession) -> None:
    """pf_tokens, pf_letter_tokens, pf_standard_tokens, pf_word_distance and pf_verdict as SQL functions that Catalyst inlines;
    pf_ter as a vectorised function; pf_leave_one_out as a table function."""
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION pf_tokens(s STRING) RETURNS INT RETURN coalesce(regexp_count(s, '\\S+'), 0)")
    for name, kind in (("letter", r"\\p{L}"), ("standard", "A-Za-z")):
        spark.sql(
            f"CREATE OR REPLACE TEMPORARY FUNCTION pf_{name}_tokens(s STRING) RETURNS INT "
            rf"RETURN coalesce(regexp_count(regexp_replace(s, '[^\\s{kind}]+', ''), '\\S+'), 0)"
        )
    code = "array_join(transform(split({0}, ' '), w -> decode(unhex(lpad(hex(array_position(array_distinct(concat(split(a, ' '), split(b, ' '))), w) + 19968), 4, '0')), 'UTF-16BE')), '')"
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION pf_word_distance(a STRING, b STRING) RETURNS INT "
        f"RETURN levenshtein({code.format('a')}, {code.format('b')})"
    )
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pf_verdict(src STRING, tgt STRING) RETURNS STRING RETURN {VERDICT}")

    from pairsieve.operators.measures import shift_edits

    @F.pandas_udf("double")
    def ter(hyp: pd.Series, ref: pd.Series) -> pd.Series:
        pairs = [((h or "").split(), (r or "").split()) for h, r in zip(hyp, ref)]
        return pd.Series([100.0 * shift_edits(h, r) / max(1, len(r)) for h, r in pairs])

    spark.udf.register("pf_ter", ter)

    @F.udtf(returnType="position int, rest string")
    class LeaveOneOut:
        def eval(self, text: str):
            tokens = (text or "").split()
            for k in range(len(tokens)):
                yield k + 1, " ".join(tokens[:k] + tokens[k + 1 :])

    spark.udtf.register("pf_leave_one_out", LeaveOneOut)


def register_models(
    spark: SparkSession, recurrent=None, merges: list[tuple[str, str]] | None = None, lexicon: DataFrame | None = None, most: int = 1_000_000
) -> None:
    """pf_lm_score(text) by a recurrent model, pf_subwords(word) by a merge list and pf_lex_score(src, tgt) by a lexicon
    (f, e, t) of at most ``most`` rows, where given. A larger lexicon scores pairs with ``lexicon.score``, by joins."""
    if lexicon is not None:
        rows = lexicon.limit(most + 1).collect()
        if len(rows) > most:
            raise ValueError("this lexicon is too large for a function; use lexicon.score")
        probs: dict[str, dict[str, float]] = {}
        for r in rows:
            probs.setdefault(r["f"], {})[r["e"]] = r["t"]
        known = spark.sparkContext.broadcast(probs)

        @F.pandas_udf("double")
        def lex_score(src: pd.Series, tgt: pd.Series) -> pd.Series:
            found = []
            for s, t in zip(src, tgt):
                words = ["", *(s or "").split()]
                sums = (sum(known.value.get(f, {}).get(e, 0.0) for f in words) for e in (t or "").split())
                found.append(sum(math.log(max(z, 1e-7) / len(words)) for z in sums))
            return pd.Series(found, dtype="float64")

        spark.udf.register("pf_lex_score", lex_score)
    if recurrent is not None:
        sent = spark.sparkContext.broadcast(recurrent)

        @F.pandas_udf("double")
        def lm_score(text: pd.Series) -> pd.Series:
            return pd.Series(sent.value.log_probs([(t or "").split() for t in text]))

        spark.udf.register("pf_lm_score", lm_score)
    if merges is not None:
        from pairsieve.operators.subword import Segmenter

        table = spark.sparkContext.broadcast(merges)

        @F.pandas_udf("array<string>")
        def subwords(word: pd.Series) -> pd.Series:
            cut = Segmenter(table.value)
            return pd.Series([cut(w or "") for w in word])

        spark.udf.register("pf_subwords", subwords)


def verdict_view(spark: SparkSession, pairs: DataFrame, name: str = "verdicts") -> None:
    """A temporary view of the pairs with the verdict of the rules, all in SQL."""
    register(spark)
    pairs.createOrReplaceTempView(f"{name}_input")
    spark.sql(f"CREATE OR REPLACE TEMPORARY VIEW {name} AS SELECT *, pf_verdict(src, tgt) AS rejected_by FROM {name}_input")



def ranking_views(spark: SparkSession, judged: DataFrame, budget: int, name: str = "pf") -> None:
    """Temporary views of a judged corpus (pair_id, src, tgt, score, rejected_by): <name>_scores, <name>_ranked (with the rank of
    every pair) and <name>_selected (the best pairs within ``budget`` target tokens, rejected ones never)."""
    from pairsieve.operators import rank

    judged.createOrReplaceTempView(f"{name}_scores")
    rank.rank(judged).createOrReplaceTempView(f"{name}_ranked")
    rank.subsample(judged.where("rejected_by IS NULL"), budget).createOrReplaceTempView(f"{name}_selected")
