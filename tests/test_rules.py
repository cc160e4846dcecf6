from collections import Counter

import pytest
from pyspark.sql import functions as F

from pairsieve.functions import sql
from pairsieve.functions import text as tx
from pairsieve.operators import rules


def words(n, w="ab"):
    return " ".join([w] * n)


EDGES = [
    ("one two", "one two three", "R1"),
    ("one two three", "eins zwei drei", None),
    ("one 22 333 ...", "eins zwei drei", "R1"),
    (None, "eins zwei drei", "R1"),
    ("", "", "R1"),
    ("ab cd ef", "gh ij kl", None),
    ("a b cd ef", "gh ij kl mn", "R2"),
    (" ".join(["x" * 20] * 3), "gh ij kl", None),
    (" ".join(["x" * 20] * 2 + ["x" * 21]), "gh ij kl", "R2"),
    (words(16), words(9, "cd"), None),
    (words(17), words(9, "cd"), "R3"),
    (words(9), words(17, "cd"), "R3"),
    (words(50), words(50, "cd"), None),
    (words(51), words(51, "cd"), "R4"),
    ("ab cd ef", "ab cd ef", "R6"),
    ("AB cd ef", "ab CD xy", "R6"),
    ("ab cd ef", "ab xx yy", None),
    (words(7) + " q1a q2a q3a", words(7) + " r1a r2a r3a", "R6"),  # D = 3 of 20
    (words(6) + " q1a q2a q3a", words(6) + " r1a r2a r3a", None),  # D = 3 of 18
    ("aa bb cc 11 22", "dd ee ff gg hh", None),  # 3 of 5 is the bound
    ("aa bb cc 11 22 33", "dd ee ff gg hh ii", "R7"),
    ("aa bb cc", "Ää öö üü", "R7"),
]


def test_every_threshold(spark):
    pairs = spark.createDataFrame([(k, a, b) for k, (a, b, _) in enumerate(EDGES)], "pair_id long, src string, tgt string")
    got = {r.pair_id: r.rejected_by for r in rules.cascade(pairs).collect()}
    want = {k: e for k, (_, _, e) in enumerate(EDGES)}
    assert got == want
    swapped = pairs.select("pair_id", F.col("tgt").alias("src"), F.col("src").alias("tgt"))
    assert {r.pair_id: r.rejected_by for r in rules.cascade(swapped).collect()} == want
    sql.register(spark)
    pairs.createOrReplaceTempView("edges")
    by_sql = {r.pair_id: r.v for r in spark.sql("SELECT pair_id, pf_verdict(src, tgt) AS v FROM edges").collect()}
    assert by_sql == want


def test_prefixes_and_variants(spark):
    pairs = spark.createDataFrame([(1, words(17), words(9, "cd")), (2, "aa bb cc 11 22 33", "dd ee ff gg hh ii")], "pair_id long, src string, tgt string")
    assert [r.rejected_by for r in rules.cascade(pairs, "R2").collect()] == [None, None]
    assert rules.filtered(pairs, "R7", without=("R3", "R7")).count() == 2
    stats = rules.with_stats(pairs.where("pair_id = 1"))
    assert not stats.select(rules.length_ratio(smooth=0)).first()[0]
    loose = rules.RuleConfig(copy_normalizer="max", copy_lower=False)
    assert rules.cascade(pairs, cfg=loose).count() == 2


def test_funnel_adds_up(spark):
    judged = rules.with_stats(
        spark.createDataFrame([(k, "aa bb cc", "dd ee ff") for k in range(6)], "pair_id long, src string, tgt string")
    ).withColumn("rejected_by", F.when(F.col("pair_id") < 2, "R1").when(F.col("pair_id") == 2, "R6"))
    rows = {r.name: r for r in rules.funnel(judged).collect()}
    assert (rows["all"].pairs, rows["R1"].pairs, rows["R6"].pairs, rows["R8"].pairs) == (6, 4, 3, 3)
    assert rows["R6"].removed == 1 and rows["R6"].removed_pct == 25.0 and rows["R1"].src_tokens == 12


def test_letter_counts_agree_with_the_plain_form(spark):
    texts = ["a1 22 b ---", "", None, "x" * 50_000, "7" * 100_000 + " q", "äö ñ 1a", "  lead  and trail "]
    df = spark.createDataFrame([(t,) for t in texts], "t string")
    got = df.select(tx.n_tokens(F.col("t")).alias("n"), tx.n_with_letter(F.col("t")).alias("w"), tx.n_with_letter(F.col("t"), "ascii").alias("a")).collect()
    for t, r in zip(texts, got):
        tokens = (t or "").split()
        assert r.n == len(tokens)
        assert r.w == sum(any(c.isalpha() for c in x) for x in tokens)
        assert r.a == sum(any(c.isascii() and c.isalpha() for c in x) for x in tokens)


def test_tokens_by_language(spark):
    def cut(text, lang):
        return spark.range(1).select(tx.token_string(F.lit(text), lang)).first()[0]

    assert cut("the do's and don'ts.", "en") == "the do 's and don 'ts ."
    assert cut("the do's and don'ts.", "de") == "the do ' s and don ' ts ."
    assert cut("l'eau d'ici", "fr") == "l' eau d' ici"
    assert cut(" a,b\t(c) ", "generic") == "a , b ( c )"


def test_normalisation(spark):
    row = spark.range(1).select(
        tx.strip_invisible(F.lit("a­b​c")).alias("a"), tx.replace_hash(F.lit("#1 #")).alias("b"),
        tx.unescape_entities(F.lit("&amp;lt; &lt;x&gt;")).alias("c"), tx.squeeze_ws(F.lit(" a \t b ")).alias("d"),
        tx.mask_numbers(F.split(F.lit("12 3,5 x7 2018"), " ")).alias("e"), tx.has_run(F.split(F.lit("a a b b b"), " ")).alias("f"),
        tx.has_run(F.split(F.lit("a a b b a"), " ")).alias("g"),
    ).first()
    assert tuple(row) == ("abc", "_1 _", "&lt; <x>", "a b", ["$num", "$num", "x7", "$num"], True, False)


@pytest.mark.parametrize("a,b,d", [("a b c", "b c d", 2), ("x", "x", 0), ("a b", "c d e", 3), ("k i t t e n", "s i t t i n g", 3)])
def test_word_distance(spark, a, b, d):
    row = spark.range(1).select(
        tx.word_distance(F.split(F.lit(a), " "), F.split(F.lit(b), " ")), tx.word_distance(F.split(F.lit(a), " "), F.split(F.lit(b), " "), 1)
    ).first()
    assert row[0] == d and (row[1] == d if d <= 1 else row[1] == -1)


def test_planted_classes_meet_their_rules(spark, small):
    from pairsieve.sources import views

    judged = rules.cascade(views.bitext_planted(spark, small))
    by = Counter((r.cls, r.rejected_by) for r in judged.select("cls", "rejected_by").collect())
    for cls, rule in {"copy": "R6", "near_copy": "R6", "short": "R1", "url": "R2", "spelled": "R2"}.items():
        assert by[(cls, rule)] >= 0.9 * sum(n for (c, _), n in by.items() if c == cls)
    assert by[("long", "R4")] > 0 and by[("numeric", "R7")] > 0


def test_plans_stay_flat(spark, small):
    from pairsieve.sources import views

    plan = rules.cascade(views.bitext_planted(spark, small))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan and "Cartesian" not in plan
