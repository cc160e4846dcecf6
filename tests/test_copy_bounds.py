"""The copy rule's bounds against a plain word edit distance."""

import random

from pairsieve.operators import measures, rules


def test_copy_rule_equals_the_plain_distance(spark):
    draw, rows = random.Random(2), []
    for k in range(800):
        a = [draw.choice("abcdeF") for _ in range(draw.randrange(1, 15))]
        b = a[:]
        for _ in range(draw.randrange(5)):
            i, how = draw.randrange(len(b) + 1), draw.randrange(3)
            b[i : i + (how > 0)] = [] if how == 2 else [draw.choice("abc")]
        rows.append((k, " ".join(a), " ".join(b)))
    stats = rules.with_stats(spark.createDataFrame([*rows, (-1, None, "a"), (-2, "", "")], "pair_id long, src string, tgt string"))
    got = {r.pair_id: r.kept for r in stats.select("pair_id", rules.copy_distance().alias("kept")).collect()}
    assert got.pop(-1) and got.pop(-2)
    for k, a, b in rows:
        a, b = a.lower().split(), b.lower().split()
        assert got[k] == (not b or measures.edit_distance(a, b) > max(1, 15 * (len(a) + len(b)) // 100))


def test_copies_never_reach_the_distance(spark, monkeypatch):
    from pyspark.sql import functions as F

    monkeypatch.setattr(rules.tx, "word_distance", lambda *_: F.raise_error(F.lit("a copy reached the distance")).cast("int"))
    rows = [(1, "the cat sat on the mat", "The cat sat on the mat"), (2, "it ' s late", "it ' d late")]
    stats = rules.with_stats(spark.createDataFrame(rows, "pair_id long, src string, tgt string"))
    assert not any(r.kept for r in stats.select(rules.copy_distance().alias("kept")).collect())
