"""Evaluators and lexicons in arrays against their plain forms, and what a query computes and what not."""

import random

import pytest
from pyspark.sql import functions as F

from pairsieve.operators import lexicon, measures
from pairsieve.plans import decoder, systems, workloads
from pairsieve.sources import views


def plain_shift_edits(hyp, ref, longest=10, farthest=50):
    shifts, now, best = 0, list(hyp), measures.edit_distance(hyp, ref)
    while True:
        found = None
        for i in range(len(now)):
            for size in range(1, min(longest, len(now) - i) + 1):
                block, rest = now[i : i + size], now[:i] + now[i + size :]
                for j in range(len(ref) - size + 1):
                    if ref[j : j + size] == block and 0 < abs(j - i) <= farthest:
                        moved = rest[:j] + block + rest[j:]
                        d = measures.edit_distance(moved, ref)
                        if d + 1 < best and (found is None or d < found[0]):
                            found = (d, moved)
        if found is None:
            return best + shifts
        best, now, shifts = found[0], found[1], shifts + 1


def test_shift_edits_equal_a_plain_search():
    draw = random.Random(5)
    for _ in range(150):
        ref = [draw.choice("abcdefg") for _ in range(draw.randrange(12))]
        hyp = [draw.choice("abcdefgh") for _ in range(draw.randrange(12))] if draw.random() < 0.5 else ref[6:] + ref[:6]
        assert measures.bit_distance(hyp, measures.bit_masks(ref), len(ref)) == measures.edit_distance(hyp, ref)
        assert measures.shift_edits(hyp, ref) == plain_shift_edits(hyp, ref)
    long = [str(k) for k in range(300)]  # more words than a machine word has bits
    assert measures.shift_edits(long[40:] + long[:40], long, longest=40, farthest=300) == 1


def test_words_that_no_shift_mends_cost_one_distance(monkeypatch):
    calls = []
    whole = measures.bit_distance
    monkeypatch.setattr(measures, "bit_distance", lambda *a: calls.append(1) or whole(*a))
    ref = ("the cat of the dog of the house " * 5).split()
    assert measures.shift_edits(["x" if k % 9 == 0 else w for k, w in enumerate(ref)], ref) == 5 and len(calls) == 1


@pytest.mark.parametrize("null", [True, False])
def test_lexicon_in_arrays_equals_the_one_in_tables(spark, small, monkeypatch, null):
    pairs = views.curated(spark, small).unionByName(spark.createDataFrame([(-1, "", "a"), (-2, "a a b", "b a a"), (-3, None, None)], "pair_id long, src string, tgt string"))
    got = {(r.f, r.e): r.t for r in lexicon.train(pairs, iters=3, null=null).collect()}
    monkeypatch.setattr(lexicon, "GATHERED", 100)
    assert {(r.f, r.e): r.t for r in lexicon.train(pairs, iters=3, null=null).collect()} == pytest.approx(got)
    monkeypatch.setattr(lexicon, "BROADCAST_ROWS", 50)
    assert lexicon._train_in_arrays(pairs, "src", "tgt", 3, null) is None
    assert {(r.f, r.e): r.t for r in lexicon.train(pairs, iters=3, null=null).collect()} == pytest.approx(got)


@pytest.mark.parametrize("monotone", [True, False])
def test_held_models_translate_as_joined_ones(spark, small, monotone):
    model, held = decoder.train(views.curated(spark, small).select("pair_id", "src", "tgt")), views.heldout(spark, small)
    assert model.held is not None
    joined = decoder.Decoder(model.best, model.grams, model.totals, model.size)
    found = [{r.seg_id: (r.hyp, r.ref) for r in decoder.translate(held, m, monotone=monotone).collect()} for m in (model, joined)]
    assert found[0] == found[1] and found[0]


def test_models_of_large_selections_go_to_the_tasks(spark, monkeypatch):
    """600,000 bigrams are held, and their counts are right whatever a task forgets between; more rows or words are joined."""
    grams = spark.range(600_000).selectExpr("concat('w', id % 1000) AS h", "concat('w', id div 1000) AS w", "id % 7 + 1 AS c")
    best = spark.createDataFrame([("a", "w1", -1.0), ("a", "w0", -1.0), ("b", "w2", -0.5)], "f string, e string, lt double")
    held = decoder._held(best, grams).value
    number = {w: k for k, w in enumerate(held.words)}
    assert held.rows(number["a"], held.option_keys, held.option_logs) in ([("w0", -1.0), ("w1", -1.0)], [("w1", -1.0), ("w0", -1.0)])
    monkeypatch.setattr(decoder, "MET_ROWS", 1500)
    follow = decoder.Follow(held, number)
    for h in (3, 5, 8, 3, 999, 3):
        assert follow.get(f"w{h}", {}) == {f"w{k}": (1000 * k + h) % 7 + 1 for k in range(600)} and follow.used <= 1502
        assert held.totals[f"w{h}"] == sum((1000 * k + h) % 7 + 1 for k in range(600))
    assert follow.get("b", {}) == follow.get("unknown", {}) == {} and "b" not in held.totals
    for name, bound in (("HELD_ROWS", 500_000), ("HELD_WORDS", 900)):
        with monkeypatch.context() as m:
            m.setattr(decoder, name, bound)
            assert decoder._held(best, grams) is None


def test_a_table_of_prefixes_trains_its_own_selections_alone(spark, small, monkeypatch):
    monkeypatch.setattr(systems, "_kept", {})
    trained, train = [], decoder.train
    monkeypatch.setattr(workloads.decoder, "train", lambda rows: trained.append(1) or train(rows))
    asked, translate = [], decoder.translate
    monkeypatch.setattr(workloads.decoder, "translate", lambda *a, monotone: asked.append(monotone) or translate(*a, monotone=monotone))
    rows = {r.rules: (r.bleu, r.ter) for r in workloads.queries()["w2_prefix_random"](spark, small).collect()}
    assert len(trained) == len(asked) == 5 and all(asked)
    every = workloads.w2_extrinsic(spark, small)
    assert every.count() == 20 and len(trained) == 10 and len(asked) == 20
    assert {r.rules: (r.bleu, r.ter) for r in every.where((F.col("budget") == "small") & (F.col("evaluator") == "monotone")).collect()} == rows
