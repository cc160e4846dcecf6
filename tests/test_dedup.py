import random

import pytest
from pyspark.sql import functions as F

from pairsieve.operators import dedup


def sequential(pairs, variant="leave_one_out", unit="sentence", shared=True):
    """One pass in corpus order with plain sets."""

    def signatures(text, side):
        t = text.split()
        found = set()
        if variant != "exact":
            found |= {(tuple(t[:i] + t[i + 1 :]), None if shared else side) for i in range(len(t))}
        if variant != "leave_one_out":
            found |= {(tuple(t), None if shared else side)}
        return found if t else set()

    seen, out = set(), {}
    for pair_id, src, tgt in sorted(pairs):
        if unit == "pair":
            a, b = signatures(src, 0), signatures(tgt, 1)
            out[pair_id] = bool(a & b) or bool((a | b) & seen)
            if not out[pair_id]:
                seen |= a | b
        else:
            bad = False
            for side, text in ((0, src), (1, tgt)):
                own = signatures(text, side)
                if own & seen:
                    bad = True
                else:
                    seen |= own
            out[pair_id] = bad
    return out


def frame(spark, pairs):
    return spark.createDataFrame(pairs, "pair_id long, src string, tgt string")


def got(df):
    return {r.pair_id: r.redundant for r in df.collect()}


CASES = [
    (1, "a b c d", "p q r s"),
    (2, "a b c x", "t u v w"),  # one substitution against 1
    (3, "a b c d e", "k l m n"),  # one insertion against 1
    (4, "b c d z", "f g h i"),  # delete here, insert there
    (5, "solo", "other"),  # one word leaves nothing
    (6, "same same two", "same same two"),  # a pair of copies
    (7, "k l m n", "new words here now"),  # target of 3
    (8, "a b c y", "zz yy xx ww"),
]


@pytest.mark.parametrize("variant", ["leave_one_out", "with_full", "exact"])
@pytest.mark.parametrize("unit", ["sentence", "pair"])
def test_known_cases(spark, variant, unit):
    assert got(dedup.near_dedup(frame(spark, CASES), variant, unit)) == sequential(CASES, variant, unit)


def test_what_leave_one_out_sees_and_misses(spark):
    plain, full = got(dedup.near_dedup(frame(spark, CASES))), got(dedup.near_dedup(frame(spark, CASES), "with_full"))
    assert plain[2] and not plain[3] and full[3] and plain[4] and plain[6] and plain[5]


@pytest.mark.parametrize("seed, last", [(1, 0), (2, 40), (3, dedup.LAST_ROWS)])
@pytest.mark.parametrize("shared", [True, False])
def test_equal_to_one_pass_on_random_corpora(spark, monkeypatch, seed, last, shared):
    """By rounds alone, by some rounds and a last task, and by the last task alone."""
    monkeypatch.setattr(dedup, "LAST_ROWS", last)
    r = random.Random(seed)
    pairs = [(k, " ".join(r.choice("abcd") for _ in range(r.randint(1, 4))), " ".join(r.choice("abcd") for _ in range(r.randint(1, 5)))) for k in range(120)]
    df = frame(spark, pairs).repartition(seed + 2)
    assert got(dedup.near_dedup(df, shared_sides=shared)) == sequential(pairs, shared=shared)


def test_a_long_chain(spark):
    pairs = [(k, " ".join([f"w{k}", f"w{k + 1}"]), f"t{k} u{k} v{k}") for k in range(12)]
    assert got(dedup.near_dedup(frame(spark, pairs))) == sequential(pairs)


def test_exact_baseline(spark):
    pairs = [(1, "a b", "c"), (2, "c", "d"), (3, "a b", "e"), (4, "f", "g"), (5, "f", "g"), (6, None, "g2"), (7, "", "")]
    assert got(dedup.exact_dedup(frame(spark, pairs))) == {1: False, 2: True, 3: True, 4: False, 5: True, 6: False, 7: False}
    assert got(dedup.exact_dedup(frame(spark, pairs), "pair")) == {k: k == 5 for k in range(1, 8)}


def test_order_by_score_keeps_the_best(spark):
    df = frame(spark, [(1, "a b c", "p q r"), (2, "a b d", "s t u")]).withColumn("score", F.col("pair_id").cast("double"))
    assert got(dedup.near_dedup(df, order="score")) == {1: True, 2: False}


def test_batches_equal_one_pass(spark):
    r = random.Random(9)
    pairs = [(k, " ".join(r.choice("abc") for _ in range(3)), " ".join(r.choice("abcdef") for _ in range(4))) for k in range(60)]
    store, found = None, {}
    for low in (0, 20, 40):
        judged, added = dedup.near_dedup_batch(frame(spark, [p for p in pairs if low <= p[0] < low + 20]), store)
        found |= got(judged)
        added = spark.createDataFrame(added.collect(), "h1 long, h2 long")
        store = added if store is None else store.union(added)
    assert found == sequential(pairs)


def test_signatures_contain_the_quadratic_matches_of_equal_length(spark):
    df = frame(spark, [(k, t, f"z{k} y{k} x{k} w{k}") for k, t in enumerate(["a b c", "a b d", "a x c", "q r s"])])
    near = {(r.a // 2, r.b // 2) for r in dedup.allpairs_baseline(df).collect()}
    assert near == {(0, 1), (0, 2)}
    with pytest.raises(ValueError):
        dedup.allpairs_baseline(df, most=2)


def test_sequence_hashes_are_those_of_what_is_left():
    r = random.Random(4)
    rows = [[r.randint(0, 5) for _ in range(r.randint(1, 9))] for _ in range(200)] + [[r.randint(0, 5) for _ in range(3000)]]
    number = {k: r.getrandbits(64) for k in range(6)}
    words = dedup.np.array([number[w] for row in rows for w in row], dedup.np.uint64).view(dedup.np.int64)
    bounds = dedup.np.cumsum([0, *map(len, rows)])
    found = dedup.sequence_hashes(words, bounds, "with_full", dedup.BASES[0]).tolist()
    want = [x for row in rows for x in (tuple(row), *[tuple(row[:i] + row[i + 1 :]) for i in range(len(row))])]
    assert len(found) == len(want) and len(set(zip(found, want))) == len(set(found)) == len(set(want))


def test_empty_and_null(spark):
    assert dedup.near_dedup(frame(spark, [])).count() == 0
    assert got(dedup.near_dedup(frame(spark, [(1, None, "a b c"), (2, "", "d e f"), (3, None, "a b c")]))) == {1: False, 2: False, 3: True}
