import math
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from pairsieve.operators import count_lm, lexicon, measures, prep, rank, subword

CORPUS = ["the cat sat on the mat", "the dog sat on the log", "a cat and a dog sat", "the cat saw the dog", "the end"] * 2 + [
    "one more line here", "the cat ran", "a dog ran off", "on the mat sat a cat"
]


def text_frame(spark, lines):
    return spark.createDataFrame(list(enumerate(lines)), "pair_id long, text string")


def plain_kn(lines, n, prune):
    """Interpolated Kneser-Ney with dictionaries."""
    raw = Counter()
    for line in lines:
        t = ["<s>", *line.split(), "</s>"]
        for i in range(1, len(t)):
            for k in range(1, min(n, i + 1) + 1):
                raw[tuple(t[i - k + 1 : i + 1])] += 1
    left = Counter(g[1:] for g in raw if len(g) > 1)
    adj = {g: c if len(g) == n or (len(g) > 1 and g[0] == "<s>") else left.get(g, c) for g, c in raw.items()}
    d = {}
    for k in range(1, n + 1):
        c = Counter(a for g, a in adj.items() if len(g) == k)
        d[k] = count_lm.kn_discounts(c[1], c[2], c[3], c[4])
    totals, back = Counter(), defaultdict(float)
    for g, a in adj.items():
        cut = raw[g] <= prune.get(len(g), 0)
        totals[g[:-1]] += a
        back[g[:-1]] += a if cut else d[len(g)][min(a, 3) - 1]
    kinds = sum(len(g) == 1 for g in adj) + 1

    def p(g):
        if not g:
            return 1 / kinds
        if g[:-1] not in totals:
            return p(g[1:])
        lower = p(g[1:])
        a, cut = adj.get(g, 0), raw.get(g, 0) <= prune.get(len(g), 0)
        own = 0.0 if a == 0 or cut else (a - d[len(g)][min(a, 3) - 1]) / totals[g[:-1]]
        return own + back[g[:-1]] / totals[g[:-1]] * lower

    return p


@pytest.mark.parametrize("n,prune", [(3, {3: 1}), (2, {}), (4, {3: 1})])
def test_kneser_ney_equals_a_plain_version(spark, n, prune):
    lm = count_lm.train(text_frame(spark, CORPUS), n=n, prune=prune)
    p = plain_kn(CORPUS, n, prune)
    lines = ["the cat sat", "a zebra sat on the mat", "off", "mat the on cat"]
    got = {r.pair_id: r.lp for r in count_lm.score(text_frame(spark, lines), lm).collect()}
    for k, line in enumerate(lines):
        t = ["<s>", *line.split(), "</s>"]
        want = sum(math.log(p(tuple(t[max(0, i - n + 1) : i + 1]))) for i in range(1, len(t)))
        assert got[k] == pytest.approx(want, abs=1e-9), line


def test_contexts_add_up(spark):
    lm = count_lm.train(text_frame(spark, CORPUS), n=3)
    words = [r.w for r in lm.ngrams.where("k = 1").collect()] + ["unheard"]
    for h in ("the", "on the", "zzz"):
        lines = [f"{h} {w}" for w in words if w != "</s>"] + [h]
        found = count_lm.token_scores(text_frame(spark, lines), lm)
        at = len(h.split()) + 2
        assert found.where(F.col("i") == at).agg(F.sum(F.exp("lp"))).first()[0] == pytest.approx(1, abs=1e-9)


def test_smoothing_variants_and_blank_text(spark):
    rows = text_frame(spark, CORPUS)
    for how in ({"smoothing": "kn"}, {"smoothing": "add_k"}, {"prune": {}}, {"prune_min_order": 2}):
        lm = count_lm.train(rows, n=3, **how)
        r = count_lm.perplexity(rows, lm).first()
        assert 1 < r.perplexity < 60
    assert count_lm.score(text_frame(spark, [""]), lm).count() == 0
    assert count_lm.kn_discounts(0, 0, 0, 0) == count_lm.FALLBACK


PAIRS = [(1, "das haus", "the house"), (2, "das buch", "the book"), (3, "ein buch", "a book"), (4, "das das", "the")]


def pair_frame(spark, pairs=PAIRS):
    return spark.createDataFrame(pairs, "pair_id long, src string, tgt string")


def plain_em(pairs, iters):
    t = defaultdict(lambda: 1.0)
    for _ in range(iters):
        c, total = defaultdict(float), defaultdict(float)
        for _, s, g in pairs:
            fs = ["", *s.split()]
            for e in g.split():
                z = sum(t[f, e] for f in fs)
                for f in fs:
                    c[f, e] += t[f, e] / z
                    total[f] += t[f, e] / z
        t = defaultdict(float, {k: v / total[k[0]] for k, v in c.items()})
    return t


@pytest.mark.parametrize("cells", [lexicon.CELLS, 3])
def test_lexicon_scores_in_tasks_equal_the_join(spark, monkeypatch, cells):
    """Blank and null sides, repeated and unknown words, null source word or not; stretches of any size."""
    rows = [(1, "a b", "x y x"), (2, "a a c", "y q"), (3, "", "x"), (4, "a", ""), (5, None, "x"), (6, "  a   b ", " y "), (7, "z", "q q"), (8, "b", None)]
    pairs = spark.createDataFrame(rows, "pair_id long, src string, tgt string")
    table = spark.createDataFrame([("a", "x", 0.5), ("a", "y", 0.25), ("b", "y", 1.0), ("", "x", 0.1), ("x", "a", 0.3)], "f string, e string, t double")
    monkeypatch.setattr(lexicon, "CELLS", cells)
    for null in (True, False):
        found = {r.pair_id: r.lp_lex_s2t for r in lexicon.score(pairs, table, null=null).collect()}
        with monkeypatch.context() as m:
            m.setattr(lexicon, "HELD_WORDS", 1)
            joined = {r.pair_id: r.lp_lex_s2t for r in lexicon.score(pairs, table, null=null).collect()}
        assert found.keys() == joined.keys() and {1, 2, 6, 7} <= found.keys()
        for k, v in joined.items():
            assert found[k] == v or found[k] == pytest.approx(v, abs=1e-12)
    # The lexicon went to the tasks: no join of its words.
    assert "Join" not in lexicon.score(pairs, table)._jdf.queryExecution().optimizedPlan().toString()


def test_lexicon_equals_a_plain_version(spark):
    table, history = lexicon.train(pair_frame(spark), iters=4, trace=True)
    want = plain_em(PAIRS, 4)
    got = {(r.f, r.e): r.t for r in table.collect()}
    assert all(got[k] == pytest.approx(want[k]) for k in got) and len(got) == sum(v >= 1e-6 for v in want.values())
    assert all(b >= a - 1e-9 for a, b in zip(history, history[1:]))
    sums = table.groupBy("f").agg(F.sum("t").alias("s")).collect()
    assert all(r.s == pytest.approx(1, abs=1e-4) for r in sums)
    lp = {r.pair_id: r.lp_lex_s2t for r in lexicon.score(pair_frame(spark), table).collect()}
    for k, s, g in PAIRS:
        fs = ["", *s.split()]
        want_lp = sum(math.log(max(sum(got.get((f, e), 0) for f in fs), 1e-7) / len(fs)) for e in g.split())
        assert lp[k] == pytest.approx(want_lp)
    unseen = lexicon.score(pair_frame(spark, [(1, "x", "y")]), table).first().lp_lex_s2t
    assert unseen == pytest.approx(math.log(1e-7) - math.log(2))


def test_retraining_adds_the_best(spark):
    ranked = pair_frame(spark, [(1, "ein haus", "a house"), (2, "schlecht", "junk")]).withColumn("score", -F.col("pair_id").cast("double"))
    s2t, _ = lexicon.retrain(pair_frame(spark), ranked, 1, iters=2)
    words = {r.f for r in s2t.collect()}
    assert "schlecht" not in words and "haus" in words


def test_ranking(spark):
    df = pair_frame(spark).withColumns({"a": F.col("pair_id") * -1.0, "b": F.lit(-3.0)})
    df = df.withColumn("rejected_by", F.when(F.col("pair_id") == 2, "R1")).withColumn("a", F.when(F.col("pair_id") != 2, F.col("a")))
    scored = rank.penalize(rank.combine(df, ["a", "b"]))
    got = {r.pair_id: (r.score, r.rank) for r in rank.rank(scored).collect()}
    assert got == {1: (-2.0, 1), 3: (-3.0, 2), 4: (-3.5, 3), 2: (-1000.0, 4)}
    with pytest.raises(Exception, match="no score"):
        rank.combine(df.withColumn("rejected_by", F.lit(None).cast("string")), ["a", "b"]).collect()
    low = scored.withColumn("score", F.when(F.col("pair_id") == 1, -5000.0).otherwise(F.col("score")))
    assert {r.pair_id: r.rank for r in rank.rank(low, strict_reject=True).collect()}[2] == 4


@pytest.mark.parametrize("most", [100_000, 5])
def test_budget_selection_is_an_exact_prefix(spark, monkeypatch, most):
    monkeypatch.setattr(rank, "SORT_ROWS", most)
    rows = [(k, "x", " ".join(["w"] * (1 + k % 4)), float((k * 7) % 13)) for k in range(200)]
    df = spark.createDataFrame(rows, "pair_id long, src string, tgt string, score double")
    for budget in (0, 1, 57, 250, 10_000):
        run, want = 0, set()
        for r in sorted(rows, key=lambda r: (-r[3], r[0])):
            run += 1 + r[0] % 4
            if run > budget:
                break
            want.add(r[0])
        assert {r.pair_id for r in rank.subsample(df, budget).collect()} == want, budget
    small, large = (set(r.pair_id for r in rank.random_subsample(df, b).collect()) for b in (40, 160))
    assert small < large


def test_translation_measures(spark):
    def one(*pairs):
        return spark.createDataFrame([(k, h, r) for k, (h, r) in enumerate(pairs)], "seg_id long, hyp string, ref string")

    same = one(("a b c d e", "a b c d e"))
    assert measures.bleu(same).first().bleu == pytest.approx(100) and measures.ter(same).first().ter == 0
    assert measures.bleu(one(("x y z w", "a b c d"))).first().bleu == 0
    short = measures.bleu(one(("a b c d", "a b c d e f g h"))).first()
    assert short.bp == pytest.approx(math.exp(-1)) and short.bleu == pytest.approx(100 * math.exp(-1))
    clipped = measures.bleu(one(("the the the", "the cat")), n=1).first()
    assert clipped.p1 == pytest.approx(1 / 3)
    shifted = one(("d e a b c", "a b c d e"))
    assert measures.ter(shifted).first().edits == 1 and measures.ter(shifted, shifts=False).first().edits == 4
    assert measures.ter(one((None, "a b"), ("a", "a"))).first().edits == 2


def test_auc_and_shares(spark):
    rows = [(0.1, "x"), (0.2, "clean"), (0.2, "x"), (0.9, "clean")]
    r = measures.auc(spark.createDataFrame(rows, "score double, cls string")).first()
    assert (r.good, r.bad, r.auc) == (2, 2, pytest.approx((1.5 + 2) / 4))
    judged = spark.createDataFrame([("clean", True), ("clean", False), ("copy", True)], "cls string, kept boolean")
    got = {r.cls: r for r in measures.noise_pr(judged).collect()}
    assert got["all"].precision == 0.5 and got["all"].recall == 0.5 and got["copy"].kept_share == 1.0
    assert measures.copy_share(judged).first().copies == 1


def test_subwords(spark):
    merges = subword.merges_of({"low": 5, "lower": 2, "newest": 6, "widest": 3}, 10)
    assert merges[0] == ("e", "s") and merges[1] == ("es", "t</w>")
    cut = subword.Segmenter(merges)
    assert "".join(cut("lowest")) == "lowest</w>" and cut("lowest")[-1] == "est</w>" and cut("") == []
    assert subword.Segmenter(merges, {"l", "o", "w"})("lowest")[-3:] == ["e", "s", "t</w>"]
    pairs = spark.createDataFrame([(1, "low low newest", "widest"), (2, "", None)], "pair_id long, src string, tgt string")
    learned = subword.learn_merges(pairs, ["src", "tgt"], 5)
    table = [(r.left, r.right) for r in learned.orderBy("rank").collect()]
    got = {r.pair_id: (r.s_src, r.s_tgt) for r in subword.with_subwords(pairs, learned).collect()}
    own = subword.Segmenter(table)
    assert got == {1: (sum(len(own(w)) for w in "low low newest".split()), len(own("widest"))), 2: (0, 0)}
    seg = {r.pair_id: r.subwords for r in subword.segment(pairs, "src", learned).collect()}
    assert seg[1] == [x for w in "low low newest".split() for x in own(w)] and seg[2] == []
    assert subword.vocab_threshold(pairs, ["src"], learned, None) is None


def test_preparation(spark):
    raw = spark.createDataFrame(
        [(1, "Das­ Haus &amp; das   Dorf#", "It 's a dog's house."), (2, None, ""), (3, "das Haus", "a House")], "pair_id long, src string, tgt string"
    )
    got = {r.pair_id: (r.src, r.tgt) for r in prep.prepare(raw).collect()}
    assert got[1][0] == "das Haus & das Dorf_" and got[2] == ("", "")
    repeated = spark.createDataFrame([("a b b b",), ("a b b",)], "text string")
    assert [r.text for r in prep.drop_repetitions(repeated).collect()] == ["a b b"]


@pytest.mark.parametrize("seed, round_pairs", [(1, 4096), (2, 6), (3, 3)])
def test_distributed_merges_equal_the_driver_s(spark, monkeypatch, seed, round_pairs):
    """Ties, repeated letters and rounds that see few pairs."""
    import random

    monkeypatch.setattr(subword, "ROUND_PAIRS", round_pairs)
    r = random.Random(seed)
    counts = {"".join(r.choice("abc") for _ in range(r.randint(1, 6))): r.randint(1, 9) for _ in range(60)}
    frame = spark.createDataFrame(list(counts.items()), "word string, n long")
    assert subword.distributed_merges(frame, 25) == subword.merges_of(counts, 25)


def test_merges_of_a_large_histogram_stay_in_spark(spark):
    pairs = spark.createDataFrame([(k, "lower lowest newer", "wider low new") for k in range(3)], "pair_id long, src string, tgt string")
    want = [(x.left, x.right) for x in subword.learn_merges(pairs, ["src", "tgt"], 8).orderBy("rank").collect()]
    got = subword.learn_merges(pairs, ["src", "tgt"], 8, most_words=2).orderBy("rank").collect()
    assert [(x.left, x.right) for x in got] == want and len(want) == 8


def test_subword_strings_spell_the_words_again(spark):
    pairs = spark.createDataFrame([(1, "lower lowest", "low"), (2, "", "new lower")], "pair_id long, src string, tgt string")
    cut = subword.subword_strings(pairs, subword.learn_merges(pairs, ["src", "tgt"], 3))
    got = {x.pair_id: ["".join(t.split()).replace(subword.END, " ").strip() for t in (x.src, x.tgt)] for x in cut.collect()}
    assert got == {1: ["lower lowest", "low"], 2: ["", "new lower"]}


def test_counts_of_all_orders_come_from_the_longest(spark):
    """w5_noise_ablation, w10_more_sources: text once gave a row per position and order."""
    lines, n = [*CORPUS, "x", "a b a b a b", "<s> x <s> a b"], 3
    raw, left = {}, {}
    for line in lines:
        t = ["<s>", *line.split(" "), "</s>"]
        for i in range(1, len(t)):
            for k in range(1, min(n, i + 1) + 1):
                gram = tuple(t[i - k + 1 : i + 1])
                raw[gram] = raw.get(gram, 0) + 1
                if k > 1:
                    left.setdefault(gram[1:], set()).add(gram[0])
    keeps = lambda g: len(g) == n or (len(g) > 1 and g[0] == "<s>") or g not in left
    want = {(len(g), " ".join(g[:-1]), g[-1]): (c, c if keeps(g) else len(left[g])) for g, c in raw.items()}
    got = count_lm.counted(text_frame(spark, lines), n=n).collect()
    assert {(r.k, r.h, r.w): (r.c, r.a) for r in got} == want and len(got) == len(want)


def test_language_model_sentences_are_built_once(spark, small):
    from pairsieve.sources import views

    one, two = (views.lm_sentences(spark, small, "train") for _ in range(2))
    assert sorted(one.inputFiles()) == sorted(two.inputFiles())
    assert not any("documents.parquet" in f for f in one.inputFiles())
    assert one.count() > 0


def test_texts_in_one_row_group_take_all_cores(spark, small):
    """The documents are one file with one row group; all splits of it but one are empty."""
    from pairsieve.sources import views

    sizes = views.sentences(spark, small).rdd.mapPartitions(lambda rows: [sum(1 for _ in rows)]).collect()
    assert sum(n > 0 for n in sizes) >= spark.sparkContext.defaultParallelism
    old = views.pieces_of(spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "lang", "text"))
    text = views.tx.token_string(views.tx.replace_hash(old.piece))
    old = old.select("doc_id", (old.sn + 1).alias("sn"), "lang", text.alias("text")).where("text != ''")
    old = old.withColumn("n", views.tx.n_tokens(old.text))
    now = views.sentences(spark, small)
    assert now.exceptAll(old).count() == 0 == old.exceptAll(now).count() and now.count() > 0


def test_all_orders_take_one_shuffle(spark):
    """w5_noise_ablation: every order had a shuffle of its own. Control characters do not part n-grams that end alike."""
    lines = [*CORPUS, "a \1 b", "\0 a \1\1 b \0\1", "a b", "\1\2 b"]
    counts = count_lm.counted(text_frame(spark, lines), n=4)
    assert counts._jdf.queryExecution().executedPlan().toString().count("Exchange") <= 1
    got = {(r.k, r.h, r.w): r.c for r in counts.collect()}
    want = defaultdict(int)
    for line in lines:
        t = ["<s>", *line.split(" "), "</s>"]
        for i in range(1, len(t)):
            for k in range(1, min(4, i + 1) + 1):
                want[(k, " ".join(t[i - k + 1 : i]), t[i])] += 1
    assert got == want
    lm = count_lm.train(text_frame(spark, lines), n=4)
    p = plain_kn(lines, 4, {3: 1})
    for r in lm.ngrams.collect():
        assert r.p == pytest.approx(p((*(r.h.split(" ") if r.k > 1 else ()), r.w)), abs=1e-9)
