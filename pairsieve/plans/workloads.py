"""Queries: every method, variant, baseline and experiment on the given tables, by name."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairsieve.functions import sql
from pairsieve.functions import text as tx
from pairsieve.operators import count_lm, dedup, lexicon, measures, prep, rank, rules, subword
from pairsieve.plans import decoder, systems
from pairsieve.runtime import at_once, table, written
from pairsieve.sources import views
from pairsieve.streaming import pairs as streams


def _r(df: DataFrame, *cols: str) -> DataFrame:
    """Doubles rounded to six places, so that results of two engines can be compared."""
    return df.withColumns({c: F.round(c, 6) for c in cols})


# Preparation


def prep_normalize(spark, d):
    text = prep.normalize(F.col("text"))
    return table(spark, d, "documents").select("doc_id", F.md5(text).alias("text_md5"))


def prep_tokenize(spark, d):
    s = views.sentences(spark, d)
    return s.groupBy("lang").agg(F.count(F.lit(1)).alias("sentences"), F.sum("n").cast("long").alias("tokens"), F.countDistinct("text").alias("distinct_texts"))


def prep_unescape_pages(spark, d):
    text = tx.squeeze_ws(tx.unescape_entities(F.col("html")))
    return table(spark, d, "pages").select("page_id", F.md5(text).alias("text_md5"))


def prep_casing_model(spark, d):
    """One model of the casing of all languages, as of both sides of a corpus."""
    return prep.learn_casing(views.sentences(spark, d), ["text"])


def prep_casing_apply(spark, d):
    s = views.sentences(spark, d).select((F.col("doc_id") * 100000 + F.col("sn")).alias("pair_id"), "text")
    return prep.apply_casing(s, "text", prep_casing_model(spark, d)).select("pair_id", F.md5("text").alias("text_md5"))


def prep_mask_numbers(spark, d):
    s = views.sentences(spark, d)
    masked = F.array_join(tx.mask_numbers(F.split("text", " ")), " ")
    return s.select("doc_id", F.col("sn").cast("long").alias("sn"), F.md5(masked).alias("text_md5"))


def prep_drop_repetitions(spark, d):
    kept = prep.drop_repetitions(views.sentences(spark, d))
    return kept.groupBy("lang").agg(F.count(F.lit(1)).alias("sentences"))


def prep_pipeline(spark, d):
    """The full preparation of raw pairs of conversation turns."""
    turns = table(spark, d, "conversations")
    asked = turns.where("role = 'user'").select("conv_id", (F.col("turn") + 1).alias("turn"), F.col("text").alias("src"))
    told = turns.where("role = 'assistant'").select("conv_id", "turn", F.col("text").alias("tgt"))
    raw = asked.join(told, ["conv_id", "turn"]).select((F.col("conv_id") * 1000 + F.col("turn")).alias("pair_id"), "src", "tgt")
    return prep.prepare(raw, "en", "en")


def prep_learn_merges(spark, d):
    return systems.merges(spark, d)


def prep_segment(spark, d):
    merges = prep_learn_merges(spark, d)
    vocab = subword.vocab_threshold(views.curated(spark, d), ["src", "tgt"], merges, 50)
    return subword.segment(views.curated(spark, d), "tgt", merges, vocab).select("pair_id", F.size("subwords").alias("n_subwords"))


# Rules


def _rule(keep):
    def query(spark, d):
        stats = rules.with_stats(views.bitext_planted(spark, d))
        return stats.select("pair_id", keep().alias("kept"))

    return query


def rule_max_subwords(spark, d):
    pairs = subword.with_subwords(views.bitext_planted(spark, d), prep_learn_merges(spark, d))
    return pairs.select("pair_id", "s_src", "s_tgt", rules.max_subwords().alias("kept"))


RULES = {
    "rule_min_words": lambda: rules.min_words(),
    "rule_avg_word_length": lambda: rules.avg_word_length(),
    "rule_length_ratio": lambda: rules.length_ratio(),
    "rule_length_ratio_unsmoothed": lambda: rules.length_ratio(smooth=0),
    "rule_max_tokens": lambda: rules.max_tokens(),
    "rule_copy_distance": lambda: rules.copy_distance(),
    "rule_copy_distance_abs": lambda: rules.copy_distance(rules.RuleConfig(copy_rel=None)),
    "rule_copy_distance_rel": lambda: rules.copy_distance(rules.RuleConfig(copy_abs=None)),
    "rule_word_token_ratio": lambda: rules.word_token_ratio(),
}


def cascade_verdict(spark, d):
    return rules.cascade(views.bitext_planted(spark, d)).select("pair_id", "rejected_by")


def with_redundancy(judged: DataFrame, **how) -> DataFrame:
    """A judged corpus whose survivors also went through R8."""
    judged = written(judged, "judged")
    alive = judged.where("rejected_by IS NULL").select("pair_id", "src", "tgt")
    lost = dedup.near_dedup(alive, **how).where("redundant").select("pair_id", F.lit("R8").alias("__r"))
    return judged.join(lost, "pair_id", "left").withColumn("rejected_by", F.coalesce("rejected_by", "__r")).drop("__r")


def _funnel(view):
    def query(spark, d):
        steps = ["R1", "R2", "R3", "R4", "R6", "R7", "R8"]
        return rules.funnel(with_redundancy(rules.cascade(view(spark, d))), steps)

    return query


def cascade_funnel_subwords(spark, d):
    """The whole funnel with R5."""
    pairs = subword.with_subwords(views.bitext_planted(spark, d), prep_learn_merges(spark, d))
    return rules.funnel(with_redundancy(rules.cascade(pairs, subwords=True)))


def rule_overlap(spark, d):
    return rules.rule_overlap(views.bitext_planted(spark, d))


def w8_copy_histogram(spark, d):
    return rules.copy_histogram(views.bitext_planted(spark, d))


def w12_tokenization_hides_copies(spark, d):
    """Every English sentence tokenized for two languages: how many copies the copy rule still sees."""
    pieces = views.pieces_of(table(spark, d, "documents").where("lang = 'en'"))
    marked = pieces.select((F.col("doc_id") * 100000 + F.col("sn")).alias("pair_id"), F.regexp_replace("piece", r"(\p{L})(s\b)", "$1'$2").alias("t"))
    rows = []
    for name, (a, b) in {"same": ("en", "en"), "different": ("en", "fr")}.items():
        pairs = marked.select("pair_id", tx.token_string(F.col("t"), a).alias("src"), tx.token_string(F.col("t"), b).alias("tgt"))
        judged = rules.with_stats(pairs).where("n_src > 0").withColumn("kept", rules.copy_distance())
        rows.append(judged.agg(F.lit(name).alias("tokenizers"), F.count(F.lit(1)).alias("pairs"), F.sum(F.col("kept").cast("long")).alias("copies_missed")))
    return rows[0].union(rows[1])


# Redundancy


def _survivors(spark, d):
    """What the cascade leaves of the planted pairs, judged once per input."""
    return views.once(spark, d, "survivors", lambda: rules.filtered(views.bitext_planted(spark, d)).select("pair_id", "src", "tgt"))


def _dedup(**how):
    def query(spark, d):
        return dedup.near_dedup(_survivors(spark, d), **how).select("pair_id", "redundant")

    return query


def dedup_exact(spark, d):
    return dedup.exact_dedup(_survivors(spark, d)).select("pair_id", "redundant")


def dedup_exact_pair(spark, d):
    return dedup.exact_dedup(_survivors(spark, d), "pair").select("pair_id", "redundant")


def dedup_by_score(spark, d):
    scored = _r(rank.combine(lexicon.score_both(_survivors(spark, d), *systems.lexicons(spark, d)), systems.SCORES["lex"]), "score")
    return dedup.near_dedup(written(scored, "scored"), order="score").select("pair_id", "redundant")


def dedup_documents(spark, d):
    """Near-duplicates among the sentences of the documents from three tokens on, each language by itself."""
    s = views.sentences(spark, d).where("n >= 3")
    rows = s.select((F.col("doc_id") * 100000 + F.col("sn")).alias("v"), F.xxhash64("lang").alias("side"), "lang", "text")
    lost = dedup.losers(rows.select("v", "side", "text"), shared_sides=False)
    met = rows.join(lost.withColumn("__lost", F.lit(True)), "v", "left")
    return met.groupBy("lang").agg(
        F.count(F.lit(1)).alias("sentences"), F.sum(F.col("__lost").isNotNull().cast("long")).alias("redundant")
    )


def dedup_cost(spark, d):
    return dedup.dedup_cost(_survivors(spark, d))


def dedup_incremental(spark, d):
    """Two batches against a growing store give what one pass gives."""
    pairs = written(_survivors(spark, d), "survivors")
    half = pairs.agg(F.max("pair_id")).first()[0] // 2
    one, store = dedup.near_dedup_batch(pairs.where(F.col("pair_id") <= half), None)
    two, _ = dedup.near_dedup_batch(pairs.where(F.col("pair_id") > half), store)
    return one.union(two).select("pair_id", "redundant")


def dedup_part_names(spark, d):
    """Leave-one-out duplicates among short strings of the star schema, rolled up by manufacturer prefix."""
    part = table(spark, d, "part")
    rows = part.select(F.col("p_partkey").alias("v"), F.lit(0).alias("side"), F.lower("p_name").alias("text"), F.substring("p_type", 1, 8).alias("kind"))
    lost = dedup.losers(rows.select("v", "side", "text"))
    met = rows.join(lost.withColumn("__lost", F.lit(True)), "v", "left")
    return met.rollup("kind").agg(F.count(F.lit(1)).alias("parts"), F.sum(F.col("__lost").isNotNull().cast("long")).alias("redundant"))


def dedup_turns(spark, d):
    return dedup.near_dedup(views.bitext_turns(spark, d)).select("pair_id", "redundant")


def dedup_pages(spark, d):
    """Near-duplicates among the sentences of all pages, from three tokens on."""
    s = views.page_sentences(spark, d).where("n >= 3")
    rows = s.select((F.col("doc_id") * 100000 + F.col("sn")).alias("v"), F.lit(0).alias("side"), "text")
    lost = dedup.losers(rows)
    met = rows.join(lost.withColumn("__lost", F.lit(True)), "v", "left")
    return met.select("v", F.col("__lost").isNotNull().alias("redundant"))


def star_names(spark, d):
    """Token statistics of customer and supplier names, rolled up by region and nation."""
    nations = table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    kinds = []
    for kind, name in (("customer", "c"), ("supplier", "s")):
        kinds.append(table(spark, d, kind).select(F.lit(kind).alias("kind"), F.col(f"{name}_nationkey").alias("key"), F.col(f"{name}_name").alias("name")))
    text = tx.token_string(F.col("name"))
    met = kinds[0].union(kinds[1]).withColumn("text", text).join(F.broadcast(nations), F.col("key") == F.col("n_nationkey"))  # 25 nations
    counted = met.select("kind", "r_name", "n_name", tx.n_tokens(F.col("text")).alias("n"), tx.n_with_letter(F.col("text")).alias("w"))
    return counted.rollup("kind", "r_name", "n_name").agg(
        F.count(F.lit(1)).alias("names"), F.sum("n").cast("long").alias("tokens"), F.sum("w").cast("long").alias("words")
    )


def corpus_cube(spark, d):
    """Sentences and tokens of the documents by language and length class, with all subtotals."""
    size = F.when(F.col("n") < 3, "short").when(F.col("n") <= 50, "fit").otherwise("long")
    return views.sentences(spark, d).withColumn("size", size).cube("lang", "size").agg(
        F.count(F.lit(1)).alias("sentences"), F.sum("n").cast("long").alias("tokens"), F.max("n").cast("long").alias("longest")
    )


# Count language model


def _lm_train(spark, d):
    """Target sides of the curated pairs, repetitions dropped, numbers masked."""
    return systems.lm_text(views.curated(spark, d), "tgt")


def _lm(spark, d):
    return systems.count_lms(spark, d)[1]


def _lm_held(spark, d):
    return systems.masked(views.heldout(spark, d).select("pair_id", F.col("tgt").alias("text")), "text")


def lm_ngram_counts(spark, d):
    return count_lm.ngrams(_lm_train(spark, d), n=5).groupBy("k").agg(F.count(F.lit(1)).alias("types"), F.sum("c").alias("tokens"))


def lm_discounts(spark, d):
    return count_lm.discounts_of(count_lm.counted(_lm_train(spark, d), n=5))


def lm_score_pairs(spark, d):
    pairs = systems.masked(views.bitext_planted(spark, d).select("pair_id", "tgt"), "tgt")
    return _r(count_lm.score(pairs, _lm(spark, d), "tgt"), "lp")


def lm_pair_score(spark, d):
    """The mean of both sides' log probabilities of the noisy survivors of R1 to R6 (without R5, as the SQL form)."""
    scored = rank.combine(systems.scored(spark, d, ("lm",), subwords=False), systems.SCORES["lm"])
    return _r(scored.select("pair_id", *systems.SCORES["lm"], "score"), *systems.SCORES["lm"], "score")


def lm_perplexity_src(spark, d):
    held = systems.masked(views.heldout(spark, d).select("pair_id", F.col("src").alias("text")), "text")
    return _r(count_lm.perplexity(held, systems.count_lms(spark, d)[0]), "lp", "perplexity")


def lm_perplexity(spark, d):
    return _r(count_lm.perplexity(_lm_held(spark, d), _lm(spark, d)), "lp", "perplexity")


def lm_trigram_perplexity(spark, d):
    """A lower order beside the default of five, on the held-out targets."""
    rows = None
    for n in (2, 3, 4, 5):
        lm = _lm(spark, d) if n == 5 else count_lm.train(_lm_train(spark, d), n=n)
        one = count_lm.perplexity(_lm_held(spark, d), lm).select(F.lit(n).alias("n"), "tokens", "perplexity")
        rows = one if rows is None else rows.union(one)
    return _r(rows, "perplexity")


def lm_smoothing_variants(spark, d):
    """Perplexity of the held-out targets by smoothing and pruning."""
    dev = _lm_held(spark, d)
    rows = None
    for name, how in {
        "modified": {}, "one_discount": {"smoothing": "kn"}, "add_k": {"smoothing": "add_k"}, "unpruned": {"prune": {}}, "pruned_from_3": {"prune_min_order": 3},
    }.items():
        one = count_lm.perplexity(dev, count_lm.train(_lm_train(spark, d), **how)).select(F.lit(name).alias("model"), "tokens", "perplexity")
        rows = one if rows is None else rows.union(one)
    return _r(rows, "perplexity")


def _ablation(spark, d, lang):
    """(dev, clean, noisy) sentences of a language, numbers masked, repetitions dropped from what trains."""
    key = (F.col("doc_id") * 100000 + F.col("sn")).alias("pair_id")

    def part(name):
        return views.lm_sentences(spark, d, name).where(F.col("lang") == lang)

    clean, noise = (systems.masked(prep.drop_repetitions(part(name).select("text")), "text") for name in ("train", "noise"))
    return systems.masked(part("dev").select(key, "text"), "text"), clean, clean.union(noise)


def w5_noise_ablation(spark, d):
    """Count models of both languages with and without noisy text: perplexity on the clean dev set."""
    texts = {lang: _ablation(spark, d, lang) for lang in ("de", "en")}

    def judge(lang, name, corpus):
        lm = count_lm.train(corpus)
        return count_lm.perplexity(texts[lang][0], lm).select(F.lit(lang).alias("lang"), F.lit(name).alias("corpus"), "tokens", "perplexity")

    rows = at_once(lambda x: judge(*x), [(lang, name, c) for lang in texts for name, c in zip(("clean", "noisy"), texts[lang][1:])])
    return _r(rows[0].union(rows[1]).union(rows[2]).union(rows[3]), "perplexity")


def w10_more_sources(spark, d):
    """Does training text from more sources lower the perplexity? Each language, 4 and 16 sources."""
    rows = None
    for lang in ("de", "en"):
        dev, _, _ = _ablation(spark, d, lang)
        train = views.lm_sentences(spark, d, "train").where(F.col("lang") == lang)
        for most in (4, 16):
            chosen = train.where(F.regexp_extract("source", "([0-9]+)$", 1).cast("int") < most).select("text")
            lm = count_lm.train(systems.masked(prep.drop_repetitions(chosen), "text"))
            one = count_lm.perplexity(dev, lm).select(F.lit(lang).alias("lang"), F.lit(most).alias("sources"), "tokens", "perplexity")
            rows = one if rows is None else rows.union(one)
    return _r(rows, "perplexity")


def w5_noise_ablation_neural(spark, d):
    """The same with recurrent models, on subwords."""
    from pairsieve.operators import neural_lm

    def judge(lang):
        dev, *corpora = _ablation(spark, d, lang)
        merges = subword.learn_merges(corpora[0], ["text"], systems.MERGES)
        vocab = subword.vocab_threshold(corpora[0], ["text"], merges, systems.VOCAB_THRESHOLD)

        def cut(df):
            keyed = df if "pair_id" in df.columns else df.withColumn("pair_id", F.monotonically_increasing_id())
            return written(subword.subword_strings(written(keyed, "keyed"), merges, vocab, ("text",)), "lm-subwords")

        dev = cut(dev)

        def train(name, corpus):
            corpus = cut(corpus)
            model = neural_lm.NeuralLM(neural_lm.learn_vocab(corpus, "text", 2000), emb=16, hidden=24, layers=1)
            trained, _ = neural_lm.fit(corpus, model, rounds=2, local_steps=30, batch=32, lr=0.01)
            return neural_lm.perplexity(dev, trained).select(F.lit(lang).alias("lang"), F.lit(name).alias("corpus"), "tokens", "perplexity")

        one, two = at_once(lambda x: train(*x), zip(("clean", "noisy"), corpora))
        return one.union(two)

    one, two = at_once(judge, ("de", "en"))
    return one.union(two)


def w5_noise_selection(spark, d):
    """Language models of both kinds, trained with and without noise, joined to two fixed lexicon scores: how clean is what they
    select, and how well does a system trained on it translate?"""
    from pairsieve.operators import neural_lm

    noisy, curated = views.noisy(spark, d), views.curated(spark, d)
    base = systems.scored(spark, d, ("lex",))
    sides = base.select("pair_id", "src", "tgt")
    cut = written(systems.neural_text(spark, d, sides), "neural-candidates")
    tokens = rank.budget_of(noisy, systems.BUDGETS["large"])
    corpora = {"clean": curated.select("pair_id", "src", "tgt")}
    corpora["noisy"] = corpora["clean"].union(noisy.select("pair_id", "src", "tgt"))

    def scores(kind, corpus):
        if kind == "lm":
            models = at_once(lambda side: count_lm.train(systems.lm_text(corpus, side)), ("src", "tgt"))
            return count_lm.score_pairs(systems.masked(sides, "src", "tgt"), *models)
        text = written(systems.neural_text(spark, d, corpus), "neural-corpus")
        return neural_lm.score_pairs(cut, *systems.trained_lms(text))

    def judge(kind, name):
        met = base.join(scores(kind, corpora[name]).select("pair_id", *systems.SCORES[kind]), "pair_id")
        ranked = written(rank.combine(met, systems.SCORES[kind] + systems.SCORES["lex"]), "ranked")
        chosen = written(rank.subsample(ranked, tokens), "chosen")
        one = chosen.agg(F.lit(kind).alias("model"), F.lit(name).alias("corpus"), F.count(F.lit(1)).alias("pairs"), _clean_share().alias("clean_share"))
        return one.crossJoin(_quality(spark, d, chosen).select("bleu", "ter"))  # single rows

    rows = at_once(lambda x: judge(*x), [(kind, name) for name in corpora for kind in ("lm", "nlm")])
    return rows[0].union(rows[1]).union(rows[2]).union(rows[3])


# Lexicon


def lex_train_s2t(spark, d):
    return _r(systems.lexicons(spark, d)[0], "t")


def lex_train_t2s(spark, d):
    return _r(systems.lexicons(spark, d)[1], "t")


def lex_score_pairs(spark, d):
    pairs = views.bitext_planted(spark, d).select("pair_id", "src", "tgt")
    return _r(lexicon.score(pairs, systems.lexicons(spark, d)[0]), "lp_lex_s2t")


def lex_likelihood(spark, d):
    _, history = lexicon.train(views.curated(spark, d), iters=3, trace=True)
    return _r(spark.createDataFrame(list(enumerate(history)), "iteration int, log_likelihood double"), "log_likelihood")


def planted_truth(spark, d):
    de, en = (views.vocabulary(spark, d, x) for x in ("de", "en"))
    return de.withColumnRenamed("word", "f").join(en.withColumnRenamed("word", "e"), "rank").select("f", "e")


def lex_accuracy(spark, d):
    return _r(measures.lexicon_accuracy(systems.lexicons(spark, d)[0], planted_truth(spark, d)), "accuracy")


def lex_retrain(spark, d):
    """Accuracy of the lexicon before and after the noisy pairs that the neural translation models rank best joined its
    training data."""
    truth = planted_truth(spark, d)
    again = systems.retrained(spark, d)[0]
    one = measures.lexicon_accuracy(systems.lexicons(spark, d)[0], truth).select(F.lit("curated").alias("data"), "words", "accuracy")
    return _r(one.union(measures.lexicon_accuracy(again, truth).select(F.lit("retrained").alias("data"), "words", "accuracy")), "accuracy")


# Neural models


def neural_lm_score(spark, d):
    return systems.scored(spark, d, ("nlm",)).select("pair_id", *systems.SCORES["nlm"])


def neural_tm_score(spark, d):
    return systems.scored(spark, d, ("ntm",)).select("pair_id", *systems.SCORES["ntm"])


def neural_lm_perplexity(spark, d):
    from pairsieve.operators import neural_lm

    src, tgt = systems.neural_lms(spark, d)
    held = systems.neural_heldout(spark, d)
    return neural_lm.perplexity(held, src, "src").withColumn("side", F.lit("src")).union(
        neural_lm.perplexity(held, tgt, "tgt").withColumn("side", F.lit("tgt"))
    )


# Ranking and selection


def _lex_judged(spark, d):
    return systems.judged(spark, d, replace(systems.SYSTEMS["w4_4"], subwords=False))


def rank_combine(spark, d):
    scored = rank.combine(systems.scored(spark, d, ("lex",), subwords=False), systems.SCORES["lex"])
    return _r(scored.select("pair_id", "score"), "score")


def rank_combine_normalized(spark, d):
    scored = rank.combine(systems.scored(spark, d, ("lex",), subwords=False), systems.SCORES["lex"], length_norm="tokens")
    return _r(scored.select("pair_id", "score"), "score")


def rank_penalized(spark, d):
    return _r(_lex_judged(spark, d).select("pair_id", "rejected_by", "score"), "score")


def rank_full(spark, d):
    rounded = _r(_lex_judged(spark, d), "score")
    return rank.rank(rounded).select("pair_id", F.col("rank").cast("long").alias("rank"))


def _select(budget):
    def query(spark, d):
        judged = written(_r(_lex_judged(spark, d), "score").where("rejected_by IS NULL"), "ranked")
        tokens = rank.budget_of(views.noisy(spark, d), systems.BUDGETS[budget])
        return rank.subsample(judged, tokens).select("pair_id")

    return query


def select_agreement(spark, d):
    """What the lexicon ranking and a random one select in common, and each alone."""
    pool = written(_r(_lex_judged(spark, d), "score").where("rejected_by IS NULL"), "ranked")
    tokens = rank.budget_of(views.noisy(spark, d), systems.BUDGETS["large"])
    one = written(rank.subsample(pool, tokens).select("pair_id"), "one")
    two = written(rank.random_subsample(pool, tokens).select("pair_id"), "two")
    parts = {"both": one.intersect(two), "ranked_alone": one.exceptAll(two), "random_alone": two.exceptAll(one)}
    rows = None
    for name, part in parts.items():
        row = part.agg(F.lit(name).alias("selected"), F.count(F.lit(1)).alias("pairs"))
        rows = row if rows is None else rows.union(row)
    return rows


def w7_by_domain(spark, d):
    """The three handed-in rankings per domain: pairs by the source of the document that they come from."""
    base, rows = written(views.base_origin(spark, d), "origin"), None
    for name in ("count", "neural", "neural_dedup"):
        chosen = systems.selection(spark, d, name, "large").join(base, "pair_id")
        one = chosen.groupBy(F.lit(name).alias("system"), "source").agg(F.count(F.lit(1)).alias("pairs"), _clean_share().alias("clean_share"))
        rows = one if rows is None else rows.union(one)
    return rows


def select_random(spark, d):
    pairs = views.bitext_planted(spark, d)
    return rank.random_subsample(pairs, rank.budget_of(pairs, 0.02)).select("pair_id")


def _clean_share():
    return F.avg(F.col("cls").isin("clean", "exact_dup", "near_dup").cast("double"))


def _quality(spark, d, chosen, evaluators=("monotone",)):
    """evaluator, bleu and ter of translations of the held-out pairs by systems trained on ``chosen`` alone."""
    model, rows = decoder.train(chosen.select("pair_id", "src", "tgt")), None
    for name in evaluators:
        one = _translated_quality(spark, d, model, name)
        rows = one if rows is None else rows.union(one)
    return rows


def _translated_quality(spark, d, model, evaluator):
    out = written(decoder.translate(views.heldout(spark, d), model, monotone=evaluator == "monotone"), "translated")
    one = measures.bleu(out).crossJoin(measures.ter(out)).select(F.lit(evaluator).alias("evaluator"), "bleu", "ter")  # single rows
    return _r(one, "bleu", "ter")


PREFIXES = {"unfiltered": 0, "R1-R5": 5, "R1-R6": 6, "R1-R7": 7, "R1-R8": 8}
#: The same without R5.
PLAIN = {"unfiltered": "unfiltered", "R1-R5": "R1-R4", "R1-R6": "R1-R4 R6", "R1-R7": "R1-R4 R6-R7", "R1-R8": "R1-R4 R6-R8"}


def _pool(spark, d, subwords=True):
    """The noisy pairs after all rules, with the number of the rule that each breaks (9: none)."""
    noisy = systems.noisy_subwords(spark, d) if subwords else views.noisy(spark, d)
    name = f"prefix-pool{subwords}"
    make = lambda: written(with_redundancy(rules.cascade(noisy, subwords=subwords)), name)
    return systems.keep(spark, d, name, make).withColumn("broken", F.coalesce(F.substring("rejected_by", 2, 1).cast("int"), F.lit(9)))


def _prefixes(budget, subwords=True):
    """Random sampling after growing prefixes of the rules: what is selected, how clean it is, and how well a
    system trained on it translates."""

    def query(spark, d):
        tokens = rank.budget_of(views.noisy(spark, d), systems.BUDGETS[budget])
        pool, rows = _pool(spark, d, subwords), None
        graded = _graded(spark, d, (budget,), ("monotone",)) if subwords else None
        for name, last in PREFIXES.items():
            chosen = rank.random_subsample(pool.where(F.col("broken") > last), tokens)
            one = chosen.agg(
                F.lit(name if subwords else PLAIN[name]).alias("rules"), F.count(F.lit(1)).alias("pairs"), F.sum(tx.n_tokens(F.col("tgt"))).cast("long").alias("tgt_tokens"), _clean_share().alias("clean_share"),
            )
            if subwords:
                one = one.crossJoin(graded.where(F.col("rules") == name).select("bleu", "ter"))  # single rows
            rows = one if rows is None else rows.union(one)
        return _r(rows, "clean_share")

    return query


def _row(name, budget="small"):
    def query(spark, d):
        chosen = written(systems.selection(spark, d, name, budget), f"selection-{name}")
        one = chosen.agg(
            F.lit(name).alias("system"), F.count(F.lit(1)).alias("pairs"), F.sum("n_tgt").cast("long").alias("tgt_tokens"),
            F.avg("n_tgt").alias("mean_tokens"), _clean_share().alias("clean_share"),
        )
        return one.crossJoin(_quality(spark, d, chosen).select("bleu", "ter"))  # single rows

    return query


def _plain_row(name, budget="small"):
    """A row without R5 and without the translation measures: what plain SQL can say of a system of rules, lexicon and count
    models."""

    def query(spark, d):
        chosen = systems.selection(spark, d, name, budget, replace(systems.SYSTEMS[name], subwords=False), places=6)
        return _r(chosen.agg(
            F.lit(name).alias("system"), F.count(F.lit(1)).alias("pairs"), F.sum("n_tgt").cast("long").alias("tgt_tokens"),
            F.avg("n_tgt").alias("mean_tokens"), _clean_share().alias("clean_share"),
        ), "mean_tokens", "clean_share")

    return query


def select_budget_subwords(spark, d):
    """A budget in subwords of the target side, as the reference's own selections were cut."""
    pairs = systems.judged(spark, d, systems.SYSTEMS["w4_4"]).where("rejected_by IS NULL")
    total = systems.noisy_subwords(spark, d).agg(F.sum("s_tgt")).first()[0] or 0
    return rank.subsample(written(pairs, "ranked"), int(total * systems.BUDGETS["large"]), unit="subwords").select("pair_id", "s_tgt")


def w6_copy_ablation(spark, d):
    """With and without the copy rule, ranked by counts or by neural models: share of copies selected."""
    rows = None
    for kind in ("w4_6", "w4_11"):
        for with_rule in (True, False):
            system = systems.SYSTEMS[kind] if with_rule else systems.SYSTEMS[kind].without("R6")
            chosen = systems.selection(spark, d, kind, "small", system)
            one = measures.copy_share(chosen).select(F.lit(kind).alias("ranking"), F.lit(with_rule).alias("copy_rule"), "pairs", "copies", "share")
            rows = one if rows is None else rows.union(one)
    return rows


def w7_submissions(spark, d):
    """The three full systems: how much of each class they select."""
    rows = None
    for name in ("count", "neural", "neural_dedup"):
        one = systems.selection(spark, d, name).groupBy(F.lit(name).alias("system"), "cls").agg(F.count(F.lit(1)).alias("pairs"))
        rows = one if rows is None else rows.union(one)
    return rows


def w9_selected_length(spark, d):
    rows = None
    for name in ("w4_4", "w4_5", "w4_11"):
        one = measures.selected_length(systems.selection(spark, d, name)).select(F.lit(name).alias("system"), "pairs", "mean_tokens")
        rows = one if rows is None else rows.union(one)
    return rows


def w2_extrinsic(spark, d):
    """Translation quality of random selections after every prefix of the rules at both budgets, by two evaluators."""
    return _graded(spark, d, tuple(systems.BUDGETS), ("monotone", "swapping"))


def _graded(spark, d, budgets, evaluators):
    """The rows of w2_extrinsic for some budgets and evaluators. Selections are judged AT_ONCE at a time, since each is many small
    jobs; every row is kept for the session."""
    pool, noisy = _pool(spark, d), views.noisy(spark, d)
    tokens = {b: rank.budget_of(noisy, systems.BUDGETS[b]) for b in budgets}

    def judge(budget, name):
        def train():
            chosen = rank.random_subsample(pool.where(F.col("broken") > PREFIXES[name]), tokens[budget]).select("pair_id", "src", "tgt")
            return decoder.train(written(chosen, "chosen"))

        def row(evaluator):
            model = systems.keep(spark, d, f"evaluated-{budget}-{name}", train)
            return (budget, name, *_translated_quality(spark, d, model, evaluator).first())

        return [systems.keep(spark, d, f"extrinsic-{budget}-{name}-{e}", lambda e=e: row(e)) for e in evaluators]

    found = at_once(lambda x: judge(*x), [(b, name) for b in budgets for name in PREFIXES])
    return spark.createDataFrame([r for rows in found for r in rows], "budget string, rules string, evaluator string, bleu double, ter double")


def _spearman(rows, a, b):
    """Rank correlation of two measures of the same few systems, ties by the mean rank; null without spread."""
    both = rows.select(*[(F.rank().over(Window.orderBy(c)) + (F.count(F.lit(1)).over(Window.partitionBy(c)) - 1) / 2).alias(k) for c, k in ((a, "x"), (b, "y"))])
    return both.agg(F.count(F.lit(1)).alias("systems"), F.corr("x", "y").alias("correlation"))


def w2_evaluators_agree(spark, d):
    """Do two evaluators order the random selections alike? Rank correlation of their BLEU and of their TER."""
    rows = w2_extrinsic(spark, d)  # twenty rows
    met = rows.where("evaluator = 'monotone'").alias("a").join(rows.where("evaluator = 'swapping'").alias("b"), ["budget", "rules"])
    both = [_spearman(met.select(F.col(f"a.{m}").alias("x0"), F.col(f"b.{m}").alias("y0")), "x0", "y0").withColumn("measure", F.lit(m)) for m in ("bleu", "ter")]
    return _r(both[0].union(both[1]), "correlation")


def w2_neural_evaluator(spark, d):
    """A small attention model trained on a selection alone: checkpoints by BLEU on one half of the held-out pairs, beam 12 on the
    other. Random selections without rules and after all rules, subwords without a vocabulary threshold."""
    from pairsieve.operators import neural_lm, neural_tm

    pool, merges = _pool(spark, d), systems.merges(spark, d)
    tokens = rank.budget_of(views.noisy(spark, d), systems.BUDGETS["large"])
    held = subword.subword_strings(views.heldout(spark, d), merges)
    dev, test = (written(held.where(views.md5_mod(F.col("pair_id"), 2) == k), "half") for k in (0, 1))

    def judge(name):
        chosen = rank.random_subsample(pool.where(F.col("broken") > PREFIXES[name]), tokens).select("pair_id", "src", "tgt")
        text = written(subword.subword_strings(written(chosen, "chosen"), merges).where("src != '' AND tgt != ''"), "chosen-subwords")
        vocab = (neural_lm.learn_vocab(text, "src", 2000), neural_lm.learn_vocab(text, "tgt", 2000))
        model = neural_tm.NeuralTM(*vocab, layers=3, width=32, ff=64, heads=2)
        trained, losses = neural_tm.fit(text, model, rounds=2, local_steps=30, batch=16, lr=0.005, dev=dev, select="bleu")
        out = written(neural_tm.translate(test, trained, joiner=subword.END), "translated")
        return measures.bleu(out).crossJoin(measures.ter(out)).select(F.lit(name).alias("rules"), F.lit(losses[-1] if losses else None).cast("double").alias("loss"), "bleu", "ter")

    one, two = at_once(judge, ("unfiltered", "R1-R8"))
    return _r(one.union(two), "loss", "bleu", "ter")


def measure_training_time(spark, d):
    """Seconds for the same few steps of the small evaluator and of one twice as deep and wide."""
    import time

    from pairsieve.operators import neural_lm, neural_tm

    text, found = systems.neural_curated(spark, d), []
    vocab = (neural_lm.learn_vocab(text, "src", 2000), neural_lm.learn_vocab(text, "tgt", 2000))
    for name, layers, width in (("small", 3, 32), ("large", 6, 64)):
        began = time.time()
        neural_tm.fit(text, neural_tm.NeuralTM(*vocab, layers=layers, width=width, ff=2 * width, heads=2), rounds=1, local_steps=5, batch=16)
        found.append((name, layers, width, time.time() - began))
    return spark.createDataFrame(found, "model string, layers int, width int, seconds double")


# Measures


def _hyps(spark, d):
    """Held-out targets with every seventh word changed: a hypothesis set that any engine can rebuild."""
    held = views.heldout(spark, d)
    changed = F.transform(F.split("tgt", " "), lambda w, i: F.when((i + F.col("pair_id")) % 7 == 0, F.lit("xx")).otherwise(w))
    return held.select(F.col("pair_id").alias("seg_id"), F.array_join(changed, " ").alias("hyp"), F.col("tgt").alias("ref"))


def measure_bleu(spark, d):
    return _r(measures.bleu(_hyps(spark, d)), "p1", "p2", "p3", "p4", "bp", "bleu")


def measure_ter(spark, d):
    return _r(measures.ter(_hyps(spark, d)), "ter")


def measure_ter_no_shifts(spark, d):
    return _r(measures.ter(_hyps(spark, d), shifts=False), "ter")


def measure_noise_pr(spark, d):
    judged = rules.cascade(views.bitext_planted(spark, d)).withColumn("kept", F.col("rejected_by").isNull())
    return _r(measures.noise_pr(judged), "kept_share", "precision", "recall")


def measure_auc(spark, d):
    scored = _r(rank.combine(systems.scored(spark, d, ("lex",), subwords=False), systems.SCORES["lex"]), "score")
    return _r(measures.auc(scored), "auc")


def measure_selected_length(spark, d):
    pairs = rules.cascade(views.bitext_planted(spark, d)).where("rejected_by IS NULL")
    return _r(measures.selected_length(pairs), "mean_tokens")


def sql_verdict(spark, d):
    """The rules through the SQL functions alone."""
    sql.verdict_view(spark, views.bitext_planted(spark, d), "planted_verdicts")
    return spark.sql("SELECT pair_id, rejected_by FROM planted_verdicts")


def _sql_views(spark, d):
    judged = written(_r(_lex_judged(spark, d), "score"), "ranked")
    sql.ranking_views(spark, judged, rank.budget_of(views.noisy(spark, d), systems.BUDGETS["large"]), "pf")


def sql_ranked(spark, d):
    """The full ranking through the SQL view."""
    _sql_views(spark, d)
    return spark.sql("SELECT pair_id, CAST(rank AS BIGINT) AS rank FROM pf_ranked")


def sql_selected(spark, d):
    """The selection through the SQL view."""
    _sql_views(spark, d)
    return spark.sql("SELECT pair_id FROM pf_selected")


def queries() -> dict:
    found = [
        prep_normalize, prep_tokenize, prep_unescape_pages, prep_casing_model, prep_casing_apply, prep_mask_numbers, prep_drop_repetitions,
        prep_pipeline, prep_learn_merges, prep_segment, rule_max_subwords, cascade_verdict, cascade_funnel_subwords, rule_overlap,
        w8_copy_histogram, w12_tokenization_hides_copies, dedup_exact, dedup_exact_pair, dedup_by_score, dedup_documents, dedup_cost,
        dedup_incremental, dedup_part_names, lm_ngram_counts, lm_discounts, lm_score_pairs, lm_pair_score, lm_perplexity, lm_perplexity_src, lm_trigram_perplexity,
        lm_smoothing_variants, w5_noise_ablation, w10_more_sources, lex_train_s2t, lex_train_t2s, lex_score_pairs, lex_likelihood, lex_accuracy,
        lex_retrain, neural_lm_score, neural_tm_score, neural_lm_perplexity, rank_combine, rank_combine_normalized, rank_penalized, rank_full,
        select_random, select_agreement, dedup_turns, dedup_pages, star_names, corpus_cube, w5_noise_ablation_neural, w5_noise_selection,
        w7_by_domain, w6_copy_ablation, w7_submissions, w9_selected_length, w2_extrinsic, w2_evaluators_agree, w2_neural_evaluator, measure_training_time, select_budget_subwords, measure_bleu, measure_ter, measure_ter_no_shifts,
        measure_noise_pr, measure_auc, measure_selected_length,
    ]
    out = {f.__name__: f for f in found} | {k: _rule(v) for k, v in RULES.items()}
    out |= {f"cascade_funnel_{k}": _funnel(v) for k, v in {"planted": views.bitext_planted, "zip": views.bitext_zip, "turns": views.bitext_turns}.items()}
    out |= {
        "dedup_leave_one_out": _dedup(), "dedup_with_full": _dedup(variant="with_full"), "dedup_pair_unit": _dedup(unit="pair"),
        "dedup_sides_apart": _dedup(shared_sides=False), "dedup_lowercase": _dedup(lowercase=True),
    }
    out |= {"select_budget_small": _select("small"), "select_budget_large": _select("large")}
    out |= {"w2_prefix_random": _prefixes("small"), "w3_prefix_random": _prefixes("large")}
    out |= {"w2_prefix_random_plain": _prefixes("small", False), "w3_prefix_random_plain": _prefixes("large", False)}
    out |= {f"w4_{k}_plain": _plain_row(f"w4_{k}") for k in (1, 2, 4, 6, 7, 8)} | {f"w4_{k}_plain_large": _plain_row(f"w4_{k}", "large") for k in (1, 2, 4, 6, 7, 8)}
    out |= streams.queries() | {"sql_verdict": sql_verdict, "sql_ranked": sql_ranked, "sql_selected": sql_selected}
    out |= {f"w4_{k}": _row(f"w4_{k}") for k in range(1, 15)} | {f"w4_{k}_large": _row(f"w4_{k}", "large") for k in range(1, 15)}
    return out
