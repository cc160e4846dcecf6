"""Filtering and ranking systems: which rules, which models, which rules on top, in one registry.

Models are trained once per input folder and kept for the session. Sizes of the neural models are
parameters; the defaults here are small ones that train on a CPU in seconds.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from threading import RLock

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions import text as tx
from pairsieve.operators import count_lm, dedup, lexicon, neural_lm, neural_tm, prep, rank, rules, subword
from pairsieve.runtime import at_once, written
from pairsieve.sources import views

SCORES = {
    "lm": ["lp_lm_src", "lp_lm_tgt"],
    "lex": ["lp_lex_s2t", "lp_lex_t2s"],
    "relex": ["lp_relex_s2t", "lp_relex_t2s"],
    "nlm": ["lp_nlm_src", "lp_nlm_tgt"],
    "ntm": ["lp_ntm_s2t", "lp_ntm_t2s"],
}
#: Budgets as shares of the unfiltered target tokens, in the ratio of the reference's two budgets.
BUDGETS = {"small": 0.02, "large": 0.20}
#: Share of the ranked pairs that joins the curated ones when the lexicon is retrained.
RETRAIN_SHARE = 0.05
#: Joint merges: R5 counts subwords with them, and neural models read them.
MERGES = 20_000
#: Occurrences from which on a subword is in the vocabulary of the neural scoring models.
VOCAB_THRESHOLD = 50


@dataclass(frozen=True)
class System:
    models: tuple[str, ...] = ()
    until: str = "R6"
    extra: tuple[str, ...] = ()
    drop: tuple[str, ...] = ()
    #: R5 runs; queries with an oracle go without it, since plain SQL learns no merges.
    subwords: bool = True

    def without(self, rule: str) -> System:
        return replace(self, drop=(*self.drop, rule))


SYSTEMS = {
    "w4_1": System(),
    "w4_2": System(("lm",)),
    "w4_3": System(("nlm",)),
    "w4_4": System(("lex",)),
    "w4_5": System(("ntm",)),
    "w4_6": System(("lm", "lex")),
    "w4_7": System(("lm", "lex"), extra=("R7",)),
    "w4_8": System(("lm", "lex"), extra=("R7", "R8")),
    "w4_9": System(("lm", "relex"), extra=("R7", "R8")),
    "w4_10": System(("nlm", "lex")),
    "w4_11": System(("nlm", "ntm")),
    "w4_12": System(("nlm", "ntm"), extra=("R7",)),
    "w4_13": System(("nlm", "ntm"), extra=("R7", "R8")),
    "w4_14": System(("lm", "lex", "nlm", "ntm")),
}
SYSTEMS |= {"count": SYSTEMS["w4_9"], "neural": SYSTEMS["w4_12"], "neural_dedup": SYSTEMS["w4_13"]}

_kept: dict[tuple, object] = {}
_locks: dict[tuple, RLock] = {}


def keep(spark: SparkSession, sf_dir: str, name: str, make):
    key = (spark.sparkContext.applicationId, sf_dir, name)
    with _locks.setdefault(key, RLock()):
        if key not in _kept:
            _kept[key] = make()
        return _kept[key]


def masked(pairs: DataFrame, *cols: str) -> DataFrame:
    """Token strings with numbers as their category: what count models are trained on and score."""
    return pairs.withColumns({c: F.array_join(tx.mask_numbers(F.split(c, " ")), " ") for c in cols})


def lm_text(pairs: DataFrame, side: str) -> DataFrame:
    """Training text of a count model: a side without repetitions, numbers masked."""
    return masked(prep.drop_repetitions(pairs.select("pair_id", F.col(side).alias("text"))), "text")


def count_lms(spark: SparkSession, sf_dir: str, order: int = 5) -> tuple:
    """Count models of both sides, trained on the curated pairs."""
    def make():
        pairs = views.curated(spark, sf_dir)
        return tuple(at_once(lambda s: count_lm.train(lm_text(pairs, s), n=order), ("src", "tgt")))

    return keep(spark, sf_dir, f"lm{order}", make)


def lexicons(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return keep(spark, sf_dir, "lex", lambda: lexicon.train_both(views.curated(spark, sf_dir)))


def merges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return keep(spark, sf_dir, "merges", lambda: written(subword.learn_merges(views.curated(spark, sf_dir), ["src", "tgt"], MERGES), "merges"))


def neural_text(spark: SparkSession, sf_dir: str, pairs: DataFrame) -> DataFrame:
    """Pairs as joint subwords, those under the vocabulary threshold split again: what neural models read."""
    def make():
        return subword.vocab_threshold(views.curated(spark, sf_dir), ["src", "tgt"], merges(spark, sf_dir), VOCAB_THRESHOLD)

    return subword.subword_strings(pairs, merges(spark, sf_dir), keep(spark, sf_dir, "subword-vocab", make))


def neural_curated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return keep(spark, sf_dir, "neural-curated", lambda: written(neural_text(spark, sf_dir, views.curated(spark, sf_dir)), "neural-curated"))


def neural_heldout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return keep(spark, sf_dir, "neural-heldout", lambda: written(neural_text(spark, sf_dir, views.heldout(spark, sf_dir)), "neural-heldout"))


def neural_lms(spark: SparkSession, sf_dir: str) -> tuple:
    return keep(spark, sf_dir, "nlm", lambda: trained_lms(neural_curated(spark, sf_dir)))


def trained_lms(pairs: DataFrame) -> tuple:
    """Recurrent models of both sides of subword pairs."""
    def train(side):
        model = neural_lm.NeuralLM(neural_lm.learn_vocab(pairs, side, 2000), emb=24, hidden=32)
        return neural_lm.fit(pairs, model, side, rounds=2, local_steps=40, batch=32, lr=0.01)[0]

    return tuple(at_once(train, ("src", "tgt")))


def neural_tms(spark: SparkSession, sf_dir: str) -> tuple:
    """Both directions; the perplexity on the held-out pairs sets the rate after each checkpoint."""
    def make():
        pairs, dev = neural_curated(spark, sf_dir), neural_heldout(spark, sf_dir)
        vocab = dict(zip(("src", "tgt"), at_once(lambda side: neural_lm.learn_vocab(pairs, side, 2000), ("src", "tgt"))))

        def train(sides):
            model = neural_tm.NeuralTM(*(vocab[s] for s in sides), layers=1, width=32, ff=64, heads=2)
            return neural_tm.fit(pairs, model, *sides, rounds=2, local_steps=60, batch=32, lr=0.005, dev=dev)[0]

        return tuple(at_once(train, (("src", "tgt"), ("tgt", "src"))))

    return keep(spark, sf_dir, "ntm", make)


def noisy_subwords(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The noisy pairs with s_src and s_tgt, segmented once."""
    def make():
        return written(subword.with_subwords(views.noisy(spark, sf_dir), merges(spark, sf_dir)), "noisy-subwords")

    return keep(spark, sf_dir, "noisy-subwords", make)


def candidates(spark: SparkSession, sf_dir: str, system: System = SYSTEMS["w4_1"]) -> DataFrame:
    """The noisy pairs with ``rejected_by`` after the base rules of a system, judged and written once per set of rules."""
    name = f"candidates-{system.until}{''.join(system.drop)}{system.subwords}"
    return keep(spark, sf_dir, name, lambda: written(_candidates(spark, sf_dir, system), name))


def _candidates(spark: SparkSession, sf_dir: str, system: System) -> DataFrame:
    pairs = noisy_subwords(spark, sf_dir) if system.subwords else views.noisy(spark, sf_dir)
    judged = rules.cascade(pairs, system.until, subwords=system.subwords, without=system.drop)
    subwords = ["s_src", "s_tgt"] if system.subwords else []
    return judged.select("pair_id", "src", "tgt", "cls", "n_src", "n_tgt", *subwords, "rejected_by", rules.word_token_ratio().alias("alpha_ok"))


def retrained(spark: SparkSession, sf_dir: str, drop: tuple[str, ...] = (), subwords: bool = True) -> tuple[DataFrame, DataFrame]:
    """Lexicons of the curated pairs and the best of the noisy ones by the neural translation models."""
    def make():
        ranked = rank.combine(scored(spark, sf_dir, ("ntm",), drop, subwords), SCORES["ntm"])
        return lexicon.retrain(views.curated(spark, sf_dir), ranked, max(1, int(ranked.count() * RETRAIN_SHARE)))

    return keep(spark, sf_dir, f"relex{''.join(drop)}{subwords}", make)


def scored(spark: SparkSession, sf_dir: str, models: tuple[str, ...], drop: tuple[str, ...] = (), subwords: bool = True) -> DataFrame:
    """Survivors of the base rules with the columns of the models; each model's scores are a written table."""

    def make(model):
        alive = candidates(spark, sf_dir, System(drop=drop, subwords=subwords)).where("rejected_by IS NULL").select("pair_id", "src", "tgt")
        if model == "lm":
            found = count_lm.score_pairs(masked(alive, "src", "tgt"), *count_lms(spark, sf_dir))
        elif model == "lex":
            found = lexicon.score_both(alive, *lexicons(spark, sf_dir))
        elif model == "relex":
            found = lexicon.score_both(alive, *retrained(spark, sf_dir, drop, subwords))
            found = found.withColumnsRenamed({"lp_lex_s2t": "lp_relex_s2t", "lp_lex_t2s": "lp_relex_t2s"})
        elif model == "nlm":
            found = neural_lm.score_pairs(neural_text(spark, sf_dir, alive), *neural_lms(spark, sf_dir))
        else:
            found = neural_tm.score_both(neural_text(spark, sf_dir, alive), *neural_tms(spark, sf_dir))
        return found.select("pair_id", *SCORES[model])

    def scores(model):
        name = f"scores-{model}{''.join(drop)}{'' if subwords else '-plain'}"
        return keep(spark, sf_dir, name, lambda: written(make(model), name))

    alive = candidates(spark, sf_dir, System(drop=drop, subwords=subwords)).where("rejected_by IS NULL")
    for table in at_once(scores, models):
        alive = alive.join(table, "pair_id")
    return alive


def judged(spark: SparkSession, sf_dir: str, system: System) -> DataFrame:
    """All noisy pairs with ``score`` and ``rejected_by``: the form in which a system is handed in."""
    base = candidates(spark, sf_dir, system)
    cols = [c for m in system.models for c in SCORES[m]]
    if system.models:
        found = rank.combine(scored(spark, sf_dir, system.models, system.drop, system.subwords), cols).select("pair_id", "score")
    else:
        found = base.where("rejected_by IS NULL").select("pair_id", (-rank.random_score(1, F.col("pair_id"))).alias("score"))
    out = base.join(found, "pair_id", "left")
    if "R7" in system.extra:  # the statistics that the base rules made are still there
        out = out.withColumn("rejected_by", F.coalesce("rejected_by", F.when(~F.coalesce(F.col("alpha_ok"), F.lit(False)), F.lit("R7"))))
    if "R8" in system.extra:
        out = written(out, "before-redundancy")
        alive = out.where("rejected_by IS NULL").select("pair_id", "src", "tgt")
        lost = dedup.near_dedup(alive).where("redundant").select("pair_id", F.lit(True).alias("__r"))
        out = out.join(lost, "pair_id", "left").withColumn("rejected_by", F.coalesce("rejected_by", F.when(F.col("__r"), F.lit("R8")))).drop("__r")
    return rank.penalize(out)


def selection(spark: SparkSession, sf_dir: str, name: str, budget: str = "small", system: System | None = None, places: int | None = None) -> DataFrame:
    """The pairs that a system selects within a budget; rejected pairs are never taken. ``places`` rounds scores first, so
    that another engine finds the same ties."""
    system = system or SYSTEMS[name]

    def make():
        rows = judged(spark, sf_dir, system)
        return written(rows if places is None else rows.withColumn("score", F.round("score", places)), f"judged-{name}")

    pairs = keep(spark, sf_dir, f"judged-{system}-{places}", make)
    tokens = rank.budget_of(views.noisy(spark, sf_dir), BUDGETS[budget])
    return rank.subsample(pairs.where("rejected_by IS NULL"), tokens)
