"""Text and bitext views of the given tables; all are pure functions of those tables.

``md5_mod(x, k)`` is the first seven hex digits of the md5 of x, as a number, modulo k; it takes the part of
a random generator so that other engines can rebuild the views.
"""

from __future__ import annotations

from threading import RLock

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairsieve.functions import text as tx
from pairsieve.runtime import at_once, spread, table, work_path, written

#: Size of the planted vocabulary of each language.
WORDS = 800
LETTERS_ONLY = r"^\p{L}+$"

_built: dict[tuple, str] = {}
_locks: dict[tuple, RLock] = {}


def once(spark: SparkSession, sf_dir: str, name: str, build) -> DataFrame:
    """A view as a written table, built once per application and input folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    with _locks.setdefault(key, RLock()):
        if key not in _built:
            path = work_path(spark, name)
            build().write.parquet(path)
            _built[key] = path
    return spark.read.parquet(_built[key])


def md5_mod(value: Column, k: int) -> Column:
    return (F.conv(F.substring(F.md5(value.cast("string")), 1, 7), 16, 10).cast("long") % k).cast("int")


def numbered(df: DataFrame, *order: str, name: str = "number") -> DataFrame:
    """Rows numbered from 1 in the given order without a global window: a range sort, and the sizes of its
    partitions (one row each) as offsets."""
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order)
    marked = written(ranged.withColumn("__id", F.monotonically_increasing_id()), "ranged")
    part = F.shiftright("__id", 33).alias("__part")
    sizes = marked.groupBy(part).count().orderBy("__part").collect()
    before, rows = 0, []
    for r in sizes:
        rows.append((r["__part"], before))
        before += r["count"]
    offsets = df.sparkSession.createDataFrame(rows, "__part long, __before long")
    place = F.col("__id").bitwiseAND(F.lit((1 << 33) - 1))
    joined = marked.withColumn("__part", part).join(F.broadcast(offsets), "__part")  # one row per partition
    return joined.withColumn(name, F.col("__before") + place + 1).drop("__part", "__before", "__id")


def sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, sn (1-based over all pieces of the document), lang, text (tokens joined by blanks) and n."""
    return sentences_of(spread(table(spark, sf_dir, "documents").select("doc_id", "lang", "text"), "doc_id"))


def pieces_of(docs: DataFrame, *keep: str) -> DataFrame:
    """doc_id, lang, sn (from 0) and piece: the sentences of texts before they are tokenized."""
    return docs.select("doc_id", *keep, "lang", F.posexplode(_pieces()).alias("sn", "piece"))


def _pieces() -> Column:
    return F.split(F.regexp_replace("text", r"([.!?])[ \t]+", "$1\n"), "\n")


def sentences_of(docs: DataFrame, *keep: str) -> DataFrame:
    """doc_id, the columns ``keep``, sn, lang, text and n of the sentences of texts."""
    # Tokens are made within the generator: filters on its rows do not make them again.
    texts = F.transform(_pieces(), lambda piece: tx.token_string(tx.replace_hash(piece)))
    cut = docs.select("doc_id", *keep, "lang", F.posexplode(texts).alias("sn", "text")).where("text != ''")
    n = F.octet_length("text") - F.octet_length(F.replace("text", F.lit(" "), F.lit(""))) + 1  # one blank between tokens
    return cut.select("doc_id", *keep, (F.col("sn") + 1).alias("sn"), "lang", "text", n.alias("n"))


def base_sentences(spark: SparkSession, sf_dir: str, lang: str) -> DataFrame:
    """pair_id, text, n: distinct sentences of a language that carry enough words, numbered by first occurrence."""

    def build():
        letters = F.size(F.filter(F.split("text", " "), lambda w: w.rlike(LETTERS_ONLY)))
        chosen = sentences(spark, sf_dir).where((F.col("lang") == lang) & F.col("n").between(5, 45)).withColumn("a", letters)
        chosen = chosen.where("a >= 5 AND 10 * a >= 7 * n")
        first = chosen.groupBy("text").agg(F.min(F.col("doc_id") * 100000 + F.col("sn")).alias("ord"), F.first("n").alias("n"))
        return numbered(first, "ord", name="pair_id").select("pair_id", "text", "n")

    return once(spark, sf_dir, f"base-{lang}", build)


def base_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pair_id, source: the domain of the document in which a German base sentence came first."""
    base = base_sentences(spark, sf_dir, "de").select("pair_id", "text")
    seen = sentences(spark, sf_dir).where("lang = 'de'").groupBy("text").agg(F.min("doc_id").alias("doc_id"))
    docs = table(spark, sf_dir, "documents").select("doc_id", "source")
    return base.join(seen, "text").join(docs, "doc_id").select("pair_id", "source")


def vocabulary(spark: SparkSession, sf_dir: str, lang: str) -> DataFrame:
    """rank (0-based) and word of the WORDS most frequent lower-cased words of a language."""

    def build():
        words = sentences(spark, sf_dir).where(F.col("lang") == lang).select(F.explode(F.split("text", " ")).alias("w"))
        words = words.where(F.col("w").rlike(LETTERS_ONLY) & (F.length("w") >= 2)).select(F.lower("w").alias("word"))
        top = words.groupBy("word").count().orderBy(F.desc("count"), "word").limit(WORDS)
        rank = F.row_number().over(Window.orderBy(F.desc("count"), "word")) - 1  # over WORDS rows
        return top.select(rank.alias("rank"), "word")

    return once(spark, sf_dir, f"vocabulary-{lang}", build)


def _translated(base: DataFrame, spark: SparkSession, sf_dir: str) -> DataFrame:
    """pair_id, n, src, tgt: base sentences written in the planted vocabularies of both languages."""
    de, en = (vocabulary(spark, sf_dir, x) for x in ("de", "en"))
    lexicon = de.withColumnRenamed("word", "src_word").join(en.withColumnRenamed("word", "tgt_word"), "rank")
    known = de.select(F.col("word").alias("known"), F.col("rank").alias("own"))
    words = base.select("pair_id", "n", F.posexplode(F.split("text", " ")).alias("at", "w"))
    words = words.withColumn("low", F.when(F.col("w").rlike(LETTERS_ONLY), F.lower("w")))
    # Both tables have WORDS rows at most.
    ranked = words.join(F.broadcast(known), F.col("low") == F.col("known"), "left").withColumn(
        "rank", F.when(F.col("low").isNotNull(), F.coalesce("own", md5_mod(F.col("low"), WORDS)))
    )
    met = ranked.join(F.broadcast(lexicon), "rank", "left").select(
        "pair_id", "n", F.struct("at", F.coalesce("src_word", "w").alias("s"), F.coalesce("tgt_word", "w").alias("t")).alias("x")
    )
    rows = met.groupBy("pair_id", "n").agg(F.array_sort(F.collect_list("x")).alias("x"))  # a sentence: 45 tokens at most
    return rows.select(
        "pair_id", "n", F.array_join(F.col("x.s"), " ").alias("src"), F.array_join(F.col("x.t"), " ").alias("tgt")
    )


def bitext_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pair_id, src, tgt, cls: pairs with a planted lexicon and planted noise of known classes."""

    def build():
        at_once(lambda make: make(), [  # what the view is made of, side by side
            *(lambda x=x: base_sentences(spark, sf_dir, x) for x in ("de", "fr")), *(lambda x=x: vocabulary(spark, sf_dir, x) for x in ("de", "en")),
        ])
        pairs = _translated(base_sentences(spark, sf_dir, "de"), spark, sf_dir)
        h = F.conv(F.substring(F.md5(F.col("pair_id").cast("string")), 1, 7), 16, 10).cast("long") % 100
        bounds = [
            (30, "clean"), (42, "misaligned"), (50, "copy"), (56, "near_copy"), (62, "wrong_lang"), (68, "short"), (72, "long"),
            (75, "url"), (78, "spelled"), (85, "numeric"), (91, "exact_dup"), (96, "near_dup"), (100, "ratio"),
        ]
        cls = F.coalesce(*[F.when(h < top, F.lit(name)) for top, name in bounds])
        pairs = written(pairs.withColumn("cls", cls), "translated")
        following = Window.partitionBy("n").orderBy("pair_id")
        nexts = pairs.select("pair_id", F.lead("tgt").over(following).alias("next_tgt"))
        clean = numbered(pairs.where("cls = 'clean'").select("pair_id", "src", "tgt"), "pair_id", name="k")
        clean = clean.select((F.col("k") - 1).alias("k"), F.col("src").alias("c_src"), F.col("tgt").alias("c_tgt"))
        n_clean = clean.count()
        french = base_sentences(spark, sf_dir, "fr").select("pair_id", F.col("text").alias("fr"))
        wide = (
            pairs.join(nexts, "pair_id")
            .join(french, "pair_id", "left")
            .withColumn("k", (7 * F.col("pair_id")) % F.lit(max(n_clean, 1)))
            .join(clean, "k", "left")
        )
        src, tgt, c = F.col("src"), F.col("tgt"), F.col("cls")

        def first(text, k):
            return F.substring_index(text, " ", k)

        def seven(text):
            return F.concat(text, F.repeat(F.lit(" 7"), tx.n_tokens(text)))

        def ten(text):
            return F.concat(F.repeat(F.concat(text, F.lit(" ")), F.lit(9)), text)

        url, spelled = "http www example" + "abcdef" * 20, "a b c d e f g h i j"
        new_src = (
            F.when(c == "wrong_lang", F.coalesce("fr", "src")).when(c == "short", first(src, 2)).when(c == "long", ten(src))
            .when(c == "url", F.lit(url)).when(c == "spelled", F.lit(spelled)).when(c == "numeric", seven(src))
            .when(c == "exact_dup", F.col("c_src")).when(c == "near_dup", F.regexp_replace("c_src", r"^\S+", "neu")).otherwise(src)
        )
        new_tgt = (
            F.when(c == "misaligned", F.coalesce("next_tgt", "tgt")).when(c == "copy", src)
            .when(c == "near_copy", F.regexp_replace("src", r"\S+$", "xx")).when(c == "short", first(tgt, 2))
            .when(c == "long", ten(tgt)).when(c == "url", F.lit(url)).when(c == "spelled", F.lit(spelled))
            .when(c == "numeric", seven(tgt)).when(c == "exact_dup", F.col("c_tgt"))
            .when(c == "near_dup", F.regexp_replace("c_tgt", r"^\S+", "new")).when(c == "ratio", first(tgt, 3)).otherwise(tgt)
        )
        return wide.select("pair_id", new_src.alias("src"), new_tgt.alias("tgt"), "cls")

    return once(spark, sf_dir, "bitext-planted", build)


def bitext_zip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The r-th German sentence beside the r-th English one: real text of no relation."""

    def build():
        both = sentences(spark, sf_dir)
        de, en = (numbered(both.where(F.col("lang") == x).select("doc_id", "sn", "text"), "doc_id", "sn", name="pair_id") for x in ("de", "en"))
        return de.select("pair_id", F.col("text").alias("src")).join(en.select("pair_id", F.col("text").alias("tgt")), "pair_id")

    return once(spark, sf_dir, "bitext-zip", build)


def bitext_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User turns beside the assistant's next turn: long real pairs."""
    turns = table(spark, sf_dir, "conversations").select(
        "conv_id", "turn", "role", tx.token_string(tx.replace_hash(F.coalesce("text", F.lit("")))).alias("text")
    )
    asked = turns.where("role = 'user'").select("conv_id", (F.col("turn") + 1).alias("turn"), F.col("text").alias("src"))
    told = turns.where("role = 'assistant'").select("conv_id", "turn", F.col("text").alias("tgt"))
    return asked.join(told, ["conv_id", "turn"]).select((F.col("conv_id") * 1000 + F.col("turn")).alias("pair_id"), "src", "tgt")


def split_of(pair_id: Column) -> Column:
    """``heldout`` (10 %), ``curated`` (40 %) or ``noisy`` by two further digits of the hash."""
    k = F.conv(F.substring(F.md5(pair_id.cast("string")), 8, 2), 16, 10).cast("int")
    return F.when(k < 26, "heldout").when(k < 128, "curated").otherwise("noisy")


def curated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clean pairs of the curated split: trains lexicon, subwords and translation models."""
    return bitext_planted(spark, sf_dir).where((split_of(F.col("pair_id")) == "curated") & (F.col("cls") == "clean")).drop("cls")


def noisy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All classes of the noisy split: the corpus that systems filter and rank."""
    return bitext_planted(spark, sf_dir).where(split_of(F.col("pair_id")) == "noisy")


def heldout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clean pairs of the held-out split: the translation test set."""
    return bitext_planted(spark, sf_dir).where((split_of(F.col("pair_id")) == "heldout") & (F.col("cls") == "clean")).drop("cls")


def page_text(html: Column) -> Column:
    """Text of a page: scripts and styles gone, a line end for every tag, entities as their symbols."""
    plain = F.regexp_replace(html, r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return tx.unescape_entities(F.regexp_replace(plain, "<[^>]*>", "\n"))


def page_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id (the page's id), sn, lang, text and n of the sentences of all pages."""
    pages = table(spark, sf_dir, "pages").select(
        F.col("page_id").alias("doc_id"), F.lit("html").alias("lang"), page_text(F.coalesce("html", F.lit(""))).alias("text")
    )
    return sentences_of(pages)


def lm_sentences(spark: SparkSession, sf_dir: str, part: str = "train") -> DataFrame:
    """doc_id, sn, lang, source, text and n: sentences for language models, each part a table that is built once.

    ``train``: documents of good quality, not toxic, without a benchmark passage, 9 of 10; ``dev``: the tenth of
    good quality; ``noise``: bad or unlabelled documents and page texts (added for the noise ablation).
    """
    return once(spark, sf_dir, f"lm-{part}", lambda: _lm_sentences(spark, sf_dir, part))


def _lm_sentences(spark: SparkSession, sf_dir: str, part: str) -> DataFrame:
    docs, labels = spread(table(spark, sf_dir, "documents"), "doc_id"), table(spark, sf_dir, "labels")
    labelled = docs.join(labels, "doc_id", "left")
    dev = md5_mod(F.col("doc_id"), 10) == 0
    good = F.coalesce(F.col("quality") == 1, F.lit(False))
    if part == "dev":
        chosen = labelled.where(good & dev)
    elif part == "train":
        chosen = labelled.where(good & (F.coalesce("toxic", F.lit(0)) == 0) & ~dev)
        chosen = chosen.join(contaminated(spark, sf_dir), "doc_id", "left_anti")
    else:
        pages = spread(table(spark, sf_dir, "pages"), "page_id").select(
            (-1 - F.col("page_id")).alias("doc_id"), page_text(F.col("html")).alias("text"),
            F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("lang"), F.lit("pages").alias("source"),
        )
        chosen = labelled.where(~good & ~dev).select("doc_id", "text", "lang", "source").union(
            pages.select("doc_id", "text", "lang", "source")
        )
    return sentences_of(chosen.select("doc_id", "source", "lang", "text"), "source")


def contaminated(spark: SparkSession, sf_dir: str, words: int = 8) -> DataFrame:
    """Ids of documents that hold a benchmark passage: an equi-join on hashes of the passages' first words,
    then the whole passage is compared."""
    first = table(spark, sf_dir, "benchmark").select("text", F.slice(F.split("text", r"\s+"), 1, words).alias("w"))
    keys = first.select(F.col("text").alias("passage"), F.xxhash64(F.array_join("w", " ")).alias("key"), F.size("w").alias("k"))
    docs = spread(table(spark, sf_dir, "documents").select("doc_id", "text"), "doc_id").select("doc_id", "text", F.split("text", r"\s+").alias("w"))
    grams = docs.select("doc_id", F.explode(F.transform(
        F.sequence(F.lit(1), F.greatest(F.size("w") - (words - 1), F.lit(1))), lambda i: F.xxhash64(F.array_join(F.slice("w", i, words), " "))
    )).alias("key"))
    hits = grams.join(keys, "key").select("doc_id", "passage").distinct()
    return hits.join(docs.select("doc_id", "text"), "doc_id").where(F.contains("text", "passage")).select("doc_id").distinct()
