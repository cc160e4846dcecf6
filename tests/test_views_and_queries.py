"""The derived views, every query that has SQL, and streaming against batch."""

from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from pairsieve.plans import oracle, workloads
from pairsieve.sources import files, views
from pairsieve.streaming import pairs as streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in TABLES.split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    return con


def test_planted_view_is_the_documented_one(spark, small):
    digits = F.conv(F.substring(F.md5(F.concat_ws("~", "pair_id", "src", "tgt")), 1, 7), 16, 10).cast("long")
    row = views.bitext_planted(spark, small).agg(F.count(F.lit(1)), F.sum(F.size(F.split("tgt", " "))), F.sum(digits)).first()
    assert tuple(row) == (501, 10450, 67333407085)


@pytest.mark.parametrize("name", sorted(oracle.oracle_sql()))
def test_query_equals_sql(spark, small, duck, name):
    found = duck.execute(oracle.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    want = Counter(found.fetchall())
    df = workloads.queries()[name](spark, small)
    assert sorted(df.columns) == sorted(columns)
    assert Counter(tuple(r[c] for c in columns) for r in df.collect()) == want


def test_entry(spark):
    rows = __spark_entry__.entry(spark).collect()
    assert len(rows) == 8 and set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_numbers_are_dense_and_ordered(spark):
    df = spark.createDataFrame([(k * 37 % 101,) for k in range(101)], "x long").repartition(7)
    got = sorted((r.x, r.number) for r in views.numbered(df, "x").collect())
    assert got == [(k, k + 1) for k in range(101)]


def test_files_round_trip(spark, tmp_path):
    (tmp_path / "a.txt").write_text("eins\nzwei\n\ndrei\n")
    (tmp_path / "b.txt").write_text("one\ntwo\n\n")
    got = {r.pair_id: (r.src, r.tgt) for r in files.read_aligned(spark, str(tmp_path / "a.txt"), str(tmp_path / "b.txt")).collect()}
    assert got == {1: ("eins", "one"), 2: ("zwei", "two"), 3: ("", ""), 4: ("drei", None)}
    (tmp_path / "c.tsv").write_text('1\t"a\tb\n2\tc\td"\n')
    assert [tuple(r) for r in files.read_tsv(spark, str(tmp_path / "c.tsv")).orderBy("pair_id").collect()] == [(1, '"a', "b"), (2, "c", 'd"')]
    (tmp_path / "d.json").write_text('{"pair_id": 1, "src": "x", "tgt": null, "more": 3}\n')
    assert [tuple(r) for r in files.read_json(spark, str(tmp_path / "d.json")).collect()] == [(1, "x", None)]
    judged = spark.createDataFrame([(1, None, 0.5), (2, "R1", -1.0)], "pair_id long, rejected_by string, score double")
    files.write_by_verdict(judged, str(tmp_path / "out"))
    assert files.read_pairs(spark, str(tmp_path / "out") + "/verdict=kept").count() == 1
    files.write_scores(judged, str(tmp_path / "scores"))
    lines = [x for p in sorted((tmp_path / "scores").glob("part-*")) for x in p.read_text().split()]
    assert lines == ["0.5", "-1.0"]


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    rows = [(k, "aa bb cc", "dd ee ff", "x", f"2024-01-01 {h:02d}:00:00") for k, h in enumerate([1, 2, 9, 10, 1, 20])]
    for k, part in enumerate((rows[:4], rows[4:5], rows[5:])):
        df = spark.createDataFrame(part, "pair_id long, src string, tgt string, cls string, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
        df.coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))
    stream = spark.readStream.schema(streams.ARRIVAL).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    query = streams.funnel(stream).writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    got = {r.start.hour: r.pairs for r in spark.sql("SELECT start, pairs FROM late").collect()}
    assert got[2] == 1 and got[1] in (1, 2)
    assert streams.late_rows(query) + got[1] == 2


def test_stream_join_and_scores(spark, tmp_path):
    for name, rows in {"s": [(1, "a", 0), (2, "b", 0), (9, "z", 200)], "t": [(1, "A", 5), (2, "B", 59), (9, "Z", 200)]}.items():
        df = spark.createDataFrame(rows, "line_id long, text string, m long").select("line_id", "text", F.timestamp_seconds(86400 + F.col("m") * 60).alias("ts"))  # rows at the epoch are late: a watermark starts there
        df.coalesce(1).write.parquet(str(tmp_path / name))
    src, tgt = (spark.readStream.schema("line_id long, text string, ts timestamp").parquet(str(tmp_path / n)) for n in "st")
    query = streams.pair_streams(src, tgt).writeStream.format("memory").queryName("met").outputMode("append").start()
    query.processAllAvailable()
    query.stop()
    met = {r.pair_id: r.tgt for r in spark.sql("SELECT * FROM met").collect()}
    assert met[1] == "A" and met[9] == "Z" and met.get(2) is None
    table = spark.createDataFrame([("a", "A", 0.5), ("", "A", 0.1)], "f string, e string, t double")
    pairs = spark.createDataFrame([(1, "a", "A")], "pair_id long, src string, tgt string")
    from pairsieve.operators import lexicon

    assert streams.lexicon_scores(pairs, table).first().lp_lex_s2t == pytest.approx(lexicon.score(pairs, table).first().lp_lex_s2t)


def test_keyed_state_finds_first_owners(spark, tmp_path):
    schema = "pair_id long, src string, tgt string"
    for k, rows in enumerate(([(5, "a b c", "p q r"), (7, "a b c", "x y z")], [(3, "a b c", "m n o")])):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    query = streams.first_owners(stream).writeStream.format("memory").queryName("owners").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination()
    last = spark.sql("SELECT h1, h2, min(first) AS first FROM owners GROUP BY h1, h2")
    assert Counter(r.first for r in last.collect()) == {6: 3, 7: 3, 11: 3, 15: 3}


@pytest.mark.parametrize(
    "name",
    ["w2_prefix_random", "w4_8", "w4_11_large", "w6_copy_ablation", "w9_selected_length", "w5_noise_selection", "w7_by_domain", "w7_submissions",
     "stream_funnel", "stream_exact_dedup", "cascade_funnel_subwords", "prep_segment", "lm_smoothing_variants", "w2_neural_evaluator", "select_budget_subwords",
     "stream_sliding_funnel", "stream_session_funnel"],
)
def test_query_without_sql_has_rows(spark, small, name):
    assert workloads.queries()[name](spark, small).count() > 0


def test_rules_help_and_models_help_more(spark, small):
    """The behaviour that matters: rules raise the clean share of random samples, models raise it further."""
    prefixes = {r.rules: r.clean_share for r in workloads.queries()["w3_prefix_random"](spark, small).collect()}
    assert prefixes["unfiltered"] < prefixes["R1-R6"]
    random = workloads.queries()["w4_1"](spark, small).first().clean_share
    both = workloads.queries()["w4_6"](spark, small).first().clean_share
    assert both >= random


def test_sql_functions(spark):
    from pairsieve.functions import sql

    sql.register(spark)
    row = spark.sql("SELECT pf_tokens('a b'), pf_letter_tokens('a 1 ä'), pf_word_distance('a b', 'a c'), pf_ter('d a b', 'a b d')").first()
    assert (row[0], row[1], row[2]) == (2, 2, 1) and row[3] == pytest.approx(100 / 3)
    rows = spark.sql("SELECT * FROM pf_leave_one_out('a b c')").collect()
    assert [r.rest for r in rows] == ["b c", "a c", "a b"]
    sql.register_models(spark, merges=[("a", "b</w>")])
    assert spark.sql("SELECT pf_subwords('ab')").first()[0] == ["ab</w>"]


def test_hidden_copies_are_counted_over_all_english_sentences(spark, small):
    from pairsieve.plans import workloads

    got = {r.tokenizers: r for r in workloads.w12_tokenization_hides_copies(spark, small).collect()}
    sentences = views.sentences(spark, small).where("lang = 'en'").count()
    assert got["same"].pairs == got["different"].pairs == sentences
    assert got["same"].copies_missed == 0


def test_systems_and_prefixes_run_the_subword_rule(spark, small, monkeypatch):
    from pairsieve.operators import rules, subword
    from pairsieve.plans import systems, workloads

    def long_words(df, merges, *_):
        return df.withColumns({"s_src": F.when(F.col("pair_id") % 3 == 0, 101).otherwise(1), "s_tgt": F.lit(1)})

    monkeypatch.setattr(systems, "_kept", {})
    monkeypatch.setattr(subword, "with_subwords", long_words)
    plain = systems.candidates(spark, small, systems.System(subwords=False)).where("rejected_by IS NULL OR rejected_by > 'R5'")
    judged = systems.candidates(spark, small)
    want = {r.pair_id for r in plain.collect() if r.pair_id % 3 == 0}
    assert want and {r.pair_id for r in judged.where("rejected_by = 'R5'").collect()} == want
    seen = []
    whole = rules.cascade
    monkeypatch.setattr(workloads.rules, "cascade", lambda *a, **how: seen.append(how.get("subwords")) or whole(*a, **how))
    workloads._pool(spark, small)
    assert seen == [True]


def test_a_decoder_trained_on_clean_pairs_translates_better(spark, medium):
    """Slices of the models by joins: planted words come out right, and a selection of noise does worse."""
    from pairsieve.operators import measures
    from pairsieve.plans import decoder

    held, noisy = views.heldout(spark, medium), views.noisy(spark, medium)
    found = {}
    for name, rows in {"clean": views.curated(spark, medium), "copies": noisy.where("cls IN ('copy', 'near_copy')")}.items():
        model = decoder.train(rows.select("pair_id", "src", "tgt"))
        out = decoder.translate(held, model)
        assert out.count() == held.count()
        found[name] = measures.bleu(out).first().bleu
    assert found["clean"] > 30 and found["clean"] > found["copies"] + 20


@pytest.mark.parametrize("monotone", [True, False])
def test_decoder_slices_lose_nothing(spark, small, monotone):
    """The same search with the whole models at hand."""
    import math

    from pairsieve.plans import decoder

    model, held = decoder.train(views.curated(spark, small).select("pair_id", "src", "tgt")), views.heldout(spark, small)
    options, pairs, totals = {}, {(r.h, r.w): r.c for r in model.grams.collect()}, {r.h: r.total for r in model.totals.collect()}
    for r in sorted(model.best.collect(), key=lambda r: (-r.lt, r.e)):
        options.setdefault(r.f, []).append((r.e, r.lt))

    def plain(source):
        live = [(0.0, "<s>", (), frozenset())]
        for k in range(len(source)):
            fresh = []
            for value, last, out, used in live:
                for j in [k] if monotone else [j for j in (k - 1, k, k + 1) if 0 <= j < len(source) and j not in used]:
                    for e, lt in options.get(source[j], [(source[j], decoder.COPIED)]):
                        follow = math.log((pairs.get((last, e), 0) + 0.1) / (totals.get(last, 0) + 0.1 * model.size))
                        fresh.append((value + lt + follow, e, (*out, e), used if monotone else used | {j}))
            live = sorted(fresh, key=lambda x: (-x[0], x[2]))[:12] or live
        return " ".join(max(live, key=lambda x: x[0])[2])

    got = {r.seg_id: r.hyp for r in decoder.translate(held, model, monotone=monotone).collect()}
    assert got == {r.pair_id: plain(r.src.split()) for r in held.collect()}


def test_decoder_edges(spark):
    from pairsieve.plans import decoder

    model = decoder.train(spark.createDataFrame([(1, "eins zwei", "one two"), (2, "eins", "one"), (3, "zwei", "two")], "pair_id long, src string, tgt string"))
    held = spark.createDataFrame([(1, "zwei eins neu", "x"), (2, "", "y"), (3, None, "z")], "pair_id long, src string, tgt string")
    for monotone in (True, False):
        got = {r.seg_id: r.hyp for r in decoder.translate(held, model, monotone=monotone).collect()}
        assert set(got[1].split()) == {"one", "two", "neu"} and got[2] == got[3] == ""


def test_sql_views_and_lexicon_function(spark):
    from pairsieve.functions import sql
    from pairsieve.operators import lexicon

    table = spark.createDataFrame([("a", "A", 0.5), ("", "A", 0.1)], "f string, e string, t double")
    sql.register_models(spark, lexicon=table)
    pairs = spark.createDataFrame([(1, "a", "A"), (2, "b c", "A B")], "pair_id long, src string, tgt string")
    want = {r.pair_id: r.lp_lex_s2t for r in lexicon.score(pairs, table).collect()}
    got = {r.pair_id: r.lp for r in pairs.select("pair_id", F.expr("pf_lex_score(src, tgt) AS lp")).collect()}
    assert got == pytest.approx(want)
    with pytest.raises(ValueError):
        sql.register_models(spark, lexicon=table, most=1)
    judged = spark.createDataFrame([(1, "a", "A b", -2.0, None), (2, "a", "A", -1.0, None), (3, "a", "A", -1001.0, "R1")], "pair_id long, src string, tgt string, score double, rejected_by string")
    sql.ranking_views(spark, judged, 2, "t")
    assert [r.pair_id for r in spark.sql("SELECT pair_id FROM t_ranked ORDER BY rank").collect()] == [2, 1, 3]
    assert {r.pair_id for r in spark.sql("SELECT pair_id FROM t_selected").collect()} == {2} and spark.table("t_scores").count() == 3


def test_evaluators_are_compared_by_ranks(spark):
    from pairsieve.plans import workloads

    rows = spark.createDataFrame([(1.0, 10.0), (2.0, 30.0), (3.0, 20.0), (3.0, 40.0)], "a double, b double")
    got = workloads._spearman(rows, "a", "b").first()
    assert got.systems == 4 and got.correlation == pytest.approx(0.632455532)
