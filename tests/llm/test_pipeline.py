"""The pipeline's stages on whole small tables, each against a plain version of its own input."""

from collections import Counter

import pytest

import corpus_pipeline
from pairsieve.llm import mixing, queries, toxicity
from pairsieve.runtime import written


@pytest.fixture(scope="module")
def stages(spark, small):
    docs, found = spark.read.parquet(f"{small}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES:
        out = written(stage(spark, docs, small), "test-stage")
        found.append((name, docs, out))
        docs = out
    return found


def rows(df):
    return Counter(map(tuple, df.select("doc_id", "text", "lang", "source").collect()))


def test_names_and_columns(stages):
    assert [n for n, _, _ in stages] == ["toxicity", "exact dedup", "near dedup", "mixing", "bpe"]
    assert all(out.columns == given.columns for _, given, out in stages[:-1])


def test_toxic_documents_go(spark, small, stages):
    _, given, out = stages[0]
    model = toxicity.train(given, spark.read.parquet(f"{small}/labels.parquet").select("doc_id", "toxic"))
    bad = {r.doc_id for r in toxicity.scored(given, model).where("score >= 0.7").collect()}
    assert rows(out) == Counter({k: n for k, n in rows(given).items() if k[0] not in bad})


def test_copies_go(stages):
    _, given, out = stages[1]
    best = {}
    for (doc_id, text, *_), _n in rows(given).items():
        key = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
        best[key] = max(best.get(key, -1), doc_id)
    assert sorted(k[0] for k in rows(out).elements()) == sorted(best.values())


def test_near_copies_go_and_others_stay(stages):
    _, given, out = stages[2]
    left, kept = rows(given), rows(out)
    assert not kept - left and len(kept) < len(left)

    def grams(text):
        w = (text or "").lower().split()
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    stay = [grams(k[1]) for k in kept]
    for gone in left - kept:
        g = grams(gone[1])
        assert max(len(g & s) / len(g | s) for s in stay) > 0.5


def test_mixing_draws_again_the_same(stages):
    _, given, out = stages[3]
    n = {r.doc_id: r.n_copies for r in mixing.replicate(given).select("doc_id", "n_copies").collect()}
    assert Counter(r.doc_id for r in out.collect()) == Counter(n)


def test_ids_are_the_library_s(stages):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(queries.tokenizer_path())
    _, given, out = stages[4]
    want = Counter((k[0], tuple(library.encode(k[1] or "", add_special_tokens=False).ids)) for k in rows(given).elements())
    assert Counter((r.doc_id, tuple(r.ids)) for r in out.collect()) == want


def test_empty_and_awkward_input(spark, small):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long, ids string")
    some = spark.createDataFrame(
        [(1, None, None, None, None, "x"), (1, None, None, None, None, "x"), (2, "", "en", "a", 0, "y"), (None, "t " * 9, "en", "a", 1, "z")],
        docs.schema,
    )
    for given in (docs, some):
        for _, stage in corpus_pipeline.STAGES:
            given = written(stage(spark, given, small), "test-awkward")
        assert "ids" in given.columns and given.count() <= 40
