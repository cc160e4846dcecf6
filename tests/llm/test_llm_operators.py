"""Every operator's query against a brute-force version on whole small tables and on awkward rows."""

import hashlib
import math
import re
import string
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from pairsieve.llm import bpe, components, exact_dedup, html_extract, jaccard, lm, mixing, quality, queries, records, shards, simhash, texts, toxicity

BLANKS = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
AWKWARD = [
    (1, "Hello hello World", "en", "a"),
    (2, None, "en", "a"),
    (3, "", "en", None),
    (4, "hello HELLO world", "en", "a"),
    (4, "hello HELLO world", "en", "a"),
    (5, "ÄÖ äö Straße x y \U0001f600 don't  \t\n", "de", "b"),
    (6, "one two three four five " * 4000, "en", "b"),
    (6, "idiot <|endoftext|> x<|endoftext|>", "en", None),
    (7, "  \n\n \t", "en", "b"),
    (None, "a row without an id", "en", "b"),
    (None, None, None, None),
]
SCHEMA = "doc_id long, text string, lang string, source string"


@pytest.fixture(scope="module")
def awkward(spark):
    return spark.createDataFrame(AWKWARD, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def documents(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


@pytest.fixture(scope="module")
def rows(documents):
    return [(r.doc_id, r.text, r.lang, r.source) for r in documents.collect()]


def lower(text):
    return (text or "").translate(LOWER)


# 1 sharding


def test_shards_are_even_and_gapless(spark, small, rows):
    got = queries.op1_virtual_slots(spark, small).collect()
    size = {r[0]: len((r[1] or "").encode()) + 1 for r in rows}
    crc = {r[0]: zlib.crc32((r[1] or "").encode()) for r in rows}
    assert {r.doc_id: (r.size, r.text_crc32) for r in got} == {k: (size[k], crc[k]) for k in size}
    load, places = Counter(), defaultdict(list)
    for r in got:
        load[r.shard] += r.size
        places[r.shard].append(r.slot)
        assert r.law == "bytes" and r.grown_shard is None
    assert all(sorted(p) == list(range(len(p))) for p in places.values())
    assert max(load.values()) - min(load[s] for s in range(16)) <= max(size.values())


def test_shards_of_awkward_rows(awkward, empty):
    got = shards.assign(awkward, 3).collect()
    assert len(got) == len(AWKWARD)
    assert sorted((r.shard, r.place) for r in got) == sorted({(r.shard, r.place) for r in got})
    assert shards.assign(empty, 3).count() == 0


def test_rebalancing_moves_little():
    weights = {s: 100 + s % 7 for s in range(512)}
    first = shards.rebalanced(shards.even_map(4, 512), weights, 4)
    grown = shards.rebalanced(first, weights, 5)
    load = Counter()
    for slot, shard in enumerate(grown):
        load[shard] += weights[slot]
    assert max(load.values()) - min(load.values()) <= 110
    assert all(new == old or new == 4 for new, old in zip(grown, first))
    shrunk = shards.rebalanced(grown, weights, 4)
    assert set(shrunk) == set(range(4))


def test_map_versions(spark):
    maps = shards.SlotMap(spark)
    maps.save(1, shards.even_map(2, 16))
    assert maps.rebalance(1, {0: 10, 1: 1}, 2) == 2
    assert maps.owners(1) == shards.even_map(2, 16) and len(maps.owners(2)) == 16


# 2 toxicity


def test_toxicity_finds_held_out_toxic_documents(spark, medium):
    medium = medium.replace("sf0.01", "sf0.1")  # enough labels to learn from
    got = {r.doc_id: r for r in queries.op2_toxicity(spark, medium).collect()}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{medium}/labels.parquet").collect()}
    text = {r.doc_id: r.text for r in spark.read.parquet(f"{medium}/documents.parquet").collect()}
    insults = {"idiot", "clown", "worthless", "scum", "moron", "pathetic", "loser", "trash", "stupid", "disgusting"}
    assert all(r.held_out == (zlib.crc32(str(k).encode()) % 3 == 1) and 0 <= r.score <= 1 for k, r in got.items())
    assert all(r.predicted == int(r.score >= 0.7) for r in got.values())
    plain = [k for k in got if got[k].held_out and labels.get(k) == 1 and insults & set(re.findall(r"\w+", text[k].lower()))]
    clean = [k for k in got if got[k].held_out and labels.get(k) == 0]
    assert sum(got[k].predicted for k in plain) >= 0.8 * len(plain)
    assert sum(got[k].predicted for k in clean) <= 0.02 * len(clean)


def test_toxicity_equals_a_plain_loop(spark, small, documents, rows):
    """The scores of every document against FTRL-proximal written as loops over dictionaries."""
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{small}/labels.parquet").collect()}
    mask64, top = (1 << 64) - 1, 1 << toxicity.BITS

    hashed = {r.doc_id: [h & mask64 for h in r.h] for r in documents.select("doc_id", toxicity.word_hashes(queries.F.col("text")).alias("h")).collect()}
    words = [w for w in re.split(r"[\W_]+", rows[0][1].lower()) if w]
    assert hashed[rows[0][0]] == [xxhash.xxh64_intdigest(w.encode(), seed=42) for w in words]

    def places(h):
        found = {(x ^ (x >> 29)) & (top - 1) for x in h}
        for gap, factor in ((1, toxicity._PAIR), (2, toxicity._SKIP)):
            for x, y in zip(h, h[gap:]):
                m = ((x * factor) & mask64) ^ (y >> 7) ^ y
                m = ((m ^ (m >> 31)) * toxicity._PAIR) & mask64
                found.add((m ^ (m >> 33)) & (top - 1))
        return found

    sample = [(i, labels[i], places(hashed[i])) for i in hashed if i in labels and zlib.crc32(str(i).encode()) % 3 != 1]
    sample.sort(key=lambda r: (r[0] * 2654435761 % (1 << 32), r[0]))
    with_it = Counter(x for _, _, at in sample for x in at)
    l1, z, n = toxicity.L1_UNIT * math.sqrt(len(sample)), defaultdict(float), defaultdict(float)

    def weight(x):
        own = 0.0 if x == top else l1
        if abs(z[x]) <= own:
            return 0.0
        return -(z[x] - math.copysign(own, z[x])) / ((toxicity.BETA + math.sqrt(n[x])) / toxicity.ALPHA + toxicity.L2)

    for _ in range(toxicity.EPOCHS):
        for _, label, at in sample:
            live = [x for x in at if with_it[x] >= toxicity.LEAST_DOCS] + [top]
            w = {x: weight(x) for x in live}
            g = 1 / (1 + math.exp(-max(-35.0, min(35.0, sum(w.values()))))) - label
            for x in live:
                grown = math.sqrt(n[x] + g * g)
                z[x] += g - (grown - math.sqrt(n[x])) / toxicity.ALPHA * w[x]
                n[x] += g * g
    got = {r.doc_id: r.score for r in queries.op2_toxicity(spark, small).collect()}
    for i, h in hashed.items():
        total = sum(weight(x) for x in places(h) if with_it[x] >= toxicity.LEAST_DOCS) + weight(top)
        assert abs(got[i] - 1 / (1 + math.exp(-max(-35.0, min(35.0, total))))) < 1e-6


def test_toxicity_sample_is_bounded_by_features(spark, small, documents, monkeypatch):
    labels = spark.read.parquet(f"{small}/labels.parquet").select("doc_id", "toxic")
    whole = toxicity.train(documents, labels)
    monkeypatch.setattr(toxicity, "TRAIN_FEATURES", 20_000)
    part = toxicity.train(documents, labels)
    assert 0 < len(part[0]) < len(whole[0])


def test_toxicity_of_awkward_rows(spark, awkward, empty):
    labels = spark.createDataFrame([(1, 0), (6, 1), (None, 1), (4, None)], "doc_id long, toxic int")
    got = toxicity.scored(awkward, toxicity.train(awkward, labels)).collect()
    assert len(got) == len(AWKWARD) and all(0 <= r.score <= 1 for r in got)
    none = spark.createDataFrame([], "doc_id long, toxic int")
    model = toxicity.train(empty, none)
    assert toxicity.scored(empty, model).count() == 0
    assert all(r.score < 0.01 for r in toxicity.scored(awkward, model).collect())
    assert toxicity.drop_toxic(awkward, none).columns == awkward.columns


# 3 exact dedup


def brute_dedup(rows):
    groups = defaultdict(list)
    for doc_id, text, *_ in rows:
        groups[lower(text)].append(doc_id)
    return groups


def same_verdicts(got, rows):
    groups = brute_dedup(rows)
    want = Counter()
    for text, ids in groups.items():
        known = [i for i in ids if i is not None]
        keep = max(known) if known else None
        first = True
        for i in ids:
            kept = i == keep and first
            first &= not kept
            want[(i, keep, len(ids), kept, hashlib.sha256(text.encode()).hexdigest())] += 1
    assert Counter((r.doc_id, r.keep_id, r.group_size, r.kept, r.text_sha256) for r in got) == want


def test_dedup(spark, small, rows, awkward, empty):
    same_verdicts(queries.op3_grace_dedup(spark, small).collect(), rows)
    same_verdicts(exact_dedup.verdicts(awkward).collect(), AWKWARD)
    assert exact_dedup.verdicts(empty).count() == 0


def test_dedup_spills(spark, documents, rows):
    same_verdicts(exact_dedup.verdicts(documents, limit=20_000).collect(), rows)


def test_grace_splits_and_compares_whole_texts():
    entries = [[7, b"a%d" % (k % 50), (True, k), 1, k] for k in range(500)]  # one hash for all
    got = {e[1]: (e[2], e[3], e[4]) for e in exact_dedup.grace(iter(entries), 2000)}
    assert got == {b"a%d" % k: ((True, 450 + k), 10, 450 + k) for k in range(50)}


def test_drop_copies(awkward, documents, rows):
    kept = exact_dedup.drop_copies(awkward).collect()
    assert len(kept) == len(brute_dedup(AWKWARD)) and {r.doc_id for r in kept} == {3, 4, 5, 6, 7, None}
    best = {lower(r.text): r.doc_id for r in exact_dedup.drop_copies(documents).collect()}
    assert best == {t: max(ids) for t, ids in brute_dedup(rows).items()}


# 4 mixing


def test_mixing_reaches_targets(spark, medium):
    docs = spark.read.parquet(f"{medium}/documents.parquet")
    got = mixing.replicate(docs, {"src0": 3.0, "src1": 1.0}, epochs=2.0)
    assert got.columns[: len(docs.columns)] == docs.columns
    n = Counter(r.source for r in got.collect())
    assert set(n) == {"src0", "src1"}
    assert abs(n["src0"] / (n["src0"] + n["src1"]) - 0.75) < 0.03 and abs(sum(n.values()) - 2000) < 200


def test_mixing_is_poisson_and_repeatable(awkward, empty):
    a = mixing.replicate(awkward, epochs=30.0).select("doc_id", "copy", "n_copies", "rate").collect()
    b = mixing.replicate(awkward.repartition(5), epochs=30.0).select("doc_id", "copy", "n_copies", "rate").collect()
    assert Counter(map(tuple, a)) == Counter(map(tuple, b))
    for r in a:
        assert 1 <= r.copy <= r.n_copies and abs(r.n_copies - r.rate) < 6 * math.sqrt(r.rate) + 6
    assert mixing.replicate(empty).count() == 0


def test_repeated_rows_are_dealt_apart(spark):
    given = spark.createDataFrame([(7, "one text", "en", "a")] * 2000, SCHEMA).union(spark.createDataFrame([(8, "x", "en", "b")], SCHEMA))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        sizes = [r["count"] for r in mixing.mix(given, epochs=3.0).groupBy(queries.F.spark_partition_id()).count().collect()]
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert sum(sizes) > 1000 and max(sizes) < 0.5 * sum(sizes)


CLASHING = ["score", "rate", "copy", "n_copies", "__h", "__code", "code", "rows", "__rows", "__u", "__words", "row", "own", "h", "id", "key", "place", "u", "deal"]


def test_columns_of_any_name_come_back(spark, small):
    """Extra columns named like the operators' own: values come back unchanged, and so does their order."""
    given = [(k, f"text number {k} " * 8, "en", f"s{k % 2}", *[f"{c}-{k}" for c in CLASHING]) for k in range(40)]
    docs = spark.createDataFrame(given, ["doc_id", "text", "lang", "source", *CLASHING])
    labels = spark.createDataFrame([(k, k % 2) for k in range(40)], "doc_id long, toxic int")
    for out in (
        toxicity.drop_toxic(docs, labels, at=1.1), exact_dedup.drop_copies(docs), simhash.drop_near_copies(docs, find=simhash.similar_texts),
        simhash.drop_near_copies(docs), mixing.mix(docs, epochs=4.0), bpe.encode(docs, queries.tokenizer_path()).drop("ids"),
    ):
        assert out.columns == docs.columns
        found = {tuple(r) for r in out.collect()}
        assert found and found <= set(given)
    assert exact_dedup.drop_copies(docs).count() == toxicity.drop_toxic(docs, labels, at=1.1).count() == 40


def test_rows_that_differ_in_case_alone_are_one(spark):
    docs = spark.createDataFrame([(4, "Some words of a text", "en", "a"), (4, "some Words of a text", "en", "a"), (5, "quite another matter here", "en", "a")], SCHEMA)
    for find in (simhash.near_copies, simhash.similar_texts):
        kept = simhash.drop_near_copies(docs, find=find).collect()
        assert Counter(r.doc_id for r in kept) == {4: 1, 5: 1}


def test_poisson_distribution_function(spark):
    row = spark.range(1).select(mixing.poisson_cdf(queries.F.lit(800.0)).alias("c"), mixing.poisson_cdf(queries.F.lit(0.5)).alias("d")).first()
    assert abs(row.c[800] - 0.5094) < 1e-3 and abs(row.c[-1] - 1) < 1e-9
    assert abs(row.d[1] - math.exp(-0.5) * 1.5) < 1e-12


# 5 quality


def brute_figures(text):
    text = text or ""
    words = BLANKS.findall(text)
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    covered = {i + k for i in range(len(words) - 2) for k in range(3) if windows[tuple(words[i : i + 3])] > 1}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if BLANKS.search(line):
            dup += line in seen
            seen.add(line)
    symbols = sum(c in "#*$%&|<>" for c in text)
    failed = len(words) < 50 or 100 * len(covered) > 50 * len(words)
    return len(words), sum(map(len, words)), symbols, dup, len(covered), failed


def test_quality_figures(spark, small, rows, awkward, empty):
    for got, given in ((queries.op5_host_rules(spark, small).collect(), rows), (quality.verdicts(awkward).collect(), AWKWARD)):
        want = Counter((r[0], *brute_figures(r[1])) for r in given)
        assert want == Counter(
            (r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got
        )
        assert not any(r.kept and r.base_failed for r in got)
    assert quality.verdicts(empty).count() == 0


def host_rows(spark, data):
    return spark.createDataFrame(
        [(h, 10 if bad else 200, 0, 800, 0, 9, 0) for h, bad in data],
        "host string, n_words long, n_repeat_words long, word_chars long, n_symbols long, n_lines long, n_dup_lines long",
    )


def test_host_rates_shrink(spark):
    data = [(f"h{k}", i < (9 if k == 0 else 1)) for k in range(20) for i in range(10)] + [("tiny", True)]
    rates = quality.host_rates(host_rows(spark, data))
    got = {r.host: r for r in rates.where("rule = 'short'").collect()}
    assert got["h0"].shrunk > got["h0"].most and got["h1"].shrunk < got["h1"].most
    assert got["tiny"].shrunk < 1 and got["h0"].shrunk < 0.9 and got["h1"].shrunk > 0.1
    gone = {r.host for r in quality.host_verdicts(rates).where("rejected").collect()}
    assert "h0" in gone and not gone & {f"h{k}" for k in range(1, 20)}


def test_bad_hosts_take_their_documents_along(spark):
    """Three of 24 hosts break one rule each in most documents; their clean documents go by the host's verdict."""
    good = " ".join(f"word{k}" for k in range(120))
    bad = {"spam": "buy # now $ " + "% & * " * 30 + good, "lines": "a line that is here again\n" * 9 + good.replace("word7", "\n"), "short": "only a few words"}
    docs = []
    for k in range(24):
        host, kind = f"host{k}", dict(enumerate(bad)).get(k)
        for i in range(400 if k == 23 else 20):
            text = bad[kind] if kind and i < 15 else "few" if i == 0 else good
            docs.append((len(docs), f"{text} {i}", "en", host))
    got = quality.verdicts(spark.createDataFrame(docs, SCHEMA)).collect()
    host_of = {d[0]: d[3] for d in docs}
    by_host = Counter(host_of[r.doc_id] for r in got if not r.base_failed and not r.kept)
    assert by_host == {"host0": 20, "host1": 20, "host2": 5}
    assert all(r.kept != r.base_failed for r in got if host_of[r.doc_id] not in by_host)


# 6 language model


def brute_base(rows):
    def tokens(text):
        return [*BLANKS.findall(lower(text)), None]

    train = [r for r in rows if r[0] is None or zlib.crc32(str(r[0]).encode()) % 5 != 1]
    count = Counter(t for r in train for t in tokens(r[1]))
    n, v = sum(count.values()), len(count)
    out = []
    for doc_id, text, *_ in rows:
        t = tokens(text)
        held = doc_id is not None and zlib.crc32(str(doc_id).encode()) % 5 == 1
        base = sum(math.log10((count[x] + 0.5) / (n + 0.5 * (v + 1))) for x in t)
        out.append((doc_id, held, len(t), sum(count[x] > 0 for x in t), n, round(base, 6)))
    return Counter(out)


@pytest.mark.parametrize("limit", [lm.TABLE_BYTES, 30_000])
def test_language_model(documents, rows, limit):
    got = lm.scores(documents).collect()
    assert brute_base(rows) == Counter(
        (r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got
    )
    held = [r for r in got if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


@pytest.mark.parametrize("shard_pairs", [lm.SHARD_PAIRS, 5000])
def test_language_model_scores_by_plain_loops(documents, rows, monkeypatch, shard_pairs):
    """Every score from the trained vectors alone, word by word; many shards give a model too."""
    held = {}
    plain = lm.train
    monkeypatch.setattr(lm, "SHARD_PAIRS", shard_pairs)
    monkeypatch.setattr(lm, "GROUP", 3)
    monkeypatch.setattr(lm, "STEPS", 20)
    monkeypatch.setattr(lm, "train", lambda *a: held.setdefault("model", plain(*a)))
    got = Counter((r.doc_id, round(r.score, 3)) for r in lm.scores(documents).collect())
    train = [r for r in rows if zlib.crc32(str(r[0]).encode()) % 5 != 1]
    count = Counter(w for r in train for w in BLANKS.findall(lower(r[1])))
    top = {w: k for k, (w, _) in enumerate(sorted(count.items(), key=lambda x: (-x[1], x[0]))[: lm.VOCAB])}
    mass, kinds = Counter(), Counter()
    for w, n in count.items():
        if w not in top:
            mass[lm.rare_class(w)] += n
            kinds[lm.rare_class(w)] += 1
    m = held["model"]
    logs = {}

    def after(c):
        if c not in logs:
            s = (m.q[c] @ m.r.T + m.b).astype(float)
            logs[c] = (s - s.max() - math.log(np.exp(s - s.max()).sum())) / math.log(10)
        return logs[c]

    want = Counter()
    for doc_id, text, *_ in rows:
        total, before = 0.0, lm.START
        for w in [*BLANKS.findall(lower(text)), None]:
            c = lm.END if w is None else top.get(w, lm.rare_class(w))
            total += after(before)[c]
            if w is not None and w not in top:
                total += math.log10((count[w] + 0.5) / (mass[c] + 0.5 * (kinds[c] + 1)))
            before = c
        want[(doc_id, round(total, 3))] += 1
    near = {d: s for d, s in got}
    assert len(got) == len(want) and all(abs(near[d] - s) < 0.02 + 1e-5 * abs(s) for d, s in want)


def test_language_model_of_awkward_rows(awkward, empty):
    got = lm.scores(awkward).collect()
    assert brute_base(AWKWARD) == Counter(
        (r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got
    )
    assert all(math.isfinite(r.score) and r.score < 0 for r in got)
    assert lm.scores(empty).count() == 0


def test_workers_split_texts_as_spark_does(spark):
    """Words of rows in stretches of any size equal the column expression's; op6 runs no split or explode in Spark."""
    odd = ["", None, " ", "A  b", "\x0bÄ\x0c\r\nÉZ\t", "x\x1cy\x1d\x85z\xa0w\u2003v", "K\u212a \x00 \U0001f600q", "\x1f", *(f"w{k} " * k for k in range(40))]
    frame = spark.createDataFrame(list(enumerate(odd)), "doc_id long, text string").coalesce(1)
    want = [r.words for r in frame.orderBy("doc_id").select(texts.words_of(texts.lower_ascii(F.col("text"))).alias("words")).collect()]
    batches = pa.table({"doc_id": range(len(odd)), "text": pa.array(odd, pa.string())}).to_batches(max_chunksize=7)
    for size in (1, 100, 1 << 20):
        got, seen = [], 0
        for batch in texts.stretches(batches, "text", size):
            words, bounds = texts.split_words(batch.column("text"))
            got += [words.slice(x, y - x).to_pylist() for x, y in zip(bounds, bounds[1:])]
            seen += 1
        assert got == want and (seen == len(odd) if size == 1 else seen < len(odd))
    assert "split" not in lm.text_rows(frame, "text", 5, 1)._jdf.queryExecution().optimizedPlan().toString()


def test_language_model_of_bytes_that_are_no_text(spark):
    rows = [(k, b"a \xff\xfe b" if k % 2 else "a \ufffd\ufffd b".encode()) for k in range(20)]
    frame = spark.createDataFrame(rows, "doc_id long, raw binary").select("doc_id", F.col("raw").cast("string").alias("text"))
    got = lm.scores(frame).collect()
    assert {(r.n_tokens, r.n_known) for r in got} == {(4, 4)} and len({round(r.base_score, 9) for r in got}) == 1


def test_class_probabilities_add_up():
    unigram = np.full(lm.CLASSES, 1 / lm.CLASSES)
    model = lm.LogBilinear.start(unigram)
    context, target = np.arange(500) % 7, np.arange(500) % 5
    model.train(context, target, np.ones(500), unigram, 60, 1)
    p = 10.0 ** model.log_probs().astype(np.float64)
    assert np.allclose(p.sum(axis=1), 1, atol=1e-3)
    assert p[:7, :5].mean() > 20 / lm.CLASSES


# 7 html


def test_extraction_keeps_the_article_alone():
    page = (
        "<!DOCTYPE html><html><head><title>T</title><script>var a='</p>';</script></head><body><nav><ul><li><a href=x>Home</a>"
        "</li></ul></nav><div class='ad'>Buy now</div><article><h1>Head&amp;line</h1><p>First <b>bold</b>\n  text &eacute;.<br>"
        "<p>Second.</p><aside>See also</aside><div class='comments'><p>I agree</p></div></article><footer>&copy; me</footer>"
    )
    assert html_extract.main_text(page) == "Head&line First bold text é. Second."


def test_extraction_without_article():
    long = "This is a sentence of the story that goes on for a while. " * 8
    page = f"<body><div><a href=a>One</a><a href=b>Two</a></div><div>{long}</div><p>Short.</p><div>{long}</div><footer>x</footer></body>"
    text = html_extract.main_text(page)
    assert text.count("story") == 16 and "Short." in text and "One" not in text


def test_extraction_on_pages(spark, small):
    got = queries.op7_text_ratio(spark, small).collect()
    html = {r.page_id: r.html for r in spark.read.parquet(f"{small}/pages.parquet").collect()}
    assert len(got) == len(html)
    import html as entities

    for r in got:
        inner = re.search(r"<article>(.*?)(</article>|$)", html[r.page_id], re.S)[1]
        inner = re.sub(r"</?(?:h1|p|br)[^>]*>", " ", inner)
        assert r.text == " ".join(entities.unescape(re.sub(r"<[^>]+>", "", inner)).split()) and r.n_chars == len(r.text)


UNMARKED = {
    "as they are": lambda h: h,
    "no article": lambda h: h.replace("<article", "<div").replace("</article", "</div"),
    "flat": lambda h: re.sub("</?article>", "", h),
    "no marks at all": lambda h: re.sub("<(/?)(?:article|nav|footer)", r"<\1div", h).replace(' class="ad"', ""),
}


@pytest.mark.parametrize("how, least", [("as they are", 1.0), ("no article", 1.0), ("flat", 1.0), ("no marks at all", 0.95)])
def test_ratio_finds_the_article_without_its_marks(spark, medium, how, least):
    """Mean F1 of the words against the article, over all pages."""
    found = []
    for (page,) in spark.read.parquet(f"{medium}/pages.parquet").select("html").collect():
        want, got = (Counter(html_extract.main_text(x).split()) for x in (page, UNMARKED[how](page)))
        found.append(2 * sum((want & got).values()) / max(1, sum(want.values()) + sum(got.values())))
    assert np.mean(found) >= least


def test_ratio_decides_against_a_marked_region_of_links():
    long = "This is a sentence of the story that goes on for a while. " * 8
    links = "".join(f"<li><a href={k}>Link number {k}</a>" for k in range(30))
    page = f"<body><article><ul>{links}</ul><p>By us.</p></article><div><p>{long}</p><p>Yes.</p><p>{long}</p></div></body>"
    assert html_extract.main_text(page) == " ".join(f"{long}Yes. {long}".split())


def test_extraction_of_a_very_long_page():
    page = "<body><article>" + "<p>Some words of a paragraph.</p>" * 200_000 + "</article></body>"
    assert html_extract.main_text(page).count("paragraph") == 200_000


def test_extraction_of_awkward_rows(spark):
    pages = spark.createDataFrame(
        [(1, "u", None, 5), (2, None, "", 5), (2, None, "", 5), (3, "v", "<<p>&#x41; < b", 6), (None, "w", "<p" * 5000, 6)],
        "page_id long, url string, html string, text int",
    )
    got = html_extract.extract(pages).collect()
    assert len(got) == 5 and all(r.n_chars == len(r.text) for r in got)
    assert html_extract.extract(pages.limit(0)).count() == 0


# 8 simhash


def brute_print(text):
    words = BLANKS.findall(lower(text))
    grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hashes = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(ids, prints):
    parent = list(range(len(prints)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 2:
                parent[find(i)] = find(j)
    least = {}
    for i, doc_id in enumerate(ids):
        r = find(i)
        if doc_id is not None:
            least[r] = min(least.get(r, doc_id), doc_id)
    return [least.get(find(i)) for i in range(len(prints))]


@pytest.mark.parametrize("which", ["given", "awkward"])
def test_simhash(spark, small, rows, awkward, which):
    given = rows if which == "given" else AWKWARD
    if which == "given":
        got = [(r.doc_id, r.fingerprint, r.component_id) for r in queries.op8_simhash(spark, small).collect()]
    else:
        got = [
            (r.doc_id, f"{r.fp & 0xFFFFFFFFFFFFFFFF:016x}", r.component_id) for r in simhash.near_copies(awkward).collect()
        ]
    prints = [brute_print(r[1]) for r in given]
    want = zip((r[0] for r in given), (f"{p:016x}" for p in prints), brute_components([r[0] for r in given], prints))
    assert Counter(got) == Counter(want)


def close_prints(seed, n):
    random = np.random.default_rng(seed)
    base = random.integers(0, 1 << 63, max(2, n // 10), dtype=np.uint64)
    out = []
    for _ in range(n):
        x = int(base[random.integers(len(base))])
        for b in random.integers(0, 64, random.integers(0, 4)):
            x ^= 1 << int(b)
        out.append(x)
    return sorted(set(out))


@pytest.mark.parametrize("split", [8, 4096])
def test_large_groups_lose_no_link(monkeypatch, split):
    monkeypatch.setattr(simhash, "SPLIT_OVER", split)
    for radius in (1, 2, 3):
        values = close_prints(radius, 400)
        parent = list(range(len(values)))

        def find(i):
            while parent[i] != i:
                i = parent[i]
            return i

        for i, j in simhash.links_of_large(np.array(values, np.uint64), list(range(64)), radius):
            assert (values[i] ^ values[j]).bit_count() <= radius
            parent[find(i)] = find(j)
        assert all(
            find(i) == find(j)
            for i in range(len(values))
            for j in range(i)
            if (values[i] ^ values[j]).bit_count() <= radius
        )


def test_simhash_links_through_tables(spark):
    values = close_prints(9, 600)
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    rows = spark.createDataFrame([(v, v) for v in signed], "node long, fp0 long")
    roots = components.components(simhash.candidate_links(rows, [(0, m) for m in simhash.band_masks(2)], 2))
    root = {r.node: r.root for r in roots.collect()}
    want = brute_components(signed, values)
    assert [root.get(v, v) for v in signed] == want


def similarity(a, b, k=5):
    x, y = ({tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} for w in (BLANKS.findall(lower(t)) for t in (a, b)))
    return len(x & y) / len(x | y)


def test_similar_texts_are_found_and_others_left(spark):
    random = np.random.default_rng(3)
    words = [f"w{k}" for k in range(3000)]
    data, group = [], {}
    for g in range(150):
        base = [words[i] for i in random.integers(0, 3000, 120)]
        for c in range(3 if g % 2 else 1):
            own = list(base)
            for at in random.integers(0, 120, 2 if c else 0):
                own[at] = words[random.integers(0, 3000)]
            group[len(data)] = g
            data.append((len(data), " ".join(own)))
    got = {r.doc_id: r.component_id for r in simhash.similar_texts(spark.createDataFrame(data, "doc_id long, text string")).collect()}
    least = {}
    for k, g in group.items():
        least.setdefault(g, k)
    copies = [k for k in got if least[group[k]] != k and similarity(data[k][1], data[least[group[k]]][1]) >= 0.8]
    assert sum(got[k] == least[group[k]] for k in copies) >= 0.95 * len(copies) > 50
    assert all(group[got[k]] == group[k] for k in got)


def test_similar_texts_are_exact_on_both_sides_of_the_index(spark):
    random = np.random.default_rng(5)
    data = []
    for g in range(300):
        # One word changed of 50 leaves 41 of 51 shingles (0.804), of 48 it leaves 39 of 49 (0.796).
        base = [f"w{i}" for i in random.integers(0, 3000, (50, 48, 24)[g % 3])]
        own = list(base)
        own[len(base) // 2] = "other"
        data += [(2 * g, " ".join(base)), (2 * g + 1, " ".join(own))]
    # A hub whose copies reach it but not one another, and a passage that many different texts share.
    hub = [f"h{i}" for i in range(60)]
    data.append((1000, " ".join(hub)))
    data += [(1001 + k, " ".join([*hub[: 6 + k], "x", *hub[7 + k :]])) for k in range(40)]
    passage = " ".join(f"p{i}" for i in range(30))
    data += [(1100 + k, passage + " " + " ".join(f"w{i}" for i in random.integers(0, 3000, 20))) for k in range(80)]
    got = {r.doc_id: r.component_id for r in simhash.similar_texts(spark.createDataFrame(data, "doc_id long, text string")).collect()}
    for g in range(300):
        assert similarity(data[2 * g][1], data[2 * g + 1][1]) >= 0.8 if g % 3 == 0 else similarity(data[2 * g][1], data[2 * g + 1][1]) < 0.8
        assert got[2 * g] == 2 * g and (got[2 * g + 1] == 2 * g) == (g % 3 == 0)
    assert all(got[k] == 1000 for k in range(1000, 1041))
    assert all(got[1100 + k] == 1100 + k for k in range(80))


def test_large_group_of_wide_fingerprints():
    random = np.random.default_rng(8)
    base = random.integers(0, 1 << 63, (1, 4), dtype=np.uint64)
    near = np.repeat(base, 300, 0)
    for row in near:
        for b in random.integers(0, 256, 20):
            row[b // 64] ^= np.uint64(1 << int(b % 64))
    far = random.integers(0, 1 << 63, (50, 4), dtype=np.uint64)
    links = simhash.links_of_large(np.concatenate([near, far]), list(range(256)), 44)
    assert {i for p in links for i in p} == set(range(300)) and len(links) == 299


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(200)] + [(500, 501), (7, 7)], "a long, b long")
    got = {r.node: r.root for r in components.components(edges).collect()}
    assert got == {k: 0 for k in range(201)} | {500: 500, 501: 500}


def test_drop_near_copies(awkward, empty):
    kept = simhash.drop_near_copies(awkward).collect()
    prints = [brute_print(r[1]) for r in AWKWARD]
    groups = brute_components(list(range(len(AWKWARD))), prints)
    assert len(kept) == len(set(groups))
    assert simhash.drop_near_copies(empty).count() == 0
    assert simhash.drop_near_copies(awkward, find=simhash.similar_texts).columns == awkward.columns
    assert simhash.drop_near_copies(empty, find=simhash.similar_texts).count() == 0


# 9 records and 10 BPE


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    found = Tokenizer.from_file(queries.tokenizer_path())
    found.no_truncation()
    found.no_padding()
    return found


def test_records(spark, small, rows, library):
    got = {r.doc_id: r for r in queries.op9_records(spark, small).collect()}
    start = 0
    for doc_id, text, *_ in sorted(rows):
        ids = [*library.encode(text or "", add_special_tokens=False).ids, 0]
        crc = zlib.crc32(np.array(ids, "<u4").tobytes())
        assert (got[doc_id].start, got[doc_id].n_tokens, got[doc_id].ids_crc32) == (start, len(ids), crc)
        start += len(ids)


def test_records_of_awkward_rows(awkward, empty, library):
    folder, index = records.write_records(awkward, queries.tokenizer_path())
    got = records.read_records(index.orderBy("length"), folder).collect()
    want = Counter(tuple([*library.encode(r[1] or "", add_special_tokens=False).ids, 0]) for r in AWKWARD)
    assert Counter(tuple(r.ids) for r in got) == want
    got.sort(key=lambda r: r.start)
    assert [r.doc_id for r in got] == sorted((r[0] for r in AWKWARD), key=lambda i: (i is not None, i or 0))
    folder, index = records.write_records(empty, queries.tokenizer_path())
    assert records.read_records(index, folder).count() == 0


def test_damage_is_seen():
    raw = bytearray(records.frame(b"some payload"))
    assert bytes(records.unframe(raw)) == b"some payload"
    for at in (0, 9, 14, len(raw) - 1):
        bad = bytearray(raw)
        bad[at] ^= 1
        with pytest.raises(ValueError):
            records.unframe(bad)
    with pytest.raises(ValueError):
        records.unframe(raw[:-5])


@pytest.mark.parametrize("block, buckets", [(bpe.BLOCK_WORDS, bpe.BUCKETS), (3000, 7), (1, 1)])
def test_bpe(documents, rows, awkward, library, monkeypatch, block, buckets):
    monkeypatch.setattr(bpe, "BLOCK_WORDS", block)
    monkeypatch.setattr(bpe, "BUCKETS", buckets)
    for docs, given in ((documents, rows), (awkward, AWKWARD)):
        want = Counter()
        for r in given:
            ids = library.encode(r[1] or "", add_special_tokens=False).ids
            text = library.decode(ids, skip_special_tokens=False)
            listed = hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
            want[(r[0], len(ids), listed, hashlib.sha256(text.encode()).hexdigest())] += 1
        got = bpe.round_trip_digest(docs, queries.tokenizer_path()).collect()
        assert Counter(map(tuple, got)) == want


def test_packed_numbers_come_back():
    values = np.array([0, 127, 128, 16383, 16384, 2097151, 2097152, (1 << 35) - 1, 5])
    got, bounds = bpe.unpack(bpe.pack(values, np.array([0, 0, 2, 8, 9, 9])))
    assert got.tolist() == values.tolist() and bounds.tolist() == [0, 0, 2, 8, 9, 9]
    assert bpe.unpack(bpe.pack(np.zeros(0, np.int64), np.zeros(1, np.int64)))[0].tolist() == []


def test_encode_keeps_columns_of_any_name(spark, library):
    names = ["doc_id", "text", "row", "dest", "block", "places", "words", "__words", "Ids"]
    given = [(1, "a b", "r", "d", "b", "p", "w", "x", "i"), (1, "a b", "r", "d", "b", "p", "w", "x", "i")]
    coded = bpe.encode(spark.createDataFrame(given, names), queries.tokenizer_path())
    want = tuple(given[0][:-1]) + (library.encode("a b", add_special_tokens=False).ids,)
    assert coded.columns == [*names[:-1], "ids"] and list(map(tuple, coded.collect())) == [want] * 2


def test_encode_then_decode(awkward, empty):
    path = queries.tokenizer_path()
    coded = bpe.encode(awkward, path)
    assert coded.columns == [*awkward.columns, "ids"]
    back = bpe.decode(coded, path).collect()
    assert Counter(r.decoded for r in back) == Counter(r[1] or "" for r in AWKWARD)
    assert bpe.decode(bpe.encode(empty, path), path).count() == 0


def test_sketches_never_differ_more_than_the_sets(spark):
    random = np.random.default_rng(8)
    values = random.integers(-(1 << 63), 1 << 63, 3000)
    sets = [np.unique(random.choice(values, n)) for n in (1, 40, 700, 2500, 2500, 40)]
    sets += [np.append(x[: max(1, len(x) - len(x) // 10)], random.integers(1 << 40, 1 << 60, len(x) // 12)) for x in sets]
    frame = spark.createDataFrame([(k, x.tolist()) for k, x in enumerate(sets)], "node long, h array<bigint>")
    got = {r.node: (r.n, r.s) for r in jaccard.sketches(frame).collect()}
    for i, x in enumerate(sets):
        assert got[i][0] == len(x)
        for j, y in enumerate(sets):
            apart = len(set(x.tolist()) ^ set(y.tolist()))
            bits = sum(((a ^ b) & (2**64 - 1)).bit_count() for a, b in zip(got[i][1], got[j][1]))
            assert bits <= apart and (i == j) <= (bits == 0)


def test_toxicity_learner_holds_features_about_once():
    """The learning task once held all features twice, which took an executor of the pipeline over its memory."""
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    from pairsieve.llm import toxicity

    rows, width, parts = 100, 4000, 20

    def batches():
        for k in range(parts):
            values = np.tile(np.arange(width, dtype=np.int32), rows)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, rows * width + 1, width, np.int32)), pa.array(values))
            ids = pa.array(np.arange(k * rows, (k + 1) * rows))
            yield pa.RecordBatch.from_arrays([ids, pa.array(np.zeros(rows, np.int32)), lists], ["id", "label", "at"])

    tracemalloc.start()
    try:
        out = list(toxicity.learned(batches()))
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert out[0].column("w").to_pylist() == [-35.0]
    assert peak < 1.25 * 4 * rows * width * parts + (32 << 20)
