import numpy as np
import pytest

from pairsieve.operators import neural_lm, neural_tm, nn
from pairsieve.plans import systems


def check_gradients(model, batch, names):
    params = {k: v.astype(np.float64) for k, v in model.params.items()}

    def value(p):
        total, _ = model.loss({k: nn.Tensor(v) for k, v in p.items()}, batch)
        return float(total.value)

    tensors = {k: nn.Tensor(v) for k, v in params.items()}
    model.loss(tensors, batch)[0].backward()
    random = np.random.default_rng(0)
    for name in names:
        for _ in range(3):
            at = tuple(random.integers(0, n) for n in params[name].shape)
            if tensors[name].grad[at] == 0:
                continue
            up, down = ({**params, name: params[name].copy()} for _ in range(2))
            up[name][at] += 1e-5
            down[name][at] -= 1e-5
            assert abs((value(up) - value(down)) / 2e-5 - tensors[name].grad[at]) < 1e-3 * max(1, abs(tensors[name].grad[at])), name


def test_recurrent_gradients():
    model = neural_lm.NeuralLM(["a", "b", "c"], emb=5, hidden=4, layers=2, dropout=0.0)
    batch = neural_lm.padded([[1, 4, 5, 2], [1, 6, 2]])
    check_gradients(model, batch, list(model.params))


def test_attention_gradients():
    model = neural_tm.NeuralTM(["a", "b"], ["x", "y", "z"], layers=1, width=8, ff=12, heads=2, dropout=0.0)
    batch = model.pack([(["a", "b"], ["x", "y", "z"]), (["b"], ["z"])])
    check_gradients(model, batch, list(model.params))


def test_recurrent_model_learns(spark):
    rows = spark.createDataFrame([(k, "a b c d" if k % 2 else "d c b a") for k in range(60)], "pair_id long, text string")
    model = neural_lm.NeuralLM(neural_lm.learn_vocab(rows, "text"), emb=8, hidden=16, layers=2)
    before = neural_lm.perplexity(rows, model).first().perplexity
    trained, history = neural_lm.fit(rows, model, rounds=3, local_steps=30, batch=20, lr=0.02)
    after = neural_lm.perplexity(rows, trained).first().perplexity
    assert after < 0.4 * before and history[-1] < history[0]
    lp = {r.pair_id: r.lp for r in neural_lm.score(rows, trained, "text").collect()}
    assert len(lp) == 60 and all(v < 0 for v in lp.values())
    assert trained.log_probs([["a", "b", "c", "d"]])[0] > trained.log_probs([["a", "a", "a", "a"]])[0]


def test_probabilities_add_up():
    model = neural_lm.NeuralLM(["a", "b"], emb=4, hidden=4, layers=1)
    p = {k: nn.Tensor(v) for k, v in model.params.items()}
    assert model.logits(p, np.array([[1, 4]])).softmax().value.sum(-1) == pytest.approx(1, abs=1e-5)


def test_attention_model_learns_a_word_map(spark):
    words = {"eins": "one", "zwei": "two", "drei": "three"}
    random = np.random.default_rng(4)
    data = []
    for k in range(120):
        src = [list(words)[i] for i in random.integers(0, 3, random.integers(1, 4))]
        data.append((k, " ".join(src), " ".join(words[w] for w in src)))
    rows = spark.createDataFrame(data, "pair_id long, src string, tgt string")
    model = neural_tm.NeuralTM(list(words), list(words.values()), layers=1, width=16, ff=32, heads=2, dropout=0.0)
    trained, _ = neural_tm.fit(rows, model, rounds=3, local_steps=120, batch=32, lr=0.01, shards=2, dev=rows)
    assert trained.log_probs([(["eins", "zwei"], ["one", "two"])])[0] > trained.log_probs([(["eins", "zwei"], ["two", "one"])])[0] + 1
    out = trained.translate([["drei", "eins"], ["zwei"]], beam=4)
    assert out[1] == ["two"] and len(out[0]) == 2
    both = neural_tm.score_both(rows.limit(3), trained, trained)
    assert {"lp_ntm_s2t", "lp_ntm_t2s"} <= set(both.columns) and both.count() == 3


def plain_translation(model, source, beam, longest):
    """Beam search of one source, every hypothesis decoded from its start at every step."""
    place, _ = model.places()
    p = {k: nn.Tensor(v) for k, v in model.params.items()}
    memory, mask = model.encode(p, np.array([[*neural_lm.numbers(source, place), neural_lm.STOP]]))
    live, done = [(0.0, [neural_lm.START])], []
    for _ in range(min(longest, 2 * len(source) + 10)):
        many = nn.Tensor(np.repeat(memory.value, len(live), 0))
        x = model.decode(p, many, np.repeat(mask, len(live), 0), np.array([h for _, h in live])).value[:, -1]
        logs = x - np.log(np.exp(x).sum(-1, keepdims=True))
        logs[:, [neural_lm.PAD, neural_lm.START]] = -1e9
        total = (logs + np.array([[v] for v, _ in live])).ravel()
        fresh = [(total[b], [*live[b // logs.shape[1]][1], int(b % logs.shape[1])]) for b in np.argsort(-total, kind="stable")[:beam]]
        done += [x for x in fresh if x[1][-1] == neural_lm.STOP]
        live = [x for x in fresh if x[1][-1] != neural_lm.STOP]
        if not live or len(done) >= beam:
            break
    words = ["", "", "", "<unk>", *model.tgt_vocab]
    return [words[k] for k in max(done or live, key=lambda x: x[0] / len(x[1]))[1][1:] if k != neural_lm.STOP]


def test_sources_side_by_side_translate_as_alone(monkeypatch):
    """Sources of one batch end at different steps; none is decoded from its start again at each step."""
    vocab = [f"w{k}" for k in range(30)]
    model = neural_tm.NeuralTM(vocab, vocab, layers=2, width=16, ff=24, heads=2, seed=5)
    random = np.random.default_rng(6)
    sources = [[vocab[k] for k in random.integers(0, 30, n)] for n in (0, 1, 2, 3, 5, 8, 9, 12, 12, 20)] + [["unknown", "w1"]]
    model.params["out_b"][neural_lm.STOP] = 1.0
    expected = [plain_translation(model, s, 5, 25) for s in sources]
    assert len({len(x) for x in expected}) > 3

    def again(*_):
        raise AssertionError("decoded from the start")

    monkeypatch.setattr(model, "decode", again)
    monkeypatch.setattr(neural_tm, "SIDE_BY_SIDE", 4)
    assert model.translate(sources, 5, 25) == expected


def test_largest_values_as_a_stable_sort_finds_them():
    random = np.random.default_rng(7)
    for size in (1, 5, 12, 31, 400, 401, 5000):
        for kinds in (3, 50, 10**6):  # many ties, few, hardly any
            total = random.integers(0, kinds, size).astype(float)
            assert neural_tm.largest(total, 12).tolist() == np.argsort(-total, kind="stable")[:12].tolist()


def test_scoring_of_few_bytes_takes_all_cores(spark):
    """A small table in one partition is scored by several tasks, in one pass over both sides."""
    rows = spark.range(64).selectExpr("id AS pair_id", "concat('a b ', id % 3) AS src", "concat('b ', id % 2) AS tgt").coalesce(1)
    vocab = ["a", "b", "0", "1", "2"]
    lm, tm = neural_lm.NeuralLM(vocab, emb=4, hidden=4, layers=1), neural_tm.NeuralTM(vocab, vocab, layers=1, width=8, ff=8, heads=2)
    for found, names, alone in (
        (neural_lm.score_pairs(rows, lm, lm), ("lp_nlm_src", "lp_nlm_tgt"), lambda a, b: (lm.log_probs([a])[0], lm.log_probs([b])[0])),
        (neural_tm.score_both(rows, tm, tm), ("lp_ntm_s2t", "lp_ntm_t2s"), lambda a, b: (tm.log_probs([(a, b)])[0], tm.log_probs([(b, a)])[0])),
    ):
        assert found.rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism
        assert found.columns == ["pair_id", "src", "tgt", *names]
        for r in found.orderBy("pair_id").collect()[:6]:
            assert [r[n] for n in names] == pytest.approx(alone(r.src.split(), r.tgt.split()), rel=1e-4)


def test_inner_tensors_go_while_gradients_are_passed_on():
    """Only the leaves keep gradients; of a long chain a few tensors live at a time."""
    import tracemalloc

    leaf = nn.Tensor(np.ones((250, 1000)))  # 2 MB
    tracemalloc.start()
    top = leaf
    for _ in range(20):
        top = top * 1.01
    inner = top.parents[0]
    tracemalloc.reset_peak()
    before = tracemalloc.get_traced_memory()[0]
    top.backward()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert leaf.grad == pytest.approx(np.full((250, 1000), 1.01**20)) and inner.grad is None
    assert peak - before < 20e6  # with all inner gradients over 40 MB


def test_training_reads_every_row(spark, tmp_path, monkeypatch):
    """A round packs each row of the corpus, also of one that is larger than the steps of all shards."""
    seen = str(tmp_path / "seen")
    rows = spark.range(1003).selectExpr("array(cast(id as string)) AS t")

    def pack(picked):
        with open(seen, "a") as out:
            out.write("".join(f"{r[0][0]}\n" for r in picked))
        return len(picked)

    def loss(p, batch, random=None):
        return p["w"] * np.float32(batch), batch

    for most in (1, 3):
        open(seen, "w").close()
        monkeypatch.setattr(nn, "MOST_AVERAGES", most)
        _, history = nn.fit(rows, {"w": np.ones((), np.float32)}, loss, pack, rounds=2, local_steps=4, batch=10)
        found = open(seen).read().split()
        assert len(history) == 2 and sorted(found, key=int) == [str(k // 2) for k in range(2006)]


def test_gradients_of_long_rows_by_parts(monkeypatch):
    model = neural_lm.NeuralLM(["a", "b", "c"], emb=5, hidden=4, layers=2, dropout=0.0)
    rows = [(list("abcab"),), (list("ca"),), (list("bbc"),)]

    def pack(picked):
        return neural_lm.padded([[1, *neural_lm.numbers(r[0], model.place()), 2] for r in picked])

    whole = nn.gradients(model.loss, model.params, pack(rows))
    monkeypatch.setattr(nn, "PLACES", 7)
    parts = nn.batch_gradients(model.loss, model.params, pack, rows)
    assert parts[0] == pytest.approx(whole[0], rel=1e-5)
    assert all(parts[1][k] == pytest.approx(g, abs=1e-5) for k, g in whole[1].items())


def test_models_of_both_sides_read_every_pair(spark, tmp_path, monkeypatch):
    """The models that rank pairs are trained on all pairs, also on more than one round of steps would draw."""
    seen, whole = str(tmp_path / "seen"), neural_lm.padded

    def padded(rows):
        with open(seen, "a") as out:
            out.write("".join(f"{r}\n" for r in rows))
        return whole(rows)

    monkeypatch.setattr(neural_lm, "padded", padded)
    pairs = spark.range(3000).selectExpr("id AS pair_id", "concat('a', id div 60, ' b', id % 60) AS src", "concat('x', id div 60, ' y', id % 60, ' z') AS tgt")
    systems.trained_lms(pairs)
    found = open(seen).read().split("\n")
    assert len({r for r in found if r.count(",") == 3}) == 3000 and len({r for r in found if r.count(",") == 4}) == 3000


def test_output_layer_by_chunks_equals_the_whole(monkeypatch):
    monkeypatch.setattr(nn, "CHUNK", 3)
    random = np.random.default_rng(5)
    x, w, b, target = random.normal(size=(8, 4)), random.normal(size=(4, 6)), random.normal(size=6), random.integers(0, 6, 8)
    one, two = ([nn.Tensor(v) for v in (x, w, b)] for _ in range(2))
    whole = (one[0] @ one[1] + one[2]).cross_entropy(target, np.ones(8))
    parts = nn.output_loss(*two, target)
    assert parts.value == pytest.approx(whole.value)
    whole.backward()
    parts.backward()
    assert all(t.grad == pytest.approx(s.grad) for s, t in zip(one, two))
