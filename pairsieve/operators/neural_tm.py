"""Encoder-decoder attention model: scores a target sentence given its source by forced decoding, and translates."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.operators import measures, nn
from pairsieve.operators.neural_lm import PAD, SPECIAL, START, STOP, numbers, padded, scored_by
from pairsieve.runtime import bound_arrow, dealt, lean


#: Sources that a beam search takes side by side.
SIDE_BY_SIDE = 16


@dataclass
class NeuralTM:
    """Sizes default to those of the reference's scoring model; tests use far smaller ones."""

    src_vocab: list[str]
    tgt_vocab: list[str]
    layers: int = 6
    width: int = 512
    ff: int = 2048
    heads: int = 8
    dropout: float = 0.1
    seed: int = 1
    params: dict = field(default_factory=dict)

    def __post_init__(self):
        if self.params:
            return
        random = np.random.default_rng(self.seed)

        def make(a, b):
            return (random.normal(0, 1, (a, b)) / math.sqrt(a)).astype(np.float32)

        w, p = self.width, {}
        for side, vocab in (("s", self.src_vocab), ("t", self.tgt_vocab)):
            p[f"emb_{side}"] = random.normal(0, 1 / math.sqrt(w), (len(vocab) + SPECIAL, w)).astype(np.float32)
        for k in range(self.layers):
            for block in (f"e{k}", f"d{k}", f"x{k}"):
                p |= {f"{block}{m}": make(w, w) for m in ("q", "k", "v", "o")}
                p |= {f"{block}g": np.ones(w, np.float32), f"{block}b": np.zeros(w, np.float32)}
            for block in (f"ef{k}", f"df{k}"):
                p |= {f"{block}1": make(w, self.ff), f"{block}2": make(self.ff, w)}
                p |= {f"{block}c": np.zeros(self.ff, np.float32), f"{block}d": np.zeros(w, np.float32)}
                p |= {f"{block}g": np.ones(w, np.float32), f"{block}b": np.zeros(w, np.float32)}
        p |= {"out": make(w, len(self.tgt_vocab) + SPECIAL), "out_b": np.zeros(len(self.tgt_vocab) + SPECIAL, np.float32)}
        self.params = p

    def places(self) -> tuple[dict[str, int], dict[str, int]]:
        return tuple({w: k + SPECIAL for k, w in enumerate(v)} for v in (self.src_vocab, self.tgt_vocab))

    def positions(self, n: int) -> np.ndarray:
        at, k = np.arange(n)[:, None], np.arange(self.width)[None, :]
        angle = at / np.power(10_000.0, 2 * (k // 2) / self.width)
        return np.where(k % 2 == 0, np.sin(angle), np.cos(angle)).astype(np.float32)

    def attend(self, p, block, x, memory, mask):
        """Multi-head attention; ``mask`` is added to the scores."""
        n, d = x.shape[0], self.width // self.heads

        def split(t, name):
            return (t @ p[block + name]).reshape(n, t.shape[1], self.heads, d).swap(1, 2)

        q, k, v = split(x, "q"), split(memory, "k"), split(memory, "v")
        weights = ((q @ k.swap(2, 3)) * np.float32(1 / math.sqrt(d)) + mask).softmax()
        return (weights @ v).swap(1, 2).reshape(n, x.shape[1], self.width) @ p[block + "o"]

    def norm(self, p, block, x):
        return x.normalized() * p[block + "g"] + p[block + "b"]

    def feed(self, p, block, x, random):
        inner = (x @ p[block + "1"] + p[block + "c"]).relu()
        return nn.dropped(inner, self.dropout, random) @ p[block + "2"] + p[block + "d"]

    def encode(self, p, src: np.ndarray, random=None):
        mask = np.where(src == PAD, -1e9, 0.0).astype(np.float32)[:, None, None, :]
        x = p["emb_s"].rows(src) * np.float32(math.sqrt(self.width)) + self.positions(src.shape[1])
        for k in range(self.layers):
            y = self.norm(p, f"e{k}", x)
            x = x + nn.dropped(self.attend(p, f"e{k}", y, y, mask), self.dropout, random)
            x = x + nn.dropped(self.feed(p, f"ef{k}", self.norm(p, f"ef{k}", x), random), self.dropout, random)
        return x, mask

    def decode(self, p, memory, mask, tgt: np.ndarray, random=None, scored: np.ndarray | None = None):
        """[rows, steps, words] scores of the next target token at each step; with ``scored`` (numbers of places, row by row) those alone."""
        n = tgt.shape[1]
        later = np.where(np.arange(n)[None, :] > np.arange(n)[:, None], -1e9, 0.0).astype(np.float32)[None, None]
        x = p["emb_t"].rows(tgt) * np.float32(math.sqrt(self.width)) + self.positions(n)
        for k in range(self.layers):
            y = self.norm(p, f"d{k}", x)
            x = x + nn.dropped(self.attend(p, f"d{k}", y, y, later), self.dropout, random)
            x = x + nn.dropped(self.attend(p, f"x{k}", self.norm(p, f"x{k}", x), memory, mask), self.dropout, random)
            x = x + nn.dropped(self.feed(p, f"df{k}", self.norm(p, f"df{k}", x), random), self.dropout, random)
        if scored is not None:
            x = x.reshape(tgt.size, self.width).part(scored)
        return x.normalized() @ p["out"] + p["out_b"]

    def loss(self, p, batch, random=None):
        src, tgt = batch
        memory, mask = self.encode(p, src, random)
        target = tgt[:, 1:].ravel()
        scored = np.flatnonzero(target != PAD)
        weight = np.ones(len(scored), np.float32)
        return self.decode(p, memory, mask, tgt[:, :-1], random, scored).cross_entropy(target[scored], weight), len(scored)

    def pack(self, rows):
        s, t = self.places()
        src = padded([[*numbers(r[0], s), STOP] for r in rows])
        return src, padded([[START, *numbers(r[1], t), STOP] for r in rows])

    def log_probs(self, pairs: list[tuple[list[str], list[str]]]) -> list[float]:
        """Natural log probability of each target given its source; by batches of like length."""
        order = sorted(range(len(pairs)), key=lambda k: (len(pairs[k][1]), len(pairs[k][0])))
        found = [0.0] * len(pairs)
        p = {k: nn.Tensor(v) for k, v in self.params.items()}
        for at in range(0, len(order), 64):
            part = order[at : at + 64]
            src, tgt = self.pack([pairs[k] for k in part])
            memory, mask = self.encode(p, src)
            target = tgt[:, 1:].ravel()
            scored = np.flatnonzero(target != PAD)
            picked = nn.log_likelihoods(self.decode(p, memory, mask, tgt[:, :-1], scored=scored).value, target[scored])
            for k, value in zip(part, np.bincount(scored // (tgt.shape[1] - 1), picked, len(part))):
                found[k] = float(value)
        return found

    def translate(self, sources: list[list[str]], beam: int = 12, longest: int = 60) -> list[list[str]]:
        """Beam search; hypotheses are compared by log probability per token. Sources of like length are searched side by side."""
        words = ["", "", "", "<unk>", *self.tgt_vocab]
        order = sorted(range(len(sources)), key=lambda k: len(sources[k]))
        out: list[list[str]] = [[] for _ in sources]
        for at in range(0, len(order), SIDE_BY_SIDE):
            part = order[at : at + SIDE_BY_SIDE]
            for k, found in zip(part, self._search([sources[k] for k in part], beam, longest)):
                out[k] = [words[t] for t in found if t != STOP]
        return out

    def _search(self, sources: list[list[str]], beam: int, longest: int) -> list[list[int]]:
        """The best target of each source. Keys and values of the places before are kept, so that a step reads one token of
        each hypothesis; the hypotheses of a source are ``beam`` slots, of which the first ones are in use."""
        place, _ = self.places()
        memory, mask = self.encode({k: nn.Tensor(v) for k, v in self.params.items()}, padded([[*numbers(r, place), STOP] for r in sources]))
        most = [min(longest, 2 * len(r) + 10) for r in sources]
        p, d, scale = self.params, self.width // self.heads, np.float32(1 / math.sqrt(self.width // self.heads))
        positions = self.positions(max(most))

        def norm(block, x):
            return nn.Tensor(x).normalized().value * p[block + "g"] + p[block + "b"]

        def by_head(x, name):
            return (x @ p[name]).reshape(len(x), x.shape[1], self.heads, d).swapaxes(1, 2)

        def attended(q, k, v, hidden=None):
            weights = (q @ k.swapaxes(-1, -2)) * scale
            return nn.Tensor(weights if hidden is None else weights + hidden).softmax().value @ v

        across = [[by_head(memory.value, f"x{k}{m}") for m in "kv"] for k in range(self.layers)]
        before = [[np.zeros((len(sources), beam, self.heads, len(positions), d), np.float32) for _ in "kv"] for _ in range(self.layers)]
        here = list(range(len(sources)))  # the source of each row
        live: list[list[tuple[float, list[int]]]] = [[(0.0, [START])] for _ in sources]
        done: list[list[tuple[float, list[int]]]] = [[] for _ in sources]
        step = 0
        while here:
            last = np.full((len(here), beam), PAD)
            for row, s in enumerate(here):
                last[row, : len(live[s])] = [h[-1] for _, h in live[s]]
            x = p["emb_t"][last] * np.float32(math.sqrt(self.width)) + positions[step]
            for k in range(self.layers):
                y = norm(f"d{k}", x)
                for kept, m in zip(before[k], "kv"):
                    kept[:, :, :, step] = (y @ p[f"d{k}{m}"]).reshape(*last.shape, self.heads, d)
                q = (y @ p[f"d{k}q"]).reshape(*last.shape, self.heads, 1, d)
                own = attended(q, *(kept[:, :, :, : step + 1] for kept in before[k]))
                x = x + own.reshape(x.shape) @ p[f"d{k}o"]
                own = attended(by_head(norm(f"x{k}", x), f"x{k}q"), *across[k], mask)
                x = x + own.swapaxes(1, 2).reshape(x.shape) @ p[f"x{k}o"]
                inner = np.maximum(norm(f"df{k}", x) @ p[f"df{k}1"] + p[f"df{k}c"], 0)
                x = x + inner @ p[f"df{k}2"] + p[f"df{k}d"]
            logs = nn.Tensor(x).normalized().value @ p["out"] + p["out_b"]
            logs -= logs.max(-1, keepdims=True)
            logs -= np.log(np.exp(logs).sum(-1, keepdims=True))
            logs[:, :, [PAD, START]] = -1e9
            step += 1
            came = np.zeros(last.shape, np.int64)
            going = []
            for row, s in enumerate(here):
                total = (logs[row, : len(live[s])] + np.array([[v] for v, _ in live[s]])).ravel()
                best = largest(total, beam)
                fresh = [(float(total[b]), *divmod(int(b), logs.shape[2])) for b in best]
                done[s] += [(v, [*live[s][slot][1], w]) for v, slot, w in fresh if w == STOP]
                grown = [(v, slot, w) for v, slot, w in fresh if w != STOP]
                came[row, : len(grown)] = [slot for _, slot, _ in grown]
                live[s] = [(v, [*live[s][slot][1], w]) for v, slot, w in grown]
                if live[s] and len(done[s]) < beam and step < most[s]:
                    going.append(row)
            mask, came = mask[going], came[going]
            for k in range(self.layers):
                across[k] = [x[going] for x in across[k]] if len(going) < len(here) else across[k]
                for kept, m in zip(before[k], (0, 1)):
                    moved = np.zeros((len(going), *kept.shape[1:]), kept.dtype)
                    moved[:, :, :, :step] = kept[np.array(going, np.int64)[:, None], came, :, :step]
                    before[k][m] = moved
            here = [here[row] for row in going]
        return [max(done[s] or live[s], key=lambda x: x[0] / len(x[1]))[1][1:] for s in range(len(sources))]


def largest(total: np.ndarray, k: int, block: int = 32) -> np.ndarray:
    """The places of the ``k`` largest values, largest first, equal ones in order of place: as a stable sort finds them. The k-th largest
    of the blocks' maxima is a bound that leaves few values to sort."""
    tops = np.maximum.reduceat(total, np.arange(0, len(total), block))
    at = np.flatnonzero(total >= np.partition(tops, len(tops) - k)[len(tops) - k]) if len(tops) > k else np.arange(len(total))
    return at[np.argsort(-total[at], kind="stable")[:k]]


def fit(
    pairs: DataFrame, model: NeuralTM, src: str = "src", tgt: str = "tgt", rounds: int = 4, local_steps: int = 40, batch: int = 64,
    lr: float = 2e-4, decay: float = 0.7, shards: int = 2, dev: DataFrame | None = None, select: str = "perplexity",
) -> tuple[NeuralTM, list[float]]:
    """The model trained on token-string pairs. Each round is a checkpoint; where the perplexity on ``dev`` does not
    improve, the rate is multiplied by ``decay``. ``select="bleu"`` judges checkpoints by the BLEU of translating ``dev`` and
    returns the best one, as for models that evaluate a selection."""
    bound_arrow(pairs.sparkSession)
    rows = pairs.select(F.split(src, " ").alias("s"), F.split(tgt, " ").alias("t"))
    again = dict(model.__dict__)

    def with_params(params):
        return NeuralTM(**{**again, "params": params})

    dev_loss = None
    if dev is not None:

        def dev_loss(params):
            if select == "bleu":
                return -measures.bleu(translate(dev, with_params(params), src, tgt)).first()["bleu"]
            found = score(dev, with_params(params), src, tgt, "lp").agg(F.sum("lp")).first()
            return -(found[0] or 0.0)

    params, history = nn.fit(
        rows, model.params, model.loss, model.pack, rounds, local_steps, batch, lr, shards, decay, dev_loss, best_of=select == "bleu"
    )
    return with_params(params), history


def translate(pairs: DataFrame, model: NeuralTM, src: str = "src", tgt: str = "tgt", beam: int = 12, joiner: str | None = None) -> DataFrame:
    """(seg_id, hyp, ref): beam translations of the token strings. ``joiner`` is the end mark of subwords, which
    are put together again on both sides."""
    spark = pairs.sparkSession
    bound_arrow(spark)
    sent = spark.sparkContext.broadcast(model)

    def whole(tokens):
        return " ".join(tokens) if joiner is None else "".join(tokens).replace(joiner, " ").strip()

    def run(batches):
        own = sent.value
        for batch in batches:
            hyps = own.translate([(a or "").split() for a in batch.column("s").to_pylist()], beam)
            refs = [whole((b or "").split()) for b in batch.column("t").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("pair_id"), pa.array([whole(h) for h in hyps], pa.string()), pa.array(refs, pa.string())], ["seg_id", "hyp", "ref"])

    ready = pairs.select("pair_id", F.col(src).alias("s"), F.col(tgt).alias("t"))
    return dealt(ready, "pair_id").mapInArrow(lean(run), "seg_id long, hyp string, ref string")


def score(pairs: DataFrame, model: NeuralTM, src: str = "src", tgt: str = "tgt", out: str = "lp_ntm_s2t") -> DataFrame:
    """(pair_id, out): log probability of the target token string given the source's."""
    spark = pairs.sparkSession
    bound_arrow(spark)
    sent = spark.sparkContext.broadcast(model)

    def run(batches):
        own = sent.value
        for batch in batches:
            rows = [((a or "").split(), (b or "").split()) for a, b in zip(batch.column("s").to_pylist(), batch.column("t").to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column("pair_id"), pa.array(own.log_probs(rows))], ["pair_id", out])

    ready = pairs.select("pair_id", F.col(src).alias("s"), F.col(tgt).alias("t"))
    return dealt(ready, "pair_id").mapInArrow(lean(run), f"pair_id long, {out} double")


def score_both(pairs: DataFrame, s2t: NeuralTM, t2s: NeuralTM) -> DataFrame:
    """``pairs`` with lp_ntm_s2t and lp_ntm_t2s."""
    sent = [pairs.sparkSession.sparkContext.broadcast(m) for m in (s2t, t2s)]

    def add(batch):
        src, tgt = ([(t or "").split() for t in batch.column(c).to_pylist()] for c in ("src", "tgt"))
        return [m.value.log_probs(list(zip(*sides))) for m, sides in zip(sent, ((src, tgt), (tgt, src)))]

    return scored_by(pairs, add, "lp_ntm_s2t", "lp_ntm_t2s")
