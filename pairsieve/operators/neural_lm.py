"""Recurrent language model: embeddings, LSTM layers, maxout, softmax; trained and applied over Spark partitions."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairsieve.operators import nn
from pairsieve.runtime import bound_arrow, dealt, lean

PAD, START, STOP, UNKNOWN = 0, 1, 2, 3
SPECIAL = 4


def learn_vocab(df: DataFrame, col: str, size: int = 20_000) -> list[str]:
    """The most frequent tokens of a token-string (or token-array) column; the size is a parameter of the model."""
    tokens = F.col(col) if dict(df.dtypes)[col].startswith("array") else F.split(col, " ")
    words = df.select(F.explode(tokens).alias("w")).where("w != ''").groupBy("w").count()
    return [r["w"] for r in words.orderBy(F.desc("count"), "w").limit(size).collect()]


def numbers(tokens, place: dict[str, int]) -> list[int]:
    return [place.get(t, UNKNOWN) for t in tokens]


def padded(rows: list[list[int]]) -> np.ndarray:
    out = np.full((len(rows), max(map(len, rows), default=1)), PAD)
    for k, r in enumerate(rows):
        out[k, : len(r)] = r
    return out


@dataclass
class NeuralLM:
    """Sizes default to those of the reference; tests use far smaller ones."""

    vocab: list[str]
    emb: int = 250
    hidden: int = 1000
    layers: int = 2
    maxout: int = 2
    dropout: float = 0.2
    seed: int = 1
    params: dict = field(default_factory=dict)

    def __post_init__(self):
        if self.params:
            return
        random = np.random.default_rng(self.seed)
        v = len(self.vocab) + SPECIAL

        def make(*shape):
            return random.normal(0, 1 / math.sqrt(shape[0]), shape).astype(np.float32)

        self.params = {"emb": make(v, self.emb) * math.sqrt(v) * 0.1}
        size = self.emb
        for k in range(self.layers):
            self.params |= {f"wx{k}": make(size, 4 * self.hidden), f"wh{k}": make(self.hidden, 4 * self.hidden)}
            b = np.zeros(4 * self.hidden, np.float32)
            b[self.hidden : 2 * self.hidden] = 1  # gates that forget start open
            self.params[f"b{k}"] = b
            size = self.hidden
        self.params |= {"wm": make(size, self.hidden), "bm": np.zeros(self.hidden, np.float32)}
        self.params |= {"wo": make(self.hidden // self.maxout, v), "bo": np.zeros(v, np.float32)}

    def place(self) -> dict[str, int]:
        return {w: k + SPECIAL for k, w in enumerate(self.vocab)}

    def logits(self, p, inputs: np.ndarray, random=None, scored: np.ndarray | None = None):
        """[rows, steps, words] scores of the next token at each step; with ``scored`` (numbers of places, row by row) those alone."""
        return self.hidden_states(p, inputs, random, scored) @ p["wo"] + p["bo"]

    def hidden_states(self, p, inputs: np.ndarray, random=None, scored: np.ndarray | None = None):
        """What the output layer reads at each step."""
        steps, n = inputs.shape[1], inputs.shape[0]
        top = p["emb"].rows(inputs)
        for k in range(self.layers):
            top = nn.dropped(nn.lstm(top, p[f"wx{k}"], p[f"wh{k}"], p[f"b{k}"]), self.dropout, random)
        if scored is not None:
            top = top.reshape(n * steps, self.hidden).part(scored)
        return (top @ p["wm"] + p["bm"]).maxout(self.maxout)

    def loss(self, p, batch: np.ndarray, random=None):
        target = batch[:, 1:].ravel()
        scored = np.flatnonzero(target != PAD)
        top = self.hidden_states(p, batch[:, :-1], random, scored)
        return nn.output_loss(top, p["wo"], p["bo"], target[scored]), len(scored)

    def log_probs(self, sentences: list[list[str]]) -> list[float]:
        """Natural log probability of each sentence, the end mark included; by batches of like length."""
        place = self.place()
        rows = [[START, *numbers(s, place), STOP] for s in sentences]
        order = sorted(range(len(rows)), key=lambda k: len(rows[k]))
        found = [0.0] * len(rows)
        p = {k: nn.Tensor(v) for k, v in self.params.items()}
        while order:
            longest = len(rows[order[-1]])
            part = order[-max(1, min(64, nn.PLACES // longest)) :]
            del order[-len(part) :]
            batch = padded([rows[k] for k in part])
            target = batch[:, 1:].ravel()
            scored = np.flatnonzero(target != PAD)
            picked = nn.log_likelihoods(self.logits(p, batch[:, :-1], scored=scored).value, target[scored])
            for k, value in zip(part, np.bincount(scored // (batch.shape[1] - 1), picked, len(part))):
                found[k] = float(value)
        return found


def fit(df: DataFrame, model: NeuralLM, col: str = "text", rounds: int = 4, local_steps: int = 40, batch: int = 100, lr: float = 1e-3, shards: int = 2) -> tuple[NeuralLM, list[float]]:
    """The model trained on the token strings of ``col`` (Adam, dropout), and the losses per round."""
    rows = df.where(f"{col} != ''").select(F.split(col, " ").alias("t"))
    bound_arrow(df.sparkSession)

    def pack(picked, place=model.place()):
        return padded([[START, *numbers(r[0], place), STOP] for r in picked])

    params, history = nn.fit(rows, model.params, model.loss, pack, rounds, local_steps, batch, lr, shards)
    return NeuralLM(model.vocab, model.emb, model.hidden, model.layers, model.maxout, model.dropout, model.seed, params), history


def score(df: DataFrame, model: NeuralLM, col: str, key: str = "pair_id", out: str = "lp") -> DataFrame:
    """(key, out, n_scored): log probability of the token strings, by the model's forward pass in Python workers."""
    spark = df.sparkSession
    bound_arrow(spark)
    sent = spark.sparkContext.broadcast(model)
    kind = df.schema[key].dataType.simpleString()

    def run(batches):
        own = sent.value
        for batch in batches:
            texts = [(t or "").split() for t in batch.column("t").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(key), pa.array(own.log_probs(texts)), pa.array([len(t) + 1 for t in texts], pa.int64())], [key, out, "n_scored"]
            )

    return dealt(df.select(key, F.col(col).alias("t")), key).mapInArrow(lean(run), f"{key} {kind}, {out} double, n_scored long")


def scored_by(pairs: DataFrame, add, *names: str) -> DataFrame:
    """``pairs`` with double columns that ``add`` (of an Arrow batch) makes, in one pass."""
    bound_arrow(pairs.sparkSession)

    def run(batches):
        for batch in batches:
            found = [pa.array(x, pa.float64()) for x in add(batch)]
            yield pa.RecordBatch.from_arrays([*batch.columns, *found], [*batch.schema.names, *names])

    schema = T.StructType([*pairs.schema.fields, *(T.StructField(n, T.DoubleType()) for n in names)])
    return dealt(pairs, "pair_id").mapInArrow(lean(run), schema)


def score_pairs(pairs: DataFrame, src: NeuralLM, tgt: NeuralLM) -> DataFrame:
    """``pairs`` with lp_nlm_src and lp_nlm_tgt."""
    sent = {c: pairs.sparkSession.sparkContext.broadcast(m) for c, m in (("src", src), ("tgt", tgt))}

    def add(batch):
        return [sent[c].value.log_probs([(t or "").split() for t in batch.column(c).to_pylist()]) for c in sent]

    return scored_by(pairs, add, "lp_nlm_src", "lp_nlm_tgt")


def perplexity(df: DataFrame, model: NeuralLM, col: str = "text", key: str = "pair_id") -> DataFrame:
    """One row: tokens, lp, perplexity."""
    sums = score(df, model, col, key).agg(F.sum("n_scored").alias("tokens"), F.sum("lp").alias("lp"))
    return sums.withColumn("perplexity", F.exp(-F.col("lp") / F.col("tokens")))
