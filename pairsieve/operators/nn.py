"""A small reverse-mode differentiation core in NumPy, Adam, and training over Spark partitions.

A model is a dict of parameter arrays and a loss function of (parameters, batch). Everything here runs
inside Python workers, so a GPU library can take its place behind the same scorer interface.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.runtime import lean, written

#: Shards of a large corpus: sets of weights that reach the driver at once.
MOST_SHARDS = 32
#: Times that a round over a large corpus averages the weights.
MOST_AVERAGES = 8
#: Places whose scores of all words are held at once.
CHUNK = 128
#: Places (rows times the longest of them) whose gradients are held at once.
PLACES = 8192


class Tensor:
    """An array that remembers how it was made."""

    def __init__(self, value, parents=(), back=None):
        self.value, self.parents, self.back, self.grad = np.asarray(value), parents, back, None

    @property
    def shape(self):
        return self.value.shape

    def __add__(self, other):
        return _pair(self, other, lambda a, b: a + b, lambda g, a, b: (g, g))

    def __sub__(self, other):
        return _pair(self, other, lambda a, b: a - b, lambda g, a, b: (g, -g))

    def __mul__(self, other):
        return _pair(self, other, lambda a, b: a * b, lambda g, a, b: (g * b, g * a))

    def __matmul__(self, other):
        def back(g, a, b):
            return g @ np.swapaxes(b, -1, -2), np.swapaxes(a, -1, -2) @ g

        return _pair(self, other, lambda a, b: a @ b, back)

    def map(self, forward, slope) -> Tensor:
        out = forward(self.value)
        return Tensor(out, (self,), lambda g: (g * slope(self.value, out),))

    def tanh(self):
        return self.map(np.tanh, lambda x, y: 1 - y * y)

    def sigmoid(self):
        return self.map(lambda x: 1 / (1 + np.exp(-np.clip(x, -60, 60))), lambda x, y: y * (1 - y))

    def relu(self):
        return self.map(lambda x: np.maximum(x, 0), lambda x, y: (x > 0).astype(x.dtype))

    def reshape(self, *shape):
        return Tensor(self.value.reshape(shape), (self,), lambda g: (g.reshape(self.shape),))

    def swap(self, a, b):
        return Tensor(np.swapaxes(self.value, a, b), (self,), lambda g: (np.swapaxes(g, a, b),))

    def part(self, *index):
        """Basic slicing."""

        def back(g):
            full = np.zeros_like(self.value)
            full[index] = g
            return (full,)

        return Tensor(self.value[index], (self,), back)

    def rows(self, index) -> Tensor:
        """Rows of a table, as for embeddings."""

        def back(g):
            full = np.zeros_like(self.value)
            at = np.ravel(index)
            if len(at):
                order = np.argsort(at, kind="stable")
                at, flat = at[order], g.reshape(len(at), -1)[order]
                first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
                full[at[first]] = np.add.reduceat(flat, first)
            return (full,)

        return Tensor(self.value[index], (self,), back)

    def maxout(self, factor: int) -> Tensor:
        """The largest of each ``factor`` neighbours on the last axis."""
        split = self.value.reshape(*self.shape[:-1], -1, factor)
        at = split.argmax(-1)[..., None]

        def back(g):
            full = np.zeros_like(split)
            np.put_along_axis(full, at, g[..., None], -1)
            return (full.reshape(self.shape),)

        return Tensor(np.take_along_axis(split, at, -1)[..., 0], (self,), back)

    def softmax(self) -> Tensor:
        e = np.exp(self.value - self.value.max(-1, keepdims=True))
        y = e / e.sum(-1, keepdims=True)
        return Tensor(y, (self,), lambda g: (y * (g - (g * y).sum(-1, keepdims=True)),))

    def normalized(self, eps: float = 1e-5) -> Tensor:
        """Zero mean and unit variance on the last axis."""
        x = self.value
        c = x - x.mean(-1, keepdims=True)
        s = 1 / np.sqrt((c * c).mean(-1, keepdims=True) + eps)
        y = c * s

        def back(g):
            return (s * (g - g.mean(-1, keepdims=True) - y * (g * y).mean(-1, keepdims=True)),)

        return Tensor(y, (self,), back)

    def cross_entropy(self, target: np.ndarray, weight: np.ndarray) -> Tensor:
        """Sum over positions of -log softmax at the target, times the weight."""
        x = self.value - self.value.max(-1, keepdims=True)
        picked = np.take_along_axis(x, target[..., None], -1)[..., 0]
        e = np.exp(x, out=x)
        z = e.sum(-1)
        picked = picked - np.log(z)

        def back(g):
            own = (g * weight).astype(e.dtype)
            d = e * (own / z)[..., None]
            np.put_along_axis(d, target[..., None], np.take_along_axis(d, target[..., None], -1) - own[..., None], -1)
            return (d,)

        return Tensor(-(picked * weight).sum(), (self,), back)

    def backward(self) -> None:
        """Gradients of the leaves. What made an inner tensor goes as soon as its gradient is passed on."""
        order, seen = [], set()
        stack = [(self, False)]
        while stack:
            node, done = stack.pop()
            if done:
                order.append(node)
            elif id(node) not in seen:
                seen.add(id(node))
                stack.append((node, True))
                stack += [(p, False) for p in node.parents]
        self.grad = np.ones_like(self.value)
        del node
        while order:
            node = order.pop()
            if node.back is None:
                continue
            for parent, g in zip(node.parents, node.back(node.grad)):
                parent.grad = g if parent.grad is None else parent.grad + g
            node.parents, node.back, node.grad = (), None, None


def _pair(a, b, forward, back) -> Tensor:
    a, b = (x if isinstance(x, Tensor) else Tensor(x) for x in (a, b))

    def pull(g):
        da, db = back(g, a.value, b.value)
        return _shrunk(da, a.shape), _shrunk(db, b.shape)

    return Tensor(forward(a.value, b.value), (a, b), pull)


def _shrunk(g, shape):
    """A gradient summed over the axes that were broadcast."""
    if g.shape == shape:
        return g
    g = g.sum(axis=tuple(range(g.ndim - len(shape))))
    for axis, n in enumerate(shape):
        if n == 1 and g.shape[axis] != 1:
            g = g.sum(axis=axis, keepdims=True)
    return g


def lstm(x: Tensor, wx: Tensor, wh: Tensor, b: Tensor) -> Tensor:
    """[rows, steps, hidden] states of an LSTM layer over [rows, steps, size]; gates are in, forget, candidate, out. One node for all
    steps: only what needs the state before is done step by step."""
    n, steps, size = x.shape
    h = wh.shape[0]
    flat = np.ascontiguousarray(np.swapaxes(x.value, 0, 1)).reshape(steps * n, size)
    kind = flat.dtype
    half = np.full(4 * h, 0.5, kind)  # sigmoid(z) = (tanh(z / 2) + 1) / 2
    half[2 * h : 3 * h] = 1
    gates = ((flat @ wx.value + b.value) * half).reshape(steps, n, 4 * h)
    own, shift = wh.value * half, np.where(half < 1, half, 0)
    states, cells, bent = np.zeros((steps + 1, n, h), kind), np.zeros((steps + 1, n, h), kind), np.empty((steps, n, h), kind)
    for t in range(steps):
        z = gates[t]
        z += states[t] @ own
        np.tanh(z, out=z)
        z *= half
        z += shift
        cells[t + 1] = z[:, h : 2 * h] * cells[t] + z[:, :h] * z[:, 2 * h : 3 * h]
        np.tanh(cells[t + 1], out=bent[t])
        np.multiply(z[:, 3 * h :], bent[t], out=states[t + 1])

    def back(g):
        a, f, c, o = (gates[:, :, k * h : (k + 1) * h] for k in range(4))
        slopes = np.stack([c * a * (1 - a), cells[:-1] * f * (1 - f), a * (1 - c * c), bent * o * (1 - o)], 2)
        through = o * (1 - bent * bent)
        g, back_wh = np.swapaxes(g, 0, 1), np.ascontiguousarray(wh.value.T)
        dz = np.empty((steps, n, 4, h), kind)
        ds, dc = np.zeros((n, h), kind), np.zeros((n, h), kind)
        for t in reversed(range(steps)):
            ds = ds + g[t]
            dc += ds * through[t]
            np.multiply(dc[:, None], slopes[t, :, :3], out=dz[t, :, :3])
            np.multiply(ds, slopes[t, :, 3], out=dz[t, :, 3])
            ds = dz[t].reshape(n, 4 * h) @ back_wh
            dc *= f[t]
        dz = dz.reshape(steps * n, 4 * h)
        dx = np.swapaxes((dz @ wx.value.T).reshape(steps, n, size), 0, 1)
        return dx, flat.T @ dz, states[:-1].reshape(steps * n, h).T @ dz, dz.sum(0)

    return Tensor(np.swapaxes(states[1:], 0, 1), (x, wx, wh, b), back)


def output_loss(x: Tensor, w: Tensor, b: Tensor, target: np.ndarray) -> Tensor:
    """Sum over places of -log softmax of ``x @ w + b`` at the target: ``cross_entropy`` of a layer whose scores are held for CHUNK places at
    a time, with its gradients."""
    total, dx = 0.0, np.empty_like(x.value)
    dw, db = np.zeros_like(w.value), np.zeros_like(b.value)
    back_w = np.ascontiguousarray(w.value.T)
    for at in range(0, len(target), CHUNK):
        own, goal = x.value[at : at + CHUNK], target[at : at + CHUNK]
        rows = np.arange(len(goal))
        z = own @ w.value
        z += b.value
        z -= z.max(-1, keepdims=True)
        picked = z[rows, goal]
        np.exp(z, out=z)
        sums = z.sum(-1)
        total += float((np.log(sums) - picked).sum(dtype=np.float64))
        z /= sums[:, None]
        z[rows, goal] -= 1
        dx[at : at + CHUNK] = z @ back_w
        dw += own.T @ z
        db += z.sum(0)
    return Tensor(np.asarray(total), (x, w, b), lambda g: tuple((g * d).astype(d.dtype) for d in (dx, dw, db)))


def log_likelihoods(x: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Log softmax of scores [places, words] at the target of each place; the scores are used up."""
    x -= x.max(-1, keepdims=True)
    picked = np.take_along_axis(x, target[:, None], -1)[:, 0]
    return picked - np.log(np.exp(x, out=x).sum(-1))


def dropped(x: Tensor, rate: float, random: np.random.Generator | None) -> Tensor:
    """Inverted dropout; nothing happens without a random generator."""
    if random is None or rate <= 0:
        return x
    return x * ((random.random(x.shape) >= rate) / (1 - rate)).astype(x.value.dtype)


class Adam:
    def __init__(self, rate: float = 1e-3, b1: float = 0.9, b2: float = 0.999, eps: float = 1e-8):
        self.rate, self.b1, self.b2, self.eps, self.t = rate, b1, b2, eps, 0
        self.m: dict[str, np.ndarray] = {}
        self.v: dict[str, np.ndarray] = {}

    def step(self, params: dict[str, np.ndarray], grads: dict[str, np.ndarray]) -> None:
        self.t += 1
        for k, g in grads.items():
            self.m[k] = self.b1 * self.m.get(k, 0.0) + (1 - self.b1) * g
            self.v[k] = self.b2 * self.v.get(k, 0.0) + (1 - self.b2) * g * g
            m, v = self.m[k] / (1 - self.b1**self.t), self.v[k] / (1 - self.b2**self.t)
            params[k] = (params[k] - self.rate * m / (np.sqrt(v) + self.eps)).astype(params[k].dtype)


def summed(loss: Callable, params: dict[str, np.ndarray], batch, random=None) -> tuple[float, dict[str, np.ndarray], int]:
    """Loss, gradients and scored positions of a batch. ``loss(tensors, batch, random)`` gives (sum, positions)."""
    tensors = {k: Tensor(v) for k, v in params.items()}
    total, n = loss(tensors, batch, random)
    total.backward()
    return float(total.value), {k: t.grad for k, t in tensors.items() if t.grad is not None}, n


def gradients(loss: Callable, params: dict[str, np.ndarray], batch, random=None) -> tuple[float, dict[str, np.ndarray]]:
    """Loss per scored position and its gradients."""
    total, grads, n = summed(loss, params, batch, random)
    return total / max(n, 1), {k: g / max(n, 1) for k, g in grads.items()}


def pools(batches, names: list[str], size: int):
    """The rows of Arrow batches in lists of ``size``, the last one shorter."""
    held: list[tuple] = []
    for b in batches:
        held += zip(*(b.column(n).to_pylist() for n in names))
        while len(held) >= size:
            yield held[:size]
            held = held[size:]
    if held:
        yield held


def batch_gradients(loss: Callable, params: dict, pack: Callable, rows: list[tuple], random=None) -> tuple[float, dict[str, np.ndarray]]:
    """``gradients`` of a batch of rows, PLACES of it at a time: a batch of long rows need not be held at once."""
    rows = sorted(rows, key=lambda r: max(map(len, r)))
    total, places, sums = 0.0, 0, {}
    while rows:
        own = max(1, PLACES // (max(map(len, rows[-1])) + 2))
        one, grads, n = summed(loss, params, pack(rows[-own:]), random)
        del rows[-own:]
        total, places = total + one, places + n
        for k, g in grads.items():
            sums[k] = sums[k] + g if k in sums else g
    return total / max(places, 1), {k: g / max(places, 1) for k, g in sums.items()}


def fit(
    rows: DataFrame, params: dict[str, np.ndarray], loss: Callable, pack: Callable, rounds: int = 4, local_steps: int = 40,
    batch: int = 100, rate: float = 1e-3, shards: int = 2, decay: float = 1.0, dev_loss: Callable | None = None, seed: int = 3,
    best_of: bool = False,
) -> tuple[dict[str, np.ndarray], list[float]]:
    """Data-parallel training: each round, every shard takes Adam steps from the shared weights on rows of its own, and the weights
    are averaged by shard size.

    A round reads every row of the corpus: a shard goes through all its rows, and through them again until it has taken
    ``local_steps``. Beyond ``shards * local_steps * batch`` rows a round averages up to MOST_AVERAGES times, each time after another
    part of the rows, and then there are more shards, up to MOST_SHARDS. A task holds ``local_steps * batch`` rows however large
    the corpus is. ``pack(rows of tuples)`` makes a batch. A round is a checkpoint: where ``dev_loss(params)`` does not improve,
    the rate is multiplied by ``decay``; with ``best_of`` the best checkpoint is returned, else the last. Returns the weights
    and the training losses per round. What reaches the driver is one set of weights per shard.
    """
    spark = rows.sparkSession
    names = rows.columns
    # The keys are written: parts and order must be the same whenever a task reads the rows.
    keyed = written(rows.withColumn("__key", F.rand(seed)), "training", compact=False)
    n_rows = keyed.count()
    pool = local_steps * batch
    n_parts = max(1, min(MOST_AVERAGES, n_rows // (shards * pool)))
    wide = max(shards, min(MOST_SHARDS, n_rows // (n_parts * pool)))
    kept = params
    history, best = [], float("inf")
    for turn in range(rounds):
        now_key = F.xxhash64("__key", F.lit(turn))
        losses = []
        for part in range(n_parts):
            sent = spark.sparkContext.broadcast(pickle.dumps(params))
            own_part = keyed.where(F.pmod(now_key, F.lit(n_parts)) == part) if n_parts > 1 else keyed
            dealt = own_part.repartition(wide).sortWithinPartitions(now_key, "__key").select(*names)

            def learn(batches, sent=sent, turn=turn, rate=rate):
                own, adam, random = pickle.loads(sent.value), Adam(rate), np.random.default_rng(seed + 1000 * turn)
                n_seen, losses, data = 0, [], []

                def steps(data):
                    order = random.permutation(len(data))
                    for at in range(0, len(data), batch):
                        value, grads = batch_gradients(loss, own, pack, [data[k] for k in order[at : at + batch]], random)
                        adam.step(own, grads)
                        losses.append(value)

                for data in pools(batches, names, pool):
                    n_seen += len(data)
                    steps(data)
                if not n_seen:
                    return
                while len(losses) < local_steps:  # a shard of less than one pool
                    steps(data)
                import pyarrow as pa

                yield pa.RecordBatch.from_arrays(
                    [pa.array([n_seen]), pa.array([float(np.mean(losses))]), pa.array([pickle.dumps(own)], pa.binary())], ["n", "loss", "w"]
                )

            parts = sorted(dealt.mapInArrow(lean(learn), "n long, loss double, w binary").collect(), key=lambda r: bytes(r["w"])[:64])
            if not parts:
                continue
            total = sum(r["n"] for r in parts)
            weights = [pickle.loads(r["w"]) for r in parts]
            params = {
                k: sum(w[k] * (r["n"] / total) for w, r in zip(weights, parts)).astype(params[k].dtype) for k in params
            }
            losses.append((total, sum(r["loss"] * r["n"] for r in parts) / total))
        if not losses:
            break
        history.append(sum(n * x for n, x in losses) / sum(n for n, _ in losses))
        if dev_loss is not None:
            now = dev_loss(params)
            if now < best:
                best, kept = now, params
            else:
                rate = rate * decay
    return (kept if best_of and dev_loss is not None and history else params), history
