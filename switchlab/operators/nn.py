"""Neural labellers: a bidirectional LSTM over words and a word-character LSTM.

Cells, back-propagation and Adam are numpy on padded batches. Gradients of a
batch come from one function of parameters and data, so training runs either in
one process (bounded samples, many models side by side as Spark groups) or data
parallel: each partition gives the gradient of its next batch, blocks are summed
on the executors, Adam steps on the driver.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

Params = dict[str, np.ndarray]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1.0 + np.tanh(0.5 * x))


def lstm(x: np.ndarray, mask: np.ndarray, wx: np.ndarray, wh: np.ndarray, b: np.ndarray, reverse: bool = False) -> tuple[np.ndarray, list]:
    """Hidden states of (batch, time, width) inputs; masked steps keep the state. Gates: input, forget, output, candidate."""
    n, t, _ = x.shape
    hid = wh.shape[0]
    h = c = np.zeros((n, hid), x.dtype)
    out, tape, mask = np.zeros((n, t, hid), x.dtype), [], mask.astype(x.dtype)
    pre = x @ wx + b
    for i in range(t - 1, -1, -1) if reverse else range(t):
        g = pre[:, i] + h @ wh
        (gi, gf, go), gc = np.split(sigmoid(g[:, : 3 * hid]), 3, axis=1), np.tanh(g[:, 3 * hid :])
        m = mask[:, i, None]
        new_c = gf * c + gi * gc
        tc = np.tanh(new_c)
        tape.append((i, h, c, gi, gf, go, gc, tc, m))
        h, c = m * (go * tc) + (1 - m) * h, m * new_c + (1 - m) * c
        out[:, i] = h
    return out, tape


def lstm_states(pre: np.ndarray, ids: np.ndarray, wh: np.ndarray, mask: np.ndarray | None = None, reverse: bool = False) -> Iterator[tuple[int, np.ndarray]]:
    """Step and hidden states of (batch, time) ids, to label with: ``pre`` has each id's part of the gates, and no tape is kept."""
    hid = wh.shape[0]
    h = c = np.zeros((len(ids), hid), pre.dtype)
    for k, i in enumerate(range(ids.shape[1] - 1, -1, -1) if reverse else range(ids.shape[1])):
        g = pre[ids[:, i]]
        if k:
            g += h @ wh
        gi, gf, go = np.split(sigmoid(g[:, : 3 * hid]), 3, axis=1)
        new_c = gf * c + gi * np.tanh(g[:, 3 * hid :])
        new_h = go * np.tanh(new_c)
        h, c = (new_h, new_c) if mask is None else (np.where(mask[:, i, None], new_h, h), np.where(mask[:, i, None], new_c, c))
        yield i, h


def lstm_back(d_out: np.ndarray, x: np.ndarray, tape: list, wx: np.ndarray, wh: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Gradients by inputs, input weights, state weights and bias."""
    n, t, _ = x.shape
    hid = wh.shape[0]
    gates, dwh = np.zeros((n, t, 4 * hid), x.dtype), np.zeros_like(wh)
    dh = dc = np.zeros((n, hid), x.dtype)
    for i, h, c, gi, gf, go, gc, tc, m in reversed(tape):
        dh = dh + d_out[:, i]
        own = dh * m
        d_c = dc * m + own * go * (1 - tc * tc)
        g = np.concatenate([d_c * gc * gi * (1 - gi), d_c * c * gf * (1 - gf), own * tc * go * (1 - go), d_c * gi * (1 - gc * gc)], axis=1)
        gates[:, i] = g
        dwh += h.T @ g
        dh = dh * (1 - m) + g @ wh.T
        dc = dc * (1 - m) + d_c * gf
    flat = gates.reshape(-1, 4 * hid)
    return gates @ wx.T, x.reshape(len(flat), -1).T @ flat, dwh, flat.sum(axis=0)


def softmax_loss(z: np.ndarray, gold: np.ndarray, weight: np.ndarray) -> tuple[float, np.ndarray]:
    z = z - z.max(axis=-1, keepdims=True)
    e = np.exp(z)
    p = e / e.sum(axis=-1, keepdims=True)
    rows = np.indices(gold.shape)
    loss = -(np.log(p[(*rows, gold)] + 1e-12) * weight).sum()
    d = p
    d[(*rows, gold)] -= 1.0
    return float(loss), d * weight[..., None].astype(d.dtype)


def single(p: Params) -> Params:
    """Parameters in single precision; what is computed from them is in it, too."""
    return {k: x.astype(np.float32) for k, x in p.items()}


def dense_init(rng: np.random.Generator, *shape: int) -> np.ndarray:
    return rng.uniform(-1, 1, shape) * np.sqrt(6.0 / sum(shape))


@dataclass(frozen=True)
class BLSTMConfig:
    hidden: int = 80
    labels: int = 9
    init: str = "pretrained"  # or random
    directions: int = 2
    drop_embedding: float = 0.5
    drop_hidden: float = 0.25
    rate: float = 1e-3
    epochs: int = 20
    batch: int = 32
    patience: int = 3
    seed: int = 5


@dataclass(frozen=True)
class WordCharConfig:
    hidden: int = 100
    labels: int = 9
    window: int = 2
    char_width: int = 25
    parts: str = "both"  # word, char or both
    drop_embedding: float = 0.5
    drop_hidden: float = 0.25
    rate: float = 1e-3
    epochs: int = 20
    batch: int = 256
    patience: int = 3
    seed: int = 5


def _cell(rng: np.random.Generator, p: Params, name: str, width: int, hidden: int) -> None:
    p[name + "x"], p[name + "h"], p[name + "b"] = dense_init(rng, width, 4 * hidden), dense_init(rng, hidden, 4 * hidden), np.zeros(4 * hidden)
    p[name + "b"][hidden : 2 * hidden] = 1.0


def blstm_params(vectors: np.ndarray, cfg: BLSTMConfig) -> Params:
    """Parameters over a vocabulary's vectors (row 0 pads, row 1 is unknown)."""
    rng = np.random.default_rng(cfg.seed)
    p: Params = {"emb": vectors.copy() if cfg.init == "pretrained" else rng.normal(0, 0.1, vectors.shape)}
    for d in "fb"[: cfg.directions]:
        _cell(rng, p, d, vectors.shape[1], cfg.hidden)
    p["w"], p["c"] = dense_init(rng, cfg.directions * cfg.hidden, cfg.labels), np.zeros(cfg.labels)
    return p


def _drop(rng: np.random.Generator | None, x: np.ndarray, share: float) -> np.ndarray | float:
    return 1.0 if rng is None or share == 0 else (rng.random(x.shape, x.dtype) >= share) * x.dtype.type(1 / (1 - share))


def blstm_run(p: Params, ids: np.ndarray, mask: np.ndarray, gold: np.ndarray | None, cfg: BLSTMConfig, rng: np.random.Generator | None = None) -> tuple[np.ndarray, float, Params]:
    """Scores of padded posts; with gold labels also the loss and its gradient."""
    x0 = p["emb"][ids]
    d0 = _drop(rng, x0, cfg.drop_embedding)
    x = x0 * d0
    outs = [lstm(x, mask, p[d + "x"], p[d + "h"], p[d + "b"], d == "b") for d in "fb"[: cfg.directions]]
    h0 = np.concatenate([o for o, _ in outs], axis=2)
    d1 = _drop(rng, h0, cfg.drop_hidden)
    h = h0 * d1
    z = h @ p["w"] + p["c"]
    if gold is None:
        return z, 0.0, {}
    loss, dz = softmax_loss(z, gold, mask)
    g: Params = {"w": np.einsum("nth,ntk->hk", h, dz), "c": dz.sum(axis=(0, 1))}
    dh = (dz @ p["w"].T) * d1
    dx = np.zeros_like(x)
    for i, d in enumerate("fb"[: cfg.directions]):
        own, g[d + "x"], g[d + "h"], g[d + "b"] = lstm_back(dh[:, :, i * cfg.hidden : (i + 1) * cfg.hidden], x, outs[i][1], p[d + "x"], p[d + "h"])
        dx += own
    g["emb"] = np.zeros_like(p["emb"])
    np.add.at(g["emb"], ids, dx * d0)
    g["emb"][0] = 0.0
    return z, loss, g


def wordchar_params(vectors: np.ndarray, n_chars: int, cfg: WordCharConfig) -> Params:
    rng = np.random.default_rng(cfg.seed)
    p: Params = {}
    if cfg.parts != "char":
        p["emb"] = vectors.copy()
        _cell(rng, p, "f", vectors.shape[1], cfg.hidden)
    if cfg.parts != "word":
        p["chr"] = rng.normal(0, 0.1, (n_chars, cfg.char_width))
        _cell(rng, p, "b", cfg.char_width, cfg.hidden)
    p["w"], p["c"] = dense_init(rng, cfg.hidden * (2 if cfg.parts == "both" else 1), cfg.labels), np.zeros(cfg.labels)
    return p


def wordchar_run(p: Params, words: np.ndarray, chars: np.ndarray, gold: np.ndarray | None, cfg: WordCharConfig, rng: np.random.Generator | None = None) -> tuple[np.ndarray, float, Params]:
    """Scores of tokens from (tokens, window) word ids and (tokens, characters) ids; the last states are joined."""
    runs = []
    for table, cell, ids in (("emb", "f", words), ("chr", "b", chars)):
        if table in p:
            x0 = p[table][ids]
            d0 = _drop(rng, x0, cfg.drop_embedding)
            mask = np.ones(ids.shape) if table == "emb" else (ids > 0).astype(float)
            out, tape = lstm(x0 * d0, mask, p[cell + "x"], p[cell + "h"], p[cell + "b"])
            runs.append((table, cell, ids, x0 * d0, d0, out, tape))
    h0 = np.concatenate([r[5][:, -1] for r in runs], axis=1)
    d1 = _drop(rng, h0, cfg.drop_hidden)
    z = (h0 * d1) @ p["w"] + p["c"]
    if gold is None:
        return z, 0.0, {}
    loss, dz = softmax_loss(z, gold, np.ones(len(gold)))
    g: Params = {"w": (h0 * d1).T @ dz, "c": dz.sum(axis=0)}
    dh = (dz @ p["w"].T) * d1
    for i, (table, cell, ids, x, d0, out, tape) in enumerate(runs):
        d_out = np.zeros_like(out)
        d_out[:, -1] = dh[:, i * cfg.hidden : (i + 1) * cfg.hidden]
        dx, g[cell + "x"], g[cell + "h"], g[cell + "b"] = lstm_back(d_out, x, tape, p[cell + "x"], p[cell + "h"])
        g[table] = np.zeros_like(p[table])
        np.add.at(g[table], ids, dx * d0)
        g[table][0] = 0.0
    return z, loss, g


class Adam:
    def __init__(self, rate: float = 1e-3, clip: float = 5.0):
        self.rate, self.clip, self.t, self.m, self.v = rate, clip, 0, {}, {}

    def step(self, p: Params, g: Params) -> None:
        norm = float(np.sqrt(sum((x * x).sum() for x in g.values())))
        scale = min(1.0, self.clip / (norm + 1e-12))
        self.t += 1
        for k, x in g.items():
            x = x * scale
            self.m[k] = 0.9 * self.m.get(k, 0.0) + 0.1 * x
            self.v[k] = 0.999 * self.v.get(k, 0.0) + 0.001 * x * x
            p[k] -= self.rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8)


def pad(rows: list[list[int]], width: int | None = None) -> np.ndarray:
    width = width or max(map(len, rows), default=1) or 1
    out = np.zeros((len(rows), width), np.int64)
    for i, r in enumerate(rows):
        out[i, : min(len(r), width)] = r[:width]
    return out


def windows(seq: list[int], size: int) -> list[list[int]]:
    """Ids around each place, 0 beyond the edges."""
    full = [0] * size + seq + [0] * size
    return [full[i : i + 2 * size + 1] for i in range(len(seq))]


def train(p: Params, batches: Callable[[np.random.Generator], Iterator[tuple]], run: Callable, cfg: BLSTMConfig | WordCharConfig, dev: Callable[[Params], float]) -> list[float]:
    """Epochs of Adam steps with early stopping on a development score; ``p`` ends at its best."""
    adam, rng, best, left, scores = Adam(cfg.rate), np.random.default_rng(cfg.seed), None, cfg.patience, []
    for _ in range(cfg.epochs):
        for data in batches(rng):
            _, _, g = run(p, *data, cfg, rng)
            n = max(1, len(data[0]))
            adam.step(p, {k: x / n for k, x in g.items()})
        scores.append(dev(p))
        if best is None or scores[-1] > best[0]:
            best, left = (scores[-1], {k: x.copy() for k, x in p.items()}), cfg.patience
        else:
            left -= 1
            if not left:
                break
    if best:
        p.update(best[1])
    return scores


def fit_distributed(table: DataFrame, p: Params, make: Callable[[pa.RecordBatch], tuple], run: Callable, cfg: BLSTMConfig | WordCharConfig, rounds: int, block: int = 1 << 16) -> list[float]:
    """Data-parallel training on a staged table: ``make`` turns a record batch into the arguments of ``run``.

    A round is one broadcast, one batch a partition, one keyed sum of gradient
    blocks and one Adam step; the parameters (never data) pass the driver.
    """
    spark, names = table.sparkSession, sorted(p)
    kinds = pa.schema([("block", pa.int32()), ("data", pa.binary())])
    adam, losses = Adam(cfg.rate), []

    def flat(g: Params) -> np.ndarray:
        return np.concatenate([g[k].ravel() for k in names])

    for r in range(rounds):
        shared = spark.sparkContext.broadcast((p, r))

        def part(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:  # noqa: ANN001
            own, number = shared.value
            rng = np.random.default_rng([cfg.seed, number, TaskContext.get().partitionId()])
            # the rows of smallest random number, held as a batch and its rival only
            held, marks = None, np.zeros(0)
            for b in batches:
                every = b if held is None else pa.Table.from_batches([held, b]).combine_chunks().to_batches()[0] if b.num_rows else held
                marks = np.concatenate([marks, rng.random(b.num_rows)])
                pick = np.sort(np.argsort(marks, kind="stable")[: cfg.batch])
                held, marks = every.take(pa.array(pick)), marks[pick]
            if held is None or not held.num_rows:
                return
            data = make(held)
            _, loss, g = run(own, *data, cfg, rng)
            x = np.concatenate([[loss, len(data[0])], flat(g)])
            starts = range(0, len(x), block)
            yield pa.RecordBatch.from_arrays([pa.array(range(len(starts)), pa.int32()), pa.array([x[s : s + block].tobytes() for s in starts], pa.binary())], schema=kinds)

        def add(t: pa.Table) -> pa.Table:
            x = sum(np.frombuffer(v, np.float64) for v in t.column("data").to_pylist())
            return pa.table({"block": pa.array([t.column("block")[0].as_py()], pa.int32()), "data": pa.array([x.tobytes()], pa.binary())})

        got = table.mapInArrow(part, "block int, data binary").groupBy("block").applyInArrow(add, "block int, data binary").collect()
        shared.unpersist()
        x = np.concatenate([np.frombuffer(v["data"], np.float64) for v in sorted(got, key=lambda v: v["block"])])
        losses.append(x[0] / max(1.0, x[1]))
        g, at = {}, 2
        for k in names:
            g[k] = x[at : at + p[k].size].reshape(p[k].shape) / max(1.0, x[1])
            at += p[k].size
        adam.step(p, g)
    return losses
