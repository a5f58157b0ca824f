"""Quality classifier (operator 5): a second-order factorisation machine.

Inputs of a score are hashed words of the text, structure statistics of the text
and the table's ``n_chars``; never labels, lang, source or doc_id. The pairwise
term is computed in linear time: half of (sum of v x) squared less the sum of
(v x) squared, over factors.

Training takes at most ``sample_rows`` labelled rows (a documented bound: the
labelled rows of smallest id hash); their sparse rows are the only data that
reach the driver. Scoring is one Arrow pass over the texts, the model being a
fixed table of 2**bits * (rank + 1) floats.

Defined cases: null texts are empty and get a score; null n_chars is a value of
its own; null labels are not learnt from; without labelled rows every score is
0.5; repeated rows are scored row by row, and of the texts that share an id one
is learnt from; an empty table gives no row.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, only, slices


@dataclass(frozen=True)
class FMConfig:
    bits: int = 15
    rank: int = 8
    sample_rows: int = 6000
    epochs: int = 8
    batch: int = 128
    rate: float = 0.1
    l2: float = 1e-4
    seed: int = 17


N_STATS = 10  # numeric structure inputs, at the end of the index space
SHOUT, MARKS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"#*$%&|<>"


def structure(raw: bytes, words: list[bytes], ids: np.ndarray, n_chars: float | None) -> list[float]:
    """Ratios in 0..1 that describe a text's form, and a length from the table."""
    size, n = max(1, len(raw)), max(1, len(words))
    code = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    letters = max(1, int(code[65:91].sum() + code[97:123].sum()))
    same_as_before = float((ids[1:] == ids[:-1]).mean()) if len(ids) > 1 else 0.0
    length = len(raw) if n_chars is None or n_chars != n_chars else n_chars
    return [
        1.0,
        min(1.0, code[65:91].sum() / letters),
        min(1.0, 6.0 * sum(code[c] for c in MARKS) / size),
        min(1.0, 6.0 * code[ord("!")] / size),
        min(1.0, 12.0 * code[ord("|")] / size),
        min(1.0, 6.0 * code[48:58].sum() / size),
        same_as_before,
        len(set(words)) / n,
        min(1.0, len(raw) / n / 20.0),
        min(1.0, np.log1p(max(0.0, float(length))) / 12.0),
    ]


def features(text: str | None, n_chars: float | None, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Sparse row: indices and values; word part scaled to length one."""
    raw = (text or "").encode("utf-8", "replace")
    words = raw.split()
    ids = np.fromiter(map(crc32, words), np.int64, len(words)) & ((1 << bits) - 1)
    idx, cnt = np.unique(ids, return_counts=True)
    val = np.sqrt(cnt.astype(np.float64))
    norm = np.sqrt((val * val).sum())
    extra = np.asarray(structure(raw, words, ids, n_chars))
    return np.concatenate([idx, (1 << bits) + np.arange(N_STATS)]), np.concatenate([val / norm if norm else val, extra])


@dataclass
class FM:
    bias: float
    w: np.ndarray
    v: np.ndarray

    def raw(self, idx: np.ndarray, val: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Scores before the logistic function of rows laid end to end; ``at``: their starts (no row is empty)."""
        vx = self.v[idx] * val[:, None]
        s = np.add.reduceat(vx, at, axis=0)
        q = np.add.reduceat(vx * vx, at, axis=0)
        return self.bias + np.add.reduceat(self.w[idx] * val, at) + 0.5 * (s * s - q).sum(axis=1)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1.0 + np.tanh(0.5 * np.clip(x, -60, 60)))


def train(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, cfg: FMConfig) -> FM:
    """AdaGrad on the logistic loss over mini-batches, fixed seed."""
    size, rng = (1 << cfg.bits) + N_STATS, np.random.default_rng(cfg.seed)
    m = FM(0.0, np.zeros(size), rng.normal(0, 0.05, (size, cfg.rank)))
    gw, gv, gb = np.full(size, 1e-6), np.full((size, cfg.rank), 1e-6), 1e-6
    for _ in range(cfg.epochs if rows else 0):
        order = rng.permutation(len(rows))
        for k in range(0, len(order), cfg.batch):
            part = order[k : k + cfg.batch]
            lens = np.array([len(rows[i][0]) for i in part])
            at = np.concatenate([[0], np.cumsum(lens)[:-1]])
            idx, val = np.concatenate([rows[i][0] for i in part]), np.concatenate([rows[i][1] for i in part])
            err = (sigmoid(m.raw(idx, val, at)) - labels[part]) / len(part)
            vx = m.v[idx] * val[:, None]
            s = np.repeat(np.add.reduceat(vx, at, axis=0), lens, axis=0)
            e = np.repeat(err, lens)
            u, inv = np.unique(idx, return_inverse=True)
            dw = np.bincount(inv, e * val, len(u)) + cfg.l2 * m.w[u]
            dv = np.zeros((len(u), cfg.rank))
            np.add.at(dv, inv, (e * val)[:, None] * (s - vx))
            dv += cfg.l2 * m.v[u]
            db = err.sum()
            gb += db * db
            gw[u] += dw * dw
            gv[u] += dv * dv
            m.bias -= cfg.rate * db / np.sqrt(gb)
            m.w[u] -= cfg.rate * dw / np.sqrt(gw[u])
            m.v[u] -= cfg.rate * dv / np.sqrt(gv[u])
    return FM(float(m.bias), m.w.astype(np.float32), m.v.astype(np.float32))


def remainder(column: str = "doc_id") -> F.Column:
    """crc32 of the id as text, modulo 3; a null id counts as an empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % 3


def _sparse(cfg: FMConfig) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    kinds = pa.schema([("key", pa.int64()), ("label", pa.int64()), ("idx", pa.list_(pa.int64())), ("val", pa.list_(pa.float64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [features(t, n, cfg.bits) for t, n in zip(b.column("text").to_pylist(), b.column("n_chars").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("key"), b.column("label"), pa.array([i for i, _ in got], kinds.field("idx").type), pa.array([v for _, v in got], kinds.field("val").type)], schema=kinds)

    return run


def fit(docs: DataFrame, labels: DataFrame, cfg: FMConfig = FMConfig()) -> FM:
    """Learn from at most ``cfg.sample_rows`` labelled rows outside the held-out third."""
    picked = (
        only(labels, ["doc_id", "quality"]).filter(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & (remainder() != 1))
        .select(F.col("doc_id").alias("k"), F.col("quality").alias("label"), F.xxhash64("doc_id").alias("h"))
        .orderBy("h", "k", "label").limit(cfg.sample_rows)
    )
    body = only(docs, ["doc_id", "text", "n_chars"])
    joined = body.join(F.broadcast(picked), body.doc_id == picked.k)  # ``sample_rows`` rows at most
    # ids that documents share: one text each, by its hash, so the driver gets a row a picked label
    one = joined.groupBy(F.col("k").alias("key"), F.col("label").cast("long").alias("label")).agg(F.min_by(F.struct("text", F.col("n_chars").cast("double").alias("n_chars")), F.xxhash64("text", "n_chars")).alias("o"))
    rows = one.select("key", "label", "o.text", "o.n_chars").mapInArrow(_sparse(cfg), "key long, label long, idx array<long>, val array<double>").toPandas().sort_values(["key", "label"], kind="stable")
    return train([(np.asarray(i, np.int64), np.asarray(v)) for i, v in zip(rows["idx"], rows["val"], strict=True)], rows["label"].to_numpy(np.float64), cfg)


def scores(model: FM, cfg: FMConfig, batch: pa.RecordBatch) -> np.ndarray:
    """Scores of a batch with columns ``text`` and ``n_chars``, some hundred rows at a time."""
    out = np.empty(batch.num_rows)
    for k in range(0, batch.num_rows, 256):
        piece = batch.slice(k, 256)
        got = [features(t, n, cfg.bits) for t, n in zip(piece.column("text").to_pylist(), piece.column("n_chars").to_pylist(), strict=True)]
        at = np.concatenate([[0], np.cumsum([len(i) for i, _ in got])[:-1]])
        out[k : k + 256] = sigmoid(model.raw(np.concatenate([i for i, _ in got]), np.concatenate([v for _, v in got]), at))
    return out


def score(docs: DataFrame, model: FM, cfg: FMConfig = FMConfig()) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    shared = docs.sparkSession.sparkContext.broadcast((model, cfg))
    kinds = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("score", pa.float64()), ("predicted", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = scores(*shared.value, b)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], schema=kinds)

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (remainder() == 1).alias("held_out"), "text", F.col("n_chars").cast("double").alias("n_chars"))
    return src.mapInArrow(lean(run), "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, labels: DataFrame, cfg: FMConfig = FMConfig(), least: float = 0.5) -> DataFrame:
    """The rows of ``docs`` whose score is at least ``least``, with all their columns, in one pass."""
    shared = docs.sparkSession.sparkContext.broadcast((fit(docs, labels, cfg), cfg))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, 1024):
            good = b.filter(pa.array(scores(*shared.value, b) >= least))
            if good.num_rows:
                yield good

    return docs.mapInArrow(lean(run), docs.schema)
