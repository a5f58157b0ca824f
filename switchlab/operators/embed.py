"""Word vectors: skip-gram with subwords.

A word's vector is the sum of its own row and the rows of its hashed character
n-grams with edge marks. Training maximises the log-sigmoid of true (centre,
context) pairs and of negated sampled pairs; each epoch runs local steps in the
partitions from shared parameters and then averages rows by their numbers of
updates.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from zlib import crc32

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab import session
from switchlab.functions.text import token_list, word_form
from switchlab.session import kept, staged, unstaged
from switchlab.sources.lexicon import transliterate
from switchlab.sources.posts import SENTENCE_END, read


#: rows of a table whose updates are summed together
BLOCK = 4096
# fixed values: the languages of each corpus
MIXED_FROM = {"spa_eng": ("en", "es"), "hin_eng": ("en", "de"), "multi": ("en", "es", "de")}


def training_mix(spark: SparkSession, sf_dir: str, tokens: DataFrame, corpus: str | None = None) -> DataFrame:
    """source, words: all sentences of each language and the switched training posts.

    With ``corpus``, what its own vectors are learnt from: its languages (the
    second one of ``hin_eng`` in the ASCII spelling of the posts) and its posts;
    the sentences are cut into words once an application and serve every corpus.
    """
    if corpus:
        own = kept(spark, ("mix", sf_dir), lambda: training_mix(spark, sf_dir, tokens))
        names = [f"mono_{x}" for x in MIXED_FROM[corpus]] + [f"switched_{c}" for c in (("spa_eng", "hin_eng") if corpus == "multi" else (corpus,))]
        ascii_ = F.when(F.col("source") == "mono_de", F.transform("words", transliterate)).otherwise(F.col("words"))
        out = own.filter(F.col("source").isin(*names)).select("source", ascii_.alias("words"))
        out._at_rest = True  # type: ignore[attr-defined]
        return out
    docs = read(spark, sf_dir, "documents").filter(F.col("lang").isin("en", "es", "de"))
    sent = docs.select(F.concat(F.lit("mono_"), "lang").alias("source"), F.explode(F.split("text", SENTENCE_END)).alias("s"))
    mono = sent.select("source", F.transform(F.filter(token_list(F.col("s")), lambda t: t.rlike("^[\\p{L}]")), word_form).alias("words"))
    posts = tokens.filter("split = 'train'").groupBy("corpus", "post_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "tok"))), lambda x: word_form(x["tok"])).alias("words"))
    return mono.unionByName(posts.select(F.concat(F.lit("switched_"), "corpus").alias("source"), "words")).filter(F.size("words") > 1)


def vocabulary(sents: DataFrame, min_count: int = 5) -> DataFrame:
    return sents.select(F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("n")).filter(F.col("n") >= min_count)


def pairs(sents: DataFrame, window: int = 5) -> DataFrame:
    """centre, context, n: neighbours within the window, counted."""
    each = sents.select("words", F.posexplode("words").alias("i", "centre"))
    lo, hi = F.greatest(F.col("i") - window, F.lit(0)), F.least(F.col("i") + window, F.size("words") - 1)
    near = each.select("i", "centre", "words", F.explode(F.sequence(lo, hi)).alias("j")).filter(F.col("i") != F.col("j"))
    return near.select("centre", F.get("words", F.col("j")).alias("context")).groupBy("centre", "context").agg(F.count("*").alias("n"))


def subwords(word: str, lo: int, hi: int, buckets: int) -> list[int]:
    marked = f"<{word}>"
    return [crc32(marked[i : i + n].encode()) % buckets for n in range(lo, hi + 1) for i in range(len(marked) - n + 1) if n < len(marked)]


@dataclass(frozen=True)
class SubwordSkipGram:
    dim: int = 300
    epochs: int = 250
    rate: float = 1e-3
    min_count: int = 5
    window: int = 5
    negatives: int = 5
    often: float = 1e-3  # words above this share of the text are passed over at random, the more frequent the more often
    lo: int = 3
    hi: int = 6
    buckets: int = 1 << 18
    batch: int = 256
    together: int = 4  # batches between two steps of the subwords
    noise: int = 128  # negatives that a batch shares
    max_vocab: int = 2_000_000
    seed: int = 11

    def fit(self, sents: DataFrame) -> Vectors:
        """Train; the vocabulary's size is checked, since it is broadcast with the parameters. ``sents`` is staged unless it says that it is read from a table."""
        spark, at_rest = sents.sparkSession, getattr(sents, "_at_rest", False)
        data = sents.select("words") if at_rest else staged(sents.select("words"), "sentences")
        rows = vocabulary(data, self.min_count).mapInArrow(self._spelt, "word string, n long, subs binary").orderBy("word").limit(self.max_vocab + 1).toArrow()
        if rows.num_rows > self.max_vocab:
            raise ValueError("the vocabulary is too large to broadcast; raise min_count")
        words, subs = rows["word"].to_pylist(), [np.frombuffer(x, np.int32) for x in rows["subs"].to_pylist()]
        share = rows["n"].to_numpy().astype(float)
        freq, share = share**0.75, share / max(1.0, share.sum())
        size = np.array([len(x) for x in subs], np.int64)
        used, flat = np.unique(np.concatenate(subs) if subs else np.zeros(0, np.int32), return_inverse=True)  # only rows that a word uses
        flat = flat.astype(np.uint16 if len(used) <= 1 << 16 else np.uint32)
        del rows, subs
        rng = np.random.default_rng(self.seed)
        inp, out = rng.uniform(-0.5, 0.5, (len(words) + len(used), self.dim)) / self.dim, np.zeros((len(words), self.dim))
        for epoch in range(self.epochs if words else 0):
            rate = self.rate * (1 - epoch / self.epochs)
            shared = spark.sparkContext.broadcast((pa.array(words, pa.string()), size, flat, freq / freq.sum(), share, inp.astype(np.float32), out.astype(np.float32), epoch, rate))
            got = session.staged(data.mapInArrow(self._epoch(shared), "key int, block int, data binary").groupBy("key", "block").applyInArrow(_sum, "key int, block int, data binary"), "sums")
            shared.destroy()
            for key, block, x in got.toLocalIterator():  # some blocks at a time
                new, own = np.frombuffer(x, np.float64).reshape(-1, self.dim + 1), (inp, out)[key]
                n = new[:, -1:]
                own[block * BLOCK : block * BLOCK + len(n)] += np.where(n > 0, new[:, :-1] / np.maximum(n, 1), 0.0)
            session.unstaged(got)
        if not at_rest:
            unstaged(data)
        return Vectors(self, {w: i for i, w in enumerate(words)}, {int(b): len(words) + i for i, b in enumerate(used)}, inp, flat, np.cumsum(size))

    def _spelt(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """word, n, and the word's subwords."""
        for b in batches:
            subs = [np.array(subwords(w, self.lo, self.hi, self.buckets), np.int32).tobytes() for w in b.column("word").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("word"), b.column("n"), pa.array(subs, pa.binary())], names=["word", "n", "subs"])

    def _epoch(self, shared) -> object:  # noqa: ANN001
        kinds = pa.schema([("key", pa.int32()), ("block", pa.int32()), ("data", pa.binary())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            words, size, parts, noise, share, inp, out, epoch, rate = shared.value
            keep = np.minimum(1.0, np.sqrt(self.often / share) + self.often / share)
            rng = np.random.default_rng([self.seed, epoch, TaskContext.get().partitionId()])
            a, b = inp.copy(), out.copy()
            na, nb = np.zeros(len(a)), np.zeros(len(b))
            cdf = np.cumsum(noise)
            first = np.cumsum(size) - size
            own, sub, ns = a[: len(size)], a[len(size) :], na[len(size) :]  # rows of words and of subwords
            for batch in batches:
                centre, context = self._near(batch.column("words"), words, keep, rng)
                order = rng.permutation(len(centre))
                for k in range(0, len(order), self.batch * self.together):
                    some = order[k : k + self.batch * self.together]
                    u, inv = np.unique(centre[some], return_inverse=True)
                    u = u[by := np.argsort(-size[u], kind="stable")]  # words of most subwords first
                    place = np.empty(len(by), np.int64)
                    place[by] = np.arange(len(by))
                    inv, n = place[inv], size[u]
                    vecs = own[u] + _falling_sums(sub, parts, first[u], n)  # a centre's subwords are summed once for some batches
                    moved = np.zeros_like(vecs)  # what each of its rows moves by
                    for j in range(0, len(some), self.batch):
                        self._learn(vecs, moved, n + 1, inv[j : j + self.batch], b, nb, context[some[j : j + self.batch]], cdf, rate, rng)
                    own[u] += moved
                    na[u] += 1
                    rows = parts[np.arange(n.sum()) + np.repeat(first[u] - np.cumsum(n) + n, n)]
                    rank = _sorted(rows)
                    start, m = _runs(rows[rank])
                    by = np.argsort(-m, kind="stable")
                    start, m = start[by], m[by]
                    at = rows[rank[start]]
                    sub[at] += _falling_sums(moved, np.repeat(np.arange(len(u)), n)[rank], start, m) / np.sqrt(m)[:, None].astype(np.float32)
                    ns[at] += m
            # rows weigh by their updates, so a partition that never saw a word doesn't hold it back
            for key, new, old, n in ((0, a, inp, na), (1, b, out, nb)):
                for k in range(0, len(n), BLOCK):
                    m = n[k : k + BLOCK, None]
                    if m.any():
                        x = np.concatenate([(new[k : k + BLOCK].astype(np.float64) - old[k : k + BLOCK]) * m, m], axis=1)
                        yield pa.RecordBatch.from_arrays([pa.array([key], pa.int32()), pa.array([k // BLOCK], pa.int32()), pa.array([x.tobytes()], pa.binary())], schema=kinds)

        return run

    def _learn(self, vecs: np.ndarray, moved: np.ndarray, n: np.ndarray, c: np.ndarray, b: np.ndarray, nb: np.ndarray, context: np.ndarray, cdf: np.ndarray, rate: float, rng: np.random.Generator) -> None:
        """A step of (centre, context) pairs; every pair is held against all negatives of the batch, which weigh as ``negatives`` of a pair's own."""
        h, v = vecs[c], b[context]
        noise = np.minimum(np.searchsorted(cdf, rng.random(self.noise)), len(cdf) - 1)
        w = b[noise]
        good = _sigmoid(np.einsum("ij,ij->i", h, v)) - 1
        bad = _sigmoid(h @ w.T) * np.float32(self.negatives / self.noise)
        dh = good[:, None] * v + bad @ w
        own = np.concatenate([good[:, None] * h, bad.T @ h])
        times = np.full(len(own), self.negatives * len(c) / self.noise)
        times[: len(c)] = 1
        _step(b, nb, np.concatenate([context, noise]), own, rate, times)
        order = np.argsort(c, kind="stable")
        start, m = _runs(c[order])
        du = np.add.reduceat(dh[order], start, axis=0) * (-rate / np.sqrt(m))[:, None].astype(np.float32)
        at = c[order[start]]
        moved[at] += du
        vecs[at] += du * n[at, None].astype(np.float32)

    def _near(self, words: pa.Array, known: pa.Array, keep: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
        """Ids of (centre, context) pairs of many sentences, each centre with a reach of its own."""
        ids = pc.fill_null(pc.index_in(words.flatten(), value_set=known), -1).to_numpy(zero_copy_only=False).astype(np.int64)
        own = (ids >= 0) & (rng.random(len(ids)) < keep[np.maximum(ids, 0)]) if len(keep) else np.zeros(len(ids), bool)
        sent, ids = pc.list_parent_indices(words).to_numpy(zero_copy_only=False)[own], ids[own]
        reach = rng.integers(1, self.window + 1, len(ids))
        centre, context = [], []
        for k in range(1, self.window + 1):
            same = sent[k:] == sent[:-k]
            left, right = np.nonzero(same & (reach[:-k] >= k))[0], np.nonzero(same & (reach[k:] >= k))[0]
            centre += [ids[left], ids[right + k]]
            context += [ids[left + k], ids[right]]
        return np.concatenate(centre), np.concatenate(context)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    x = 0.5 * x
    np.tanh(x, out=x)
    x += 1.0
    x *= 0.5
    return x


def _runs(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where runs of equal sorted rows begin, and their lengths."""
    start = np.nonzero(np.concatenate([[True], rows[1:] != rows[:-1]]))[0]
    return start, np.diff(np.append(start, len(rows)))


def _sorted(rows: np.ndarray) -> np.ndarray:
    """Stable order of unsigned numbers; numpy sorts 16 bits at once by counting."""
    order = np.argsort(rows.astype(np.uint16), kind="stable")
    return order if rows.dtype == np.uint16 else order[np.argsort((rows[order] >> 16).astype(np.uint16), kind="stable")]


def _falling_sums(table: np.ndarray, rows: np.ndarray, start: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Sums of ``table[rows[s : s + n]]`` for runs of falling length: the k-th rows of all runs are added at once."""
    out = np.zeros((len(n), table.shape[1]), table.dtype)
    left = np.searchsorted(-n, -np.arange(1, n[0] + 1 if len(n) else 1), side="right")  # runs with a k-th row
    for k, m in enumerate(left):
        if m < 16:  # what few long runs still have
            for i in range(m):
                out[i] += table[rows[start[i] + k : start[i] + n[i]]].sum(axis=0)
            break
        out[:m] += table[rows[start[:m] + k]]
    return out


def _step(table: np.ndarray, updates: np.ndarray, rows: np.ndarray, gradient: np.ndarray, rate: float, times: np.ndarray | None = None) -> None:
    """Gradients summed by row; a row that occurs n times in a batch (``times``: in each row of it) goes sqrt(n) steps of its mean gradient."""
    order = np.argsort(rows, kind="stable")
    start, n = _runs(rows[order])
    if times is not None:
        n = np.add.reduceat(times[order], start)
    at = rows[order[start]]
    table[at] -= np.add.reduceat(gradient[order], start, axis=0) * (rate / np.sqrt(np.maximum(n, 1)))[:, None].astype(np.float32)
    updates[at] += n


def _sum(t: pa.Table) -> pa.Table:
    x = sum(np.frombuffer(v.as_buffer(), np.float64) for v in t.column("data"))
    return t.slice(0, 1).set_column(t.column_names.index("data"), "data", pa.array([x.tobytes()], pa.binary()))


@dataclass
class Vectors:
    config: SubwordSkipGram
    index: dict[str, int]
    buckets: dict[int, int]
    inp: np.ndarray
    subs: np.ndarray  # subwords of all words, end to end
    ends: np.ndarray

    def vector(self, word: str) -> np.ndarray:
        """The word's vector; an unknown word is composed of the subwords that training saw, else zero."""
        if word in self.index:
            i = self.index[word]
            own = self.subs[self.ends[i - 1] if i else 0 : self.ends[i]].astype(np.int64)
            return self.inp[np.append(i, own + len(self.index))].sum(axis=0)
        rows = [self.buckets[b] for b in subwords(word, self.config.lo, self.config.hi, self.config.buckets) if b in self.buckets]
        return self.inp[rows].sum(axis=0) if rows else np.zeros(self.inp.shape[1])

    def frame(self, spark: SparkSession) -> DataFrame:
        flat = np.empty((len(self.index), self.inp.shape[1]))
        for i, w in enumerate(self.index):
            flat[i] = self.vector(w)
        vec = pa.ListArray.from_arrays(pa.array(np.arange(0, flat.size + 1, flat.shape[1]), pa.int32()), pa.array(flat.ravel()))
        return spark.createDataFrame(pa.table({"word": pa.array(list(self.index), pa.string()), "vec": vec}), "word string, vec array<double>")


def cosine(a: F.Column, b: F.Column) -> F.Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def neighbours(vectors: DataFrame, word: str, k: int = 10) -> DataFrame:
    """The ``k`` nearest words by cosine; the one query vector is broadcast."""
    q = vectors.filter(F.col("word") == word).limit(1).select(F.col("vec").alias("q"))
    return vectors.filter(F.col("word") != word).join(F.broadcast(q), F.lit(True)).select("word", cosine(F.col("vec"), F.col("q")).alias("cosine")).orderBy(F.desc("cosine"), "word").limit(k)
