"""Linear-chain conditional random field: kernel, training, decoding.

Score of a path: the emissions of its labels plus the transitions between them;
no start or stop scores. Features are 64-bit hashes made in the JVM; the ids are
places in the sorted list of the kept hashes, so encoding a post in a worker is
one search, and the list is broadcast behind a check of its size (hash buckets
take its place beyond that). Training sums gradient blocks over partitions; one
L-BFGS step a round runs on the driver on the weight vector alone.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.functions.labels import LABELS
from switchlab.session import no_files_left, staged, unstaged

from . import features as feats

# ---------------------------------------------------------------- kernel


def log_sum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return np.squeeze(top, axis) + np.log(np.exp(x - top).sum(axis=axis))


@dataclass
class Sequences:
    """Encoded posts laid end to end: feature ids, features per token, tokens per post, gold labels."""

    ids: np.ndarray
    counts: np.ndarray
    lengths: np.ndarray
    gold: np.ndarray

    def emissions(self, w: np.ndarray) -> np.ndarray:
        out = np.zeros((len(self.counts), w.shape[1]))
        full = np.nonzero(self.counts)[0]
        if len(full):
            at = (np.cumsum(self.counts) - self.counts)[full]
            out[full] = np.add.reduceat(w[self.ids], at, axis=0)
        return out


def steps(lengths: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Posts by falling length, and for each time the token rows of the posts that are long enough."""
    order = np.argsort(-lengths, kind="stable")
    start = (np.cumsum(lengths) - lengths)[order]
    size = lengths[order]
    return order, [start[: int((size > t).sum())] + t for t in range(int(size[0]) if len(size) else 0)]


def forward(e: np.ndarray, a: np.ndarray, rows: list[np.ndarray]) -> np.ndarray:
    alpha = e.copy()
    for t in range(1, len(rows)):
        alpha[rows[t]] += log_sum(alpha[rows[t] - 1][:, :, None] + a[None], 1)
    return alpha


def backward(e: np.ndarray, a: np.ndarray, rows: list[np.ndarray]) -> np.ndarray:
    beta = np.zeros_like(e)
    for t in range(len(rows) - 1, 0, -1):
        beta[rows[t] - 1] = log_sum(a[None] + (e[rows[t]] + beta[rows[t]])[:, None, :], 2)
    return beta


def log_partition(e: np.ndarray, a: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """log Z of each post."""
    order, rows = steps(lengths)
    alpha = forward(e, a, rows)
    return log_sum(alpha[np.cumsum(lengths) - 1], 1)


def marginals(e: np.ndarray, a: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    _, rows = steps(lengths)
    both = forward(e, a, rows) + backward(e, a, rows)
    return np.exp(both - log_sum(both, 1)[:, None])


def viterbi(e: np.ndarray, a: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Best label of each token; ties go to the lowest label."""
    _, rows = steps(lengths)
    score, back = e.copy(), np.zeros(e.shape, np.int64)
    for t in range(1, len(rows)):
        via = score[rows[t] - 1][:, :, None] + a[None]
        back[rows[t]] = via.argmax(axis=1)
        score[rows[t]] += via.max(axis=1)
    best = np.zeros(len(e), np.int64)
    last = np.cumsum(lengths) - 1
    best[last] = score[last].argmax(axis=1)
    for t in range(len(rows) - 1, 0, -1):
        r = rows[t]
        best[r - 1] = back[r, best[r]]
    return best


def loss_and_gradient(s: Sequences, w: np.ndarray, a: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Negative log-likelihood and its gradient by state and transition weights."""
    k = a.shape[0]
    if not len(s.lengths):
        return 0.0, np.zeros_like(w), np.zeros_like(a)
    e = s.emissions(w)
    _, rows = steps(s.lengths)
    alpha, beta = forward(e, a, rows), backward(e, a, rows)
    last = np.cumsum(s.lengths) - 1
    z = log_sum(alpha[last], 1)
    zt = np.repeat(z, s.lengths)
    p = np.exp(alpha + beta - zt[:, None])
    follows = np.ones(len(e), bool)
    follows[last - s.lengths + 1] = False
    at = np.nonzero(follows)[0]
    pair = np.zeros((k, k))
    for c in range(0, len(at), 4096):
        r = at[c : c + 4096]
        pair += np.exp(alpha[r - 1][:, :, None] + a[None] + (e[r] + beta[r])[:, None, :] - zt[r][:, None, None]).sum(axis=0)
    value = z.sum() - e[np.arange(len(e)), s.gold].sum() - a[s.gold[at - 1], s.gold[at]].sum()
    np.add.at(pair, (s.gold[at - 1], s.gold[at]), -1.0)
    p[np.arange(len(e)), s.gold] -= 1.0
    g = np.empty_like(w)
    spread = np.repeat(np.arange(len(e)), s.counts)
    for y in range(k):
        g[:, y] = np.bincount(s.ids, p[spread, y], len(w))
    return float(value), g, pair


def lbfgs(fun: Callable[[np.ndarray], tuple[float, np.ndarray]], x: np.ndarray, evaluations: int = 100, history: int = 10, tolerance: float = 1e-5) -> tuple[np.ndarray, list[float]]:
    """Minimise by limited-memory BFGS with backtracking; one call of ``fun`` a trial point."""
    f, g = fun(x)
    trace, used = [f], 1
    ss: list[np.ndarray] = []
    ys: list[np.ndarray] = []
    while used < evaluations:
        q, al = g.copy(), []
        for s, y in zip(reversed(ss), reversed(ys), strict=True):
            c = s.dot(q) / s.dot(y)
            al.append(c)
            q -= c * y
        q *= ss[-1].dot(ys[-1]) / ys[-1].dot(ys[-1]) if ss else 1.0 / max(1.0, np.abs(g).sum())
        for s, y, c in zip(ss, ys, reversed(al), strict=True):
            q += (c - y.dot(q) / s.dot(y)) * s
        slope, step, moved = -q.dot(g), 1.0, False
        while used < evaluations:
            new = x - step * q
            fn, gn = fun(new)
            used += 1
            if fn <= f + 1e-4 * step * slope:
                moved = True
                break
            step *= 0.5
        if not moved:
            break
        s, y = new - x, gn - g
        if s.dot(y) > 1e-10:
            ss, ys = [*ss, s][-history:], [*ys, y][-history:]
        done = abs(f - fn) <= tolerance * max(1.0, abs(fn))
        x, f, g = new, fn, gn
        trace.append(f)
        if done:
            break
    return x, trace


@dataclass(frozen=True)
class CRFConfig:
    spec: feats.FeatureSpec = field(default_factory=feats.FeatureSpec)
    variance: float = 10.0
    evaluations: int = 100
    tolerance: float = 1e-5
    labels: tuple[str, ...] = LABELS
    max_features: int = 20_000_000  # beyond it, 2**bits hash buckets
    bits: int = 22
    block: int = 1 << 16


def fit_local(s: Sequences, n_features: int, k: int, variance: float, evaluations: int, tolerance: float = 1e-5) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """Training in one process, for a bounded sample."""
    def fun(x: np.ndarray) -> tuple[float, np.ndarray]:
        v, g, p = loss_and_gradient(s, x[: n_features * k].reshape(-1, k), x[n_features * k :].reshape(k, k))
        return v + x.dot(x) / (2 * variance), np.concatenate([g.ravel(), p.ravel()]) + x / variance

    x, trace = lbfgs(fun, np.zeros(n_features * k + k * k), evaluations, tolerance=tolerance)
    return x[: n_features * k].reshape(-1, k), x[n_features * k :].reshape(k, k), trace


# ---------------------------------------------------------------- encoding


def nested_features(tokens: DataFrame, spec: feats.FeatureSpec, extra: tuple[str, ...] = ()) -> DataFrame:
    """corpus, post_id, split, seq and ``feats`` per post. One exchange by post."""
    cols = ["pos", "tok", "gold", *extra]
    seq = F.array_sort(F.collect_list(F.struct(*cols)))
    posts = tokens.groupBy("corpus", "post_id", "split").agg(seq.alias("seq"))
    return feats.extract(posts, spec, extra)


def hashed(featured: DataFrame, labels: tuple[str, ...] = LABELS) -> DataFrame:
    """corpus, post_id, split, pos, gold (label index), n (features per token), h (their hashes, flat)."""
    at = F.create_map(*[x for i, label in enumerate(labels) for x in (F.lit(label), F.lit(i))])
    return featured.select(
        "corpus", "post_id", "split", F.transform("seq", lambda t: t["pos"]).alias("pos"), F.transform("seq", lambda t: at[t["gold"]]).alias("gold"),
        F.transform("feats", lambda f: F.size(f)).alias("n"), F.transform(F.flatten("feats"), lambda f: F.xxhash64(f)).alias("h"),
    )


def kept_hashes(featured: DataFrame, spec: feats.FeatureSpec) -> DataFrame:
    """Hashes of the training part's features: n-grams at ``min_count`` or more, the others all."""
    each = featured.filter("split = 'train'").select(F.explode(F.flatten("feats")).alias("f")).groupBy("f").agg(F.count("*").alias("n"))
    return each.filter((F.col("n") >= spec.min_count) | ~F.col("f").rlike("^(?:c[+-][0-9]:)?g=")).select(F.xxhash64("f").alias("h"), "f", "n")


def encode_arrays(n: list, h: list, keep: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Feature ids and counts per token: hashes that ``keep`` (sorted) has."""
    counts = np.concatenate([np.asarray(x, np.int64) for x in n]) if n else np.zeros(0, np.int64)
    hashes = np.concatenate([np.asarray(x, np.int64) for x in h]) if h else np.zeros(0, np.int64)
    if not len(keep):
        return np.zeros(0, np.int64), np.zeros(len(counts), np.int64)
    at = np.minimum(np.searchsorted(keep, hashes), len(keep) - 1)
    ok = keep[at] == hashes
    token = np.repeat(np.arange(len(counts)), counts)
    return at[ok], np.bincount(token[ok], minlength=len(counts))


def sequences(table: pa.Table | pa.RecordBatch, keep: np.ndarray) -> Sequences:
    ids, counts = encode_arrays(table.column("n").to_pylist(), table.column("h").to_pylist(), keep)
    gold = table.column("gold").to_pylist()
    return Sequences(ids, counts, np.array([len(g) for g in gold], np.int64), np.concatenate([np.asarray(g, np.int64) for g in gold]) if gold else np.zeros(0, np.int64))


# ---------------------------------------------------------------- distributed training


@dataclass
class CRFModel:
    keep: np.ndarray  # sorted feature hashes
    w: np.ndarray
    a: np.ndarray
    labels: tuple[str, ...]
    trace: list[float]

    def predict(self, encoded: DataFrame) -> DataFrame:
        """corpus, post_id, pos, gold, pred, split; the model is broadcast once (its size is that of the weights)."""
        spark = encoded.sparkSession
        shared = spark.sparkContext.broadcast((self.keep, self.w, self.a, self.labels))
        kinds = pa.schema([("corpus", pa.string()), ("post_id", pa.int64()), ("pos", pa.int32()), ("gold", pa.string()), ("pred", pa.string()), ("split", pa.string())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            keep, w, a, labels = shared.value
            name = np.array(labels, object)
            for b in batches:
                s = sequences(b, keep)
                if not len(s.lengths):
                    continue
                best = viterbi(s.emissions(w), a, s.lengths)
                rep = lambda c: [v for v, n in zip(b.column(c).to_pylist(), s.lengths, strict=True) for _ in range(n)]
                pos = [p for x in b.column("pos").to_pylist() for p in x]
                yield pa.RecordBatch.from_arrays([pa.array(rep("corpus")), pa.array(rep("post_id"), pa.int64()), pa.array(pos, pa.int32()), pa.array(name[s.gold].tolist()), pa.array(name[best].tolist()), pa.array(rep("split"))], schema=kinds)

        return encoded.mapInArrow(run, "corpus string, post_id long, pos int, gold string, pred string, split string")

    def transitions(self, spark: SparkSession) -> DataFrame:
        rows = [(x, y, float(self.a[i, j])) for i, x in enumerate(self.labels) for j, y in enumerate(self.labels)]
        return spark.createDataFrame(rows, "from_label string, to_label string, weight double")

    def top_transitions(self, spark: SparkSession, k: int = 10) -> DataFrame:
        return self.transitions(spark).orderBy(F.desc("weight"), "from_label", "to_label").limit(k)

    def state_weights(self, spark: SparkSession, names: DataFrame) -> DataFrame:
        """feature, label, weight by the names of the kept hashes."""
        rows = spark.createDataFrame([(int(h), *map(float, w)) for h, w in zip(self.keep, self.w, strict=True)], "h2 long, " + ", ".join(f"`{x}` double" for x in self.labels))
        wide = names.join(rows, names.h == rows.h2)
        return wide.select(F.col("f").alias("feature"), F.explode(F.map_from_arrays(F.array(*[F.lit(x) for x in self.labels]), F.array(*[F.col(f"`{x}`") for x in self.labels]))).alias("label", "weight"))

    def save(self, spark: SparkSession, path: str) -> None:
        """Weights as Parquet: one row a feature hash, one a transition source."""
        rows = [(int(h), w.tolist()) for h, w in zip(self.keep, self.w, strict=True)]
        spark.createDataFrame(rows, "hash long, weights array<double>").write.parquet(f"{path}/state")
        spark.createDataFrame([(i, x, r.tolist()) for i, (x, r) in enumerate(zip(self.labels, self.a, strict=True))], "id int, label string, weights array<double>").write.parquet(f"{path}/transition")


def load_model(spark: SparkSession, path: str) -> CRFModel:
    state = spark.read.parquet(f"{path}/state").orderBy("hash").collect()
    tr = spark.read.parquet(f"{path}/transition").orderBy("id").collect()
    return CRFModel(np.array([r["hash"] for r in state], np.int64), np.array([r["weights"] for r in state]).reshape(len(state), len(tr)), np.array([r["weights"] for r in tr]), tuple(r["label"] for r in tr), [])


def _gradient(shared, block: int) -> object:  # noqa: ANN001
    kinds = pa.schema([("block", pa.int32()), ("data", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep, w, a = shared.value
        total = None
        for b in batches:
            v, g, p = loss_and_gradient(sequences(b, keep), w, a)
            flat = np.concatenate([[v], p.ravel(), g.ravel()])
            total = flat if total is None else total + flat
        if total is not None:
            starts = range(0, len(total), block)
            yield pa.RecordBatch.from_arrays([pa.array(range(len(starts)), pa.int32()), pa.array([total[s : s + block].tobytes() for s in starts], pa.binary())], schema=kinds)

    return run


def _add_blocks(table: pa.Table) -> pa.Table:
    data = sum(np.frombuffer(x, np.float64) for x in table.column("data").to_pylist())
    return pa.table({"block": pa.array([table.column("block")[0].as_py()], pa.int32()), "data": pa.array([data.tobytes()], pa.binary())})


def fit(encoded: DataFrame, names: DataFrame, cfg: CRFConfig) -> CRFModel:
    """Train on the ``train`` rows of ``encoded``: a job a trial point, blocks summed on the executors."""
    spark = encoded.sparkSession
    names = names.select("h").distinct()
    count = names.count()
    if count > cfg.max_features:
        raise ValueError(f"{count} features; encode with hash buckets (at most {cfg.max_features} hashes are broadcast)")
    keep = np.sort(np.array([r["h"] for r in names.collect()], np.int64))
    train, k, n = staged(encoded.filter("split = 'train'"), "crf-train"), len(cfg.labels), len(keep)

    def fun(x: np.ndarray) -> tuple[float, np.ndarray]:
        shared = spark.sparkContext.broadcast((keep, x[: n * k].reshape(n, k), x[n * k :].reshape(k, k)))
        with no_files_left(spark):
            parts = train.mapInArrow(_gradient(shared, cfg.block), "block int, data binary").groupBy("block").applyInArrow(_add_blocks, "block int, data binary").collect()
        shared.destroy()
        flat = np.concatenate([np.frombuffer(r["data"], np.float64) for r in sorted(parts, key=lambda r: r["block"])])
        g = np.concatenate([flat[1 + k * k :], flat[1 : 1 + k * k]])
        return flat[0] + x.dot(x) / (2 * cfg.variance), g + x / cfg.variance

    x, trace = lbfgs(fun, np.zeros(n * k + k * k), cfg.evaluations, tolerance=cfg.tolerance)
    unstaged(train)
    return CRFModel(keep, x[: n * k].reshape(n, k), x[n * k :].reshape(k, k), cfg.labels, trace)


# ---------------------------------------------------------------- in the JVM, with fixed weights


def emissions_join(encoded: DataFrame, weights: DataFrame, how: str = "join") -> DataFrame:
    """post_id, pos, label, score: sums of (feature, label, w) over exploded (post_id, pos, feature).

    ``join`` exchanges by feature, for weights that can't be broadcast; ``broadcast`` ships them.
    """
    w = weights.select(F.col("feature").alias("f2"), "label", "w")
    j = encoded.join(F.broadcast(w) if how == "broadcast" else w, F.col("feature") == F.col("f2"))
    return j.groupBy("post_id", "pos", "label").agg(F.sum("w").alias("score"))


def _matrix(a: list[list[float]]) -> Column:
    return F.array(*[F.array(*[F.lit(float(x)) for x in row]) for row in a])


def viterbi_column(e: Column, a: list[list[float]]) -> Column:
    """Best labels (from 0) of an ``array<array<double>>`` of emissions by a fold with back pointers; ties to the lowest."""
    k = len(a)
    down = [F.array(*[F.lit(float(a[x][y])) for x in range(k)]) for y in range(k)]  # scores into y

    def step(acc: Column, row: Column) -> Column:
        via = [F.zip_with(acc["score"], down[y], lambda s, t: s + t) for y in range(k)]
        score = F.array(*[F.array_max(via[y]) + F.get(row, F.lit(y)) for y in range(k)])
        back = F.array(*[(F.array_position(via[y], F.array_max(via[y])) - 1).cast("int") for y in range(k)])
        return F.struct(score.alias("score"), F.concat(acc["back"], F.array(back)).alias("back"))

    start = F.struct(F.get(e, F.lit(0)).alias("score"), F.array().cast("array<array<int>>").alias("back"))
    folded = F.aggregate(F.slice(e, 2, F.greatest(F.size(e) - 1, F.lit(0))), start, step)
    last = (F.array_position(folded["score"], F.array_max(folded["score"])) - 1).cast("int")
    return F.reverse(F.aggregate(F.reverse(folded["back"]), F.array(last), lambda acc, b: F.concat(acc, F.array(F.get(b, F.element_at(acc, -1))))))


def log_z_column(e: Column, a: list[list[float]]) -> Column:
    """log of the sum over all paths, by the forward fold."""
    k = len(a)
    down = [F.array(*[F.lit(float(a[x][y])) for x in range(k)]) for y in range(k)]

    def lse(xs: Column) -> Column:
        top = F.array_max(xs)
        return top + F.log(F.aggregate(xs, F.lit(0.0), lambda s, x: s + F.exp(x - top)))

    step = lambda acc, row: F.array(*[lse(F.zip_with(acc, down[y], lambda s, t: s + t)) + F.get(row, F.lit(y)) for y in range(k)])
    return lse(F.aggregate(F.slice(e, 2, F.greatest(F.size(e) - 1, F.lit(0))), F.get(e, F.lit(0)), step))


# ---------------------------------------------------------------- count-initialised model


def count_weights(tokens: DataFrame, alpha: float = 1.0) -> tuple[DataFrame, DataFrame]:
    """Fixed weights from training counts: log P(word | label) per word form, log P(label | label before) per pair, both smoothed."""
    from pyspark.sql import Window

    train = tokens.filter("split = 'train'").withColumn("word", F.lower("tok"))
    n = train.groupBy("corpus", "gold").agg(F.count("*").alias("n"))
    v = train.groupBy("corpus").agg(F.countDistinct("word").alias("v"))
    c = train.groupBy("corpus", "word", "gold").agg(F.count("*").alias("c"))
    words = c.join(n, ["corpus", "gold"]).join(v, "corpus").select("corpus", "word", "gold", F.log((F.col("c") + alpha) / (F.col("n") + alpha * (F.col("v") + 1))).alias("w"))
    steps_ = train.withColumn("before", F.lag("gold").over(Window.partitionBy("corpus", "post_id").orderBy("pos"))).filter("before is not null")
    pairs = steps_.groupBy("corpus", "before", "gold").agg(F.count("*").alias("c"))
    totals = pairs.groupBy("corpus", "before").agg(F.sum("c").alias("t"))
    k = n.groupBy("corpus").agg(F.count("*").alias("k"))
    moves = pairs.join(totals, ["corpus", "before"]).join(k, "corpus").select("corpus", "before", "gold", F.log((F.col("c") + alpha) / (F.col("t") + alpha * F.col("k"))).alias("w"))
    return words, moves


def count_decode(tokens: DataFrame, labels: tuple[str, ...] = LABELS, alpha: float = 1.0, places: int = 6) -> DataFrame:
    """corpus, post_id, pos, pred of the test posts: best paths under the count weights, rounded to ``places``.

    Emissions are log P(word | label), a word that a label lacks having the label's
    smoothed weight; moves are log P(label | label before). The labels of a corpus
    are those of its training posts. One word join and one post exchange; the
    moves and the label totals (at most labels squared numbers a corpus) pass the
    driver as constants of the plan.
    """
    words, moves = count_weights(tokens, alpha)
    train = tokens.filter("split = 'train'").withColumn("word", F.lower("tok"))
    n = train.groupBy("corpus", "gold").agg(F.count("*").alias("n")).join(train.groupBy("corpus").agg(F.countDistinct("word").alias("v")), "corpus")
    unseen = {(r["corpus"], r["gold"]): r["w"] for r in n.select("corpus", "gold", F.round(F.log(F.lit(alpha) / (F.col("n") + alpha * (F.col("v") + 1))), places).alias("w")).collect()}
    totals = moves.select("corpus", "before", "gold", F.round("w", places).alias("w")).collect()
    counts = train.withColumn("before", F.lag("gold").over(_in_post())).filter("before IS NOT NULL").groupBy("corpus", "before").agg(F.count("*").alias("t"))
    k = {c: sum(x == c for x, _ in unseen) for c, _ in unseen}
    left = {(r["corpus"], r["before"]): r["t"] for r in counts.collect()}
    seen = {(r["corpus"], r["before"], r["gold"]): r["w"] for r in totals}
    out = None
    for corpus in sorted(k):
        own = [x for x in labels if (corpus, x) in unseen]
        a = [[seen.get((corpus, x, y), round(math.log(alpha / (left.get((corpus, x), 0) + alpha * k[corpus])), places)) for y in own] for x in own]
        by_word = words.filter(F.col("corpus") == corpus).groupBy("word").agg(*[F.max(F.when(F.col("gold") == x, F.round("w", places))).alias(f"w{i}") for i, x in enumerate(own)])
        test = tokens.filter((F.col("corpus") == corpus) & (F.col("split") == "test")).select("post_id", "pos", F.lower("tok").alias("word")).join(by_word, "word", "left")
        score = F.array(*[F.coalesce(f"w{i}", F.lit(unseen[corpus, x])) for i, x in enumerate(own)])
        rows = test.groupBy("post_id").agg(F.array_sort(F.collect_list(F.struct("pos", score.alias("e")))).alias("x"))
        best = rows.select("post_id", F.transform("x", lambda v: v["pos"]).alias("pos"), viterbi_column(F.transform("x", lambda v: v["e"]), a).alias("y"))
        each = best.select("post_id", F.explode(F.arrays_zip("pos", "y")).alias("x"))
        got = each.select(F.lit(corpus).alias("corpus"), "post_id", "x.pos", F.get(F.array(*[F.lit(x) for x in own]), F.col("x.y")).alias("pred"))
        out = got if out is None else out.unionByName(got)
    return out if out is not None else tokens.limit(0).select("corpus", "post_id", "pos", F.col("gold").alias("pred"))


def _in_post():  # noqa: ANN202
    from pyspark.sql import Window

    return Window.partitionBy("corpus", "post_id").orderBy("pos")


__all__ = ["CRFConfig", "CRFModel", "Sequences", "count_decode", "count_weights", "fit", "fit_local", "load_model"]
