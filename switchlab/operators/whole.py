"""Cells that learn from all training posts of their corpus and stop early by all its development posts.

Posts lie in parts of bounded size. A round of a network is one job: each part
takes the parameters, says how many development tokens they label rightly, goes
on through its training posts with Adam, and what the parts have learnt is
averaged (word rows by their updates, the rest by posts, Adam's moments alike).
A corpus of one part runs all its rounds in one task. Word rows stay in tables
and are joined to the parts that have the word, in training and in labelling;
the driver holds what doesn't grow with the words. CRF cells are trained by
``crf.fit``.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator, Sequence
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.functions.labels import LABELS
from switchlab.session import staged, unstaged

from . import crf, nn
from . import experiments as X

#: posts a part
PART = 4096
STATE = "cell int, word string, times double, right long, total long, data binary"
_KINDS = pa.schema([("cell", pa.int32()), ("word", pa.string()), ("times", pa.float64()), ("right", pa.int64()), ("total", pa.int64()), ("data", pa.binary())])
Key = tuple[str, str, int, int]


def parted(posts: DataFrame, size: int) -> tuple[DataFrame, dict[str, int]]:
    """``posts`` with the number of their part, and how many parts each corpus has."""
    parts = {r["corpus"]: -(-r["count"] // size) for r in posts.groupBy("corpus").count().collect()}
    many = F.create_map(*[x for c, n in sorted(parts.items()) for x in (F.lit(c), F.lit(n))]) if parts else F.create_map(F.lit(""), F.lit(1))
    return posts.withColumn("part", F.pmod(F.xxhash64("post_id"), many[F.col("corpus")]).cast("int")), parts


def words_of(own: DataFrame) -> DataFrame:
    """corpus, part, word: the distinct words of each part, in the networks' spelling."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = sorted({(c, p, t.lower()) for c, p, row in zip(*(b.column(x).to_pylist() for x in ("corpus", "part", "toks")), strict=True) for t in {*row, *X.masked([row], True)[0]}})
            yield pa.RecordBatch.from_arrays([pa.array([g[i] for g in got], t) for i, t in enumerate((pa.string(), pa.int32(), pa.string()))], names=["corpus", "part", "word"])

    return own.select("corpus", "part", "toks").mapInArrow(run, "corpus string, part int, word string").distinct()


def letters_of(own: DataFrame) -> dict[tuple[str, bool], dict[str, int]]:
    """Numbers of the letters in the training posts of each corpus, and of its half."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = sorted({(c, h, x) for c, h, row in zip(*(b.column(x).to_pylist() for x in ("corpus", "half", "toks")), strict=True) for t in X.masked([row], True)[0] for x in t})
            yield pa.RecordBatch.from_arrays([pa.array([g[i] for g in got], t) for i, t in enumerate((pa.string(), pa.bool_(), pa.string()))], names=["corpus", "half", "x"])

    rows = own.filter("split = 'train'").select("corpus", "half", "toks").mapInArrow(run, "corpus string, half boolean, x string").groupBy("corpus", "x").agg(F.max("half").alias("half")).collect()
    pick = lambda c, half: sorted(r["x"] for r in rows if r["corpus"] == c and (r["half"] or not half))
    return {(c, half): {x: i + 2 for i, x in enumerate(pick(c, half))} for c in {r["corpus"] for r in rows} for half in (False, True)}


def first_rows(need: DataFrame, vectors: dict) -> DataFrame:
    """corpus, word, data, n, total, squares: each word's vector and its sums."""
    shared = need.sparkSession.sparkContext.broadcast(vectors)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = [np.asarray(shared.value[c].vector(w), np.float32) for c, w in zip(b.column("corpus").to_pylist(), b.column("word").to_pylist(), strict=True)]
            sums = [pa.array([float(f(v.astype(np.float64))) for v in x], pa.float64()) for f in (np.size, np.sum, lambda v: v @ v)]
            yield pa.RecordBatch.from_arrays([b.column("corpus"), b.column("word"), pa.array([v.tobytes() for v in x], pa.binary()), *sums], names=["corpus", "word", "data", "n", "total", "squares"])

    return need.select("corpus", "word").distinct().mapInArrow(run, "corpus string, word string, data binary, n double, total double, squares double")


def blank(key: Key, s: X.Sample, letters: dict, dim: int, scale: float) -> X.NetCell:
    """A network before its first round, without word rows."""
    corpus, system, _, context = key
    name = system.removeprefix("half_")
    if name.startswith("blstm"):
        cfg = X.blstm_config(s, **X.BLSTM_KINDS.get(name, {}))
        cell = X.NetCell("blstm", cfg, nn.single(nn.blstm_params(np.zeros((2, dim)), cfg)), {}, scale, {})
    else:
        own = letters[corpus, system.startswith("half_")]
        cfg = X.wordchar_config(s, context or 2, X.WORDCHAR_KINDS.get(name, "both"))
        cell = X.NetCell("wordchar", cfg, nn.single(nn.wordchar_params(np.zeros((2, dim)), len(own) + 2, cfg)), {}, scale, own)
    cell.p.pop("emb", None)
    return cell


def with_rows(cell: X.NetCell, words: Sequence[str], rows: np.ndarray) -> X.NetCell:
    """The network with rows for the words of a part."""
    if cell.kind == "wordchar" and cell.cfg.parts == "char":
        return X.NetCell(cell.kind, cell.cfg, dict(cell.p), {}, cell.scale, cell.letters)
    p = {**cell.p, "emb": np.concatenate([np.zeros((2, rows.shape[1]), np.float32), rows])}
    return X.NetCell(cell.kind, cell.cfg, p, {w: i + 2 for i, w in enumerate(words)}, cell.scale, cell.letters)


def _start(cell: X.NetCell, words: Sequence[str], rows: np.ndarray) -> np.ndarray:
    """First rows; words without a vector differ, too."""
    noise = np.stack([np.random.default_rng([3, crc32(w.encode())]).normal(0, 1, rows.shape[1]) for w in words]) if len(words) else np.zeros(rows.shape)
    return (0.1 * noise if getattr(cell.cfg, "init", "") == "random" else rows * cell.scale + 0.02 * noise).astype(np.float32)


def _flat(p: nn.Params) -> np.ndarray:
    return np.concatenate([np.asarray(p[k], np.float32).ravel() for k in sorted(p) if k != "emb"])


def _shaped(x: np.ndarray, like: nn.Params) -> nn.Params:
    out, at = {}, 0
    for k in sorted(like):
        if k != "emb":
            out[k] = x[at : at + like[k].size].reshape(like[k].shape).copy()
            at += like[k].size
    return out


def _round(shared, epoch: int, rounds: int) -> object:  # noqa: ANN001
    """Of a part: how the parameters label its development posts, and what a round (or ``rounds`` of a lone part) makes of them."""

    def run(key: tuple, posts: pa.Table, rows: pa.Table) -> pa.Table:
        number = key[0].as_py()
        (_, system, _, _), cell, m, v, t = shared.value[number]
        pdf = posts.to_pandas().sort_values(["split", "post_id"], ignore_index=True)
        if system.startswith("half_"):
            pdf = pdf[(pdf["split"] != "train") | pdf["half"]].reset_index(drop=True)
        rows = rows.sort_by("word")
        words = rows["word"].to_pylist()
        x = np.frombuffer(b"".join(rows["data"].to_pylist()), np.float32)
        x = x.reshape(len(words), -1) if words else np.zeros((0, 1), np.float32)
        adam = nn.Adam(cell.cfg.rate)
        adam.t, adam.m, adam.v = t, dict(m), dict(v)
        if epoch == 0:
            x = _start(cell, words, x)
        elif words:
            x, *moments = np.split(x, 3, axis=1)
            adam.m["emb"], adam.v["emb"] = (np.concatenate([np.zeros((2, x.shape[1]), np.float32), k]) for k in moments)
        own = with_rows(cell, words, x.copy())
        batches, step, right, total = X.lessons(own, pdf)
        n_train, times = int((pdf["split"] == "train").sum()), np.zeros(len(words) + 2)
        hits = right(own.p)
        if rounds > 1:
            nn.train(own.p, batches, step, own.cfg, lambda p: right(p) / total if total else 0.0)
        elif rounds:
            rng = np.random.default_rng([own.cfg.seed, epoch, key[1].as_py()])
            for data in batches(rng):
                _, _, g = step(own.p, *data, own.cfg, rng)
                adam.step(own.p, {k: y / max(1, len(data[0])) for k, y in g.items()})
                if "emb" in own.p:
                    times[np.unique(data[0])] += 1
        alike = lambda y, k: y.get(k, np.zeros_like(own.p[k]))
        dense = np.concatenate([_flat(own.p), *(_flat({k: alike(y, k) for k in own.p}) for y in (adam.m, adam.v)), [adam.t]]).astype(np.float32)
        data, names = [dense.tobytes()], [""]
        if "emb" in own.p:
            every = np.concatenate([own.p["emb"], *(alike(y, "emb") for y in (adam.m, adam.v))], axis=1).astype(np.float32)[2:]
            data, names = data + [r.tobytes() for r in every], names + words
        k = len(names)
        cols = [[number] * k, names, np.concatenate([[n_train], times[2 : k + 1]]), [hits] + [0] * (k - 1), [total] + [0] * (k - 1), data]
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _KINDS, strict=True)], schema=_KINDS)

    return run


def _mean(t: pa.Table) -> pa.Table:
    """The parts' rows of each word, weighed by their updates."""
    names = np.array(t["word"].to_pylist(), object)
    times, right, total = (t[c].to_numpy() for c in ("times", "right", "total"))
    out = []
    for dense in (True, False):
        at = np.nonzero((names == "") == dense)[0]
        if not len(at):
            continue
        x = np.frombuffer(b"".join(t["data"].take(pa.array(at)).to_pylist()), np.float32).reshape(len(at), -1)
        u, inv = np.unique(names[at].astype(str), return_inverse=True)
        total_times = np.bincount(inv, times[at], len(u))
        w = np.where(total_times[inv] > 0, times[at], 1.0)
        sums = np.zeros((len(u), x.shape[1]))
        np.add.at(sums, inv, x * w[:, None])
        sums /= np.bincount(inv, w, len(u))[:, None]
        hit, every = (np.bincount(inv, y[at], len(u)).astype(np.int64) for y in (right, total))
        out.append([t["cell"].to_numpy()[: len(u)], u.tolist(), total_times, hit, every, [r.tobytes() for r in sums.astype(np.float32)]])
    return pa.concat_tables([pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _KINDS, strict=True)], schema=_KINDS) for cols in out])


def _of_cells(spark: SparkSession, df: DataFrame, keys: Sequence[Key], numbers: Sequence[int]) -> DataFrame:
    """``df`` once for each of the cells on its corpus."""
    own = spark.createDataFrame([(keys[i][0], i) for i in numbers], "corpus string, cell int")
    return df.join(F.broadcast(own), "corpus")


def train_networks(posts: DataFrame, keys: Sequence[Key], s: X.Sample, vectors: dict, size: int = PART) -> DataFrame:
    """What networks learn from all training posts of ``posts`` (corpus, post_id, split, toks, gold, half): ``LEARNT`` rows, a word row each and one for the rest."""
    spark = posts.sparkSession
    corpora = sorted({k[0] for k in keys})
    own, parts = parted(posts.filter(F.col("corpus").isin(corpora) & F.col("split").isin("train", "dev")).select("corpus", "post_id", "split", "toks", "gold", "half"), size)
    own = staged(own, "lessons")
    need = staged(words_of(own), "needed")
    start = staged(first_rows(need, vectors), "first-rows")
    dims = {r["corpus"]: r for r in start.groupBy("corpus").agg(F.count("*").alias("words"), F.sum("n").alias("n"), F.sum("total").alias("total"), F.sum("squares").alias("squares")).collect()}
    dim = {c: int(r["n"] // r["words"]) for c, r in dims.items()}
    scale = {c: 0.3 / max(1e-9, float(np.sqrt(max(0.0, r["squares"] / r["n"] - (r["total"] / r["n"]) ** 2)))) for c, r in dims.items()}
    letters = letters_of(own)
    cells = {i: blank(k, s, letters, dim[k[0]], scale[k[0]]) for i, k in enumerate(keys) if k[0] in parts}
    moments = {i: ({}, {}, 0) for i in cells}

    def job(numbers: Sequence[int], table: DataFrame | None, epoch: int, rounds: int) -> DataFrame:
        shared = spark.sparkContext.broadcast({i: (keys[i], cells[i], *moments[i]) for i in numbers})
        rows = _of_cells(spark, need.join(start.select("corpus", "word", "data"), ["corpus", "word"]), keys, numbers) if table is None else _of_cells(spark, need, keys, numbers).join(table.filter("word <> ''").select("cell", "word", "data"), ["cell", "word"])
        n = min(4000, 4 * sum(parts[keys[i][0]] for i in numbers))
        left = _of_cells(spark, own, keys, numbers).select("cell", "part", "post_id", "split", "toks", "gold", "half").repartition(n, "cell", "part")
        right = rows.select("cell", "part", "word", "data").repartition(n, "cell", "part")
        made = left.groupBy("cell", "part").cogroup(right.groupBy("cell", "part")).applyInArrow(_round(shared, epoch, rounds), STATE)
        most = max(parts[keys[i][0]] for i in numbers)
        if most > 1:
            made = made.withColumn("bucket", F.pmod(F.hash("word"), F.lit(most))).groupBy("cell", "bucket").applyInArrow(lambda t: _mean(t.drop_columns(["bucket"])), STATE)
        out = staged(made, "learnt-rows")
        shared.destroy()
        return out

    def take(table: DataFrame, i: int, dense: bytes) -> None:
        x, size = np.frombuffer(dense, np.float32), len(_flat(cells[i].p))
        like = cells[i].p
        moments[i] = (_shaped(x[size : 2 * size], like), _shaped(x[2 * size : 3 * size], like), int(x[-1]))
        cells[i] = X.NetCell(cells[i].kind, cells[i].cfg, _shaped(x, like), {}, cells[i].scale, cells[i].letters)

    final: dict[int, tuple[DataFrame, X.NetCell]] = {}
    lone = [i for i in cells if parts[keys[i][0]] == 1]
    if lone:
        table = job(lone, None, 0, s.epochs)
        for r in table.filter("word = ''").collect():
            take(table, r["cell"], r["data"])
            final[r["cell"]] = (table, cells[r["cell"]])
    going = {i: cells[i].cfg.patience for i in cells if i not in final}
    table, best, old = None, {}, []
    for epoch in range(s.epochs + 1):
        if not going:
            break
        made = job(sorted(going), table, epoch, int(epoch < s.epochs))
        for r in made.filter("word = ''").collect():
            i, score = r["cell"], r["right"] / r["total"] if r["total"] else 0.0
            if epoch:  # how the parameters of the round before did
                if i not in best or score > best[i][0]:
                    best[i], going[i] = (score, cells[i], table), cells[i].cfg.patience
                else:
                    going[i] -= 1
            take(made, i, r["data"])
        old.append(made)
        table = made
        for i in [i for i, left in going.items() if not left or epoch == s.epochs]:
            final[i] = (best[i][2], best[i][1])
            del going[i]
        inuse = [id(table), *(id(b[2]) for b in best.values())]
        unstaged(*(x for x in old if id(x) not in inuse))
        old = [x for x in old if id(x) in inuse]
    unstaged(own, need, start)
    nets = [(*keys[i], "model", None, None, None, pickle.dumps(cell)) for i, (_, cell) in sorted(final.items())]
    out = spark.createDataFrame(nets, X.LEARNT)
    for t in {id(t): t for t, _ in final.values()}.values():
        names = spark.createDataFrame([(i, *keys[i], dim[keys[i][0]]) for i in final if final[i][0] is t], "cell int, corpus string, system string, level int, context int, dim int")
        rows = t.filter("word <> ''").join(F.broadcast(names), "cell")
        out = out.unionByName(rows.select(*X.CELL, F.lit("row").alias("kind"), F.col("word").alias("a"), F.lit(None).cast("string").alias("b"), F.lit(None).cast("double").alias("value"), F.substring("data", F.lit(1), F.col("dim") * 4).alias("model")))
    return out


def train_crf(posts: DataFrame, key: Key, s: X.Sample) -> DataFrame:
    """What a CRF learns from all training posts of its corpus: ``LEARNT`` rows."""
    spark = posts.sparkSession
    corpus, system, level, context = key
    families = {X.FAMILIES.index(c) for c in X.SETS[level]} | {8 + d for d in range(1, context + 1)}
    own = posts.filter((F.col("corpus") == corpus) & (F.col("split") == "train") & (F.col("half") if system.startswith("half_") else F.lit(True)))
    each = own.select(F.explode(F.arrays_zip("h", "fam")).alias("x")).groupBy("x.h", "x.fam").agg(F.count("*").alias("n"))
    names = each.filter(F.col("fam").isin(*sorted(families)) & ((F.col("fam") != 1) | (F.col("n") >= 5))).select("h")
    got = crf.fit(own.select("split", "gold", "n", "h"), names, crf.CRFConfig(labels=LABELS, variance=10.0, evaluations=s.evaluations))
    cell = X.CRFCell(got.keep, got.w.astype(np.float32), got.a, families)
    rows = [(*key, "transition", x, y, float(got.a[i, j]), None) for i, x in enumerate(LABELS) for j, y in enumerate(LABELS)]
    return spark.createDataFrame([*rows, (*key, "model", None, None, None, pickle.dumps(cell))], X.LEARNT)


def train(posts: DataFrame, keys: Sequence[Key], s: X.Sample, vectors: dict, size: int = PART) -> DataFrame:
    """``LEARNT`` rows of CRFs and networks."""
    out = train_networks(posts, [k for k in keys if not k[1].endswith("crf")], s, vectors, size)
    for k in keys:
        if k[1].endswith("crf"):
            out = out.unionByName(train_crf(posts, k, s))
    return out


def label_posts(posts: DataFrame, learnt: DataFrame, vectors: dict, size: int = PART) -> DataFrame:
    """A row a token of all development and test posts for every cell; word rows are joined to the parts that have the word."""
    spark = posts.sparkSession
    out = X.label_posts(posts, learnt.filter(F.col("system").endswith("crf")))
    nets = [(tuple(r[c] for c in X.CELL), bytes(r["model"])) for r in learnt.filter((F.col("kind") == "model") & ~F.col("system").endswith("crf")).select(*X.CELL, "model").collect()]
    if not nets:
        return out
    keys = [k for k, _ in nets]
    own, parts = parted(posts.filter(F.col("corpus").isin(*{k[0] for k in keys}) & (F.col("split") != "train")).select("corpus", "post_id", "split", "toks", "gold"), size)
    shared = spark.sparkContext.broadcast((nets, vectors))
    names = np.array(LABELS, object)
    kinds = pa.schema([("corpus", pa.string()), ("system", pa.string()), ("level", pa.int32()), ("context", pa.int32()), ("split", pa.string()), ("post_id", pa.int64()), ("pos", pa.int32()), ("gold", pa.string()), ("pred", pa.string())])

    def run(key: tuple, posts: pa.Table, rows: pa.Table) -> pa.Table:
        own, raw = shared.value[0][key[0].as_py()]
        cell, words, pdf = pickle.loads(raw), rows["word"].to_pylist(), posts.to_pandas()
        x = np.frombuffer(b"".join(rows["data"].to_pylist()), np.float32)
        v = X.Remembered(shared.value[1][own[0]])
        x = x.reshape(len(words), -1) if words else np.zeros((0, len(v.vector(""))), np.float32)
        pred = with_rows(cell, words, x).predict(pdf, v)
        gold, sizes = np.concatenate([np.asarray(g, np.int64) for g in pdf["gold"]]), [len(g) for g in pdf["gold"]]
        post, split = (np.repeat(pdf[c].to_numpy(), sizes) for c in ("post_id", "split"))
        m, pos = len(gold), np.concatenate([np.arange(1, n + 1) for n in sizes])
        cols = [[own[0]] * m, [own[1]] * m, [own[2]] * m, [own[3]] * m, split, post, pos, names[gold], names[pred]]
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds.types, strict=True)], schema=kinds)

    every = range(len(keys))
    grid = spark.createDataFrame([(*k, i) for i, k in enumerate(keys)], "corpus string, system string, level int, context int, cell int")
    rows = learnt.filter("kind = 'row'").join(F.broadcast(grid), X.CELL).select("cell", F.col("a").alias("word"), F.col("model").alias("data"))
    n = min(4000, 4 * sum(parts.get(k[0], 0) for k in keys) or 1)
    left = _of_cells(spark, own, keys, every).select("cell", "part", "post_id", "split", "toks", "gold").repartition(n, "cell", "part")
    right = _of_cells(spark, words_of(own), keys, every).join(rows, ["cell", "word"]).select("cell", "part", "word", "data").repartition(n, "cell", "part")
    got = left.groupBy("cell", "part").cogroup(right.groupBy("cell", "part")).applyInArrow(run, X.PREDICTED.removesuffix(", n long"))
    return out.unionByName(got)


def word_vectors(learnt: DataFrame, words: DataFrame, vectors) -> DataFrame:  # noqa: ANN001
    """system, word, label, vec: the rows that networks of one corpus have learnt for ``words`` (word, label); a word that none of its posts has is composed."""
    nets = learnt.sparkSession.createDataFrame([(r["system"], pickle.loads(bytes(r["model"])).scale) for r in learnt.filter("kind = 'model'").select("system", "model").collect()], "system string, scale double")
    shared = learnt.sparkSession.sparkContext.broadcast(vectors)
    kinds = pa.schema([("system", pa.string()), ("word", pa.string()), ("label", pa.string()), ("vec", pa.list_(pa.float64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            words, scale, data = (b.column(c).to_pylist() for c in ("word", "scale", "data"))
            vecs = [(np.frombuffer(d, np.float32).astype(float) if d is not None else np.asarray(shared.value.vector(w), float) * k).tolist() for w, k, d in zip(words, scale, data, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("system"), b.column("word"), b.column("label"), pa.array(vecs, kinds.field("vec").type)], schema=kinds)

    rows = learnt.filter("kind = 'row'").select("system", F.col("a").alias("word"), F.col("model").alias("data"))
    each = words.select("word", "label").join(F.broadcast(nets), F.lit(True)).join(rows, ["system", "word"], "left")
    return each.select("system", "word", "label", "scale", "data").mapInArrow(run, "system string, word string, label string, vec array<double>")


__all__ = ["label_posts", "train", "train_crf", "train_networks", "word_vectors"]
