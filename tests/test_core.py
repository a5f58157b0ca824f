"""Worked examples, invariants, and every SQL oracle on the smallest tables."""

import itertools
import math
import pickle

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from switchlab.functions import switching, text
from switchlab.operators import annotate, crf, evaluate, features, metrics, nn, stats
from switchlab.plans import load

SF = "/root/testdata/sf0.001"
CODE = {"1": "lang1", "2": "lang2", "m": "mixed", "o": "other", "f": "fw"}


def tokens(spark, *posts, corpus="c"):
    rows = [(corpus, p, i + 1, f"w{i}", CODE[c]) for p, tags in enumerate(posts) for i, c in enumerate(tags.split())]
    return spark.createDataFrame(rows, "corpus string, post_id long, pos int, tok string, gold string")


def test_worked_post(spark):
    t = tokens(spark, "1 1 m o 2 2 1 2 2 o")
    r = metrics.report(t).first()
    assert r["m_index"] == pytest.approx(0.96) and r["cmi_all"] == pytest.approx(300 / 7) and r["i_index"] == 0.5
    assert metrics.i_index(t, mode="adjacent").first()["i_index"] == pytest.approx(2 / 9)
    assert metrics.i_index(t, mode="all_tags").first()["i_index"] == pytest.approx(6 / 9)


def test_edge_posts(spark):
    assert [r["cmi"] for r in metrics.cmi(tokens(spark, "1 1 1", "o o", "1", "1 f")).orderBy("post_id").collect()] == [0, 0, 0, 50]
    assert metrics.i_index(tokens(spark, "1")).first()["i_index"] is None
    two = tokens(spark, "1 1", "2 2")
    assert metrics.i_index(two).first()["i_index"] == 0 and metrics.i_index(two, scope="corpus").first()["i_index"] == pytest.approx(1 / 3)
    assert metrics.m_index(tokens(spark, "o o")).count() == 0 and metrics.m_index(tokens(spark, "1 1")).first()["m_index"] == 0


def test_share_table():
    a, b = 38258 / (38258 + 40579), 40579 / (38258 + 40579)
    s = a * a + b * b
    assert (1 - s) / s == pytest.approx(0.9983, abs=5e-5)


def test_invariants(spark):
    from switchlab.sources import fixture

    t = fixture.tokens(spark, SF)
    r = {x["corpus"]: x for x in metrics.report(t).collect()}
    shuffled = {x["corpus"]: x for x in metrics.report(t.orderBy(F.rand(3))).collect()}
    renamed = t.withColumn("gold", F.when(F.col("gold") == "lang1", "lang2").when(F.col("gold") == "lang2", "lang1").otherwise(F.col("gold")))
    for c, x in r.items():
        assert 0 <= x["m_index"] <= 1 and 0 <= x["cmi_all"] < 100 and x["cmi_all"] <= x["cmi_mixed"]
        assert all(shuffled[c][k] == pytest.approx(x[k]) for k in ("m_index", "i_index", "cmi_all"))
    assert {x["corpus"]: round(x["m_index"], 9) for x in metrics.report(renamed).collect()} == {c: round(x["m_index"], 9) for c, x in r.items()}
    a, b = (metrics.i_index(t.repartition(n), scope="corpus").orderBy("corpus").collect() for n in (1, 7))
    assert a == b
    s = {x["corpus"]: x for x in metrics.cmi_summary(t).collect()}
    for c, x in s.items():
        assert x["cmi_all"] == pytest.approx(x["cmi_mixed"] * x["cs_posts"] / x["posts"])
        own = {y["post_class"]: y["posts"] for y in stats.post_distribution(t).filter(F.col("corpus") == c).collect()}
        assert own["switched"] == x["cs_posts"] and sum(own.values()) == x["posts"]
    overlap = stats.ngram_overlap(t).orderBy("corpus", "n").collect()
    for c in r:
        own = [x["overlap"] for x in overlap if x["corpus"] == c]
        assert own == sorted(own, reverse=True)


def test_shapes(spark):
    toks = ["123", "!!!", "ABC", "Abc", "@bob", "señor", "don't", "#Tag"]
    df = spark.createDataFrame([(t,) for t in toks], "tok string").select(*[c.alias(k) for k, c in features.shape(F.col("tok")).items()]).collect()
    on = [{k for k, v in r.asDict().items() if v} for r in df]
    assert on == [{"is_digit"}, {"is_special"}, {"all_caps"}, {"title_case"}, {"at_start"}, {"has_accent"}, {"has_apostrophe"}, set()]


def test_tokenise(spark):
    got = spark.createDataFrame([("@bob_1 says #Hola! don't :-) 3,5 né...",), (None,)], "t string").select(text.token_list(F.col("t")).alias("x")).collect()
    assert got[0]["x"] == ["@bob_1", "says", "#Hola", "!", "don't", ":-)", "3,5", "né", ".", ".", "."] and got[1]["x"] == []


def test_kappa(spark):
    rows = [("y", "y")] * 20 + [("y", "n")] * 5 + [("n", "y")] * 10 + [("n", "n")] * 15
    r = annotate.agreement(spark.createDataFrame(rows, "a string, b string"), "a", "b").first()
    assert r["observed"] == pytest.approx(0.7) and r["kappa"] == pytest.approx(0.4)


def test_f1_undefined_is_zero(spark):
    rows = [("c", "x", "x", "test")] * 3 + [("c", "y", "x", "test")] + [("c", "x", "z", "test")]
    got = {r["label"]: r for r in evaluate.per_label(spark.createDataFrame(rows, "corpus string, gold string, pred string, split string")).collect()}
    assert got["y"]["f1"] == 0 and got["z"]["f1"] == 0 and got["z"]["support"] == 0 and got["x"]["f1"] == pytest.approx(6 / 8)


def test_sql_functions(spark):
    switching.register(spark)
    r = spark.sql("SELECT cmi(array('lang1','fw')) a, switch_rate(array('lang1','other','lang2')) b, m_index_of(array(3L, 4L)) c, switch_rate(array('lang1')) d").first()
    assert (r["a"], r["b"], r["d"]) == (50.0, 1.0, None) and r["c"] == pytest.approx(0.96)


def brute(e, a):
    k = a.shape[0]
    paths = {p: sum(e[t, y] for t, y in enumerate(p)) + sum(a[x, y] for x, y in zip(p, p[1:])) for p in itertools.product(range(k), repeat=len(e))}
    return paths


def test_crf_is_exact():
    rng = np.random.default_rng(1)
    lengths = np.array([1, 4, 3, 5])
    e, a = rng.normal(size=(13, 3)), rng.normal(size=(3, 3))
    z, best, marg = crf.log_partition(e, a, lengths), crf.viterbi(e, a, lengths), crf.marginals(e, a, lengths)
    at = 0
    for i, n in enumerate(lengths):
        p = brute(e[at : at + n], a)
        total = math.log(sum(map(math.exp, p.values())))
        assert z[i] == pytest.approx(total) and tuple(best[at : at + n]) == max(p, key=p.get)
        for t in range(n):
            for y in range(3):
                assert marg[at + t, y] == pytest.approx(sum(math.exp(v - total) for q, v in p.items() if q[t] == y))
        at += n


def small_sequences(seed=0):
    rng = np.random.default_rng(seed)
    lengths = np.array([3, 1, 4])
    counts = np.array([2, 1, 0, 3, 2, 1, 1, 2])
    return crf.Sequences(rng.integers(0, 6, counts.sum()), counts, lengths, rng.integers(0, 3, 8))


def test_crf_gradient():
    s, rng = small_sequences(), np.random.default_rng(2)
    w, a = rng.normal(size=(6, 3)), rng.normal(size=(3, 3))
    _, g, p = crf.loss_and_gradient(s, w, a)
    for m, d in ((w, g), (a, p)):
        for i in np.ndindex(m.shape):
            m[i] += 1e-5
            up = crf.loss_and_gradient(s, w, a)[0]
            m[i] -= 2e-5
            down = crf.loss_and_gradient(s, w, a)[0]
            m[i] += 1e-5
            assert d[i] == pytest.approx((up - down) / 2e-5, abs=1e-5)


def test_crf_descends_to_one_optimum():
    s = small_sequences(4)
    w, a, trace = crf.fit_local(s, 6, 3, 1.0, 200, 1e-12)
    assert all(x >= y - 1e-9 for x, y in zip(trace, trace[1:]))
    x0 = np.random.default_rng(3).normal(size=27)
    def fun(x):
        v, g, p = crf.loss_and_gradient(s, x[:18].reshape(6, 3), x[18:].reshape(3, 3))
        return v + x.dot(x) / 2, np.concatenate([g.ravel(), p.ravel()]) + x
    x, _ = crf.lbfgs(fun, x0, 200, tolerance=1e-12)
    assert np.allclose(x, np.concatenate([w.ravel(), a.ravel()]), atol=1e-3)


def numeric(p, run, grad):
    for k, m in p.items():
        flat, g = m.reshape(-1), grad[k].reshape(-1)
        for i in np.linspace(0, len(flat) - 1, min(7, len(flat))).astype(int):
            if k in ("emb", "chr") and i < m.shape[1]:
                continue  # the padding row is fixed
            flat[i] += 1e-5
            up = run()
            flat[i] -= 2e-5
            down = run()
            flat[i] += 1e-5
            assert g[i] == pytest.approx((up - down) / 2e-5, abs=1e-4), k


def test_blstm_gradient():
    rng = np.random.default_rng(0)
    cfg = nn.BLSTMConfig(hidden=3, labels=4)
    p = nn.blstm_params(rng.normal(size=(6, 5)), cfg)
    ids = np.array([[2, 3, 4], [5, 2, 0]])
    mask, gold = (ids > 0).astype(float), np.array([[0, 1, 2], [3, 0, 0]])
    run = lambda: nn.blstm_run(p, ids, mask, gold, cfg)
    numeric(p, lambda: run()[1], run()[2])


@pytest.mark.parametrize("parts", ["word", "char", "both"])
def test_wordchar_gradient(parts):
    rng = np.random.default_rng(0)
    cfg = nn.WordCharConfig(hidden=3, labels=4, window=1, char_width=4, parts=parts)
    p = nn.wordchar_params(rng.normal(size=(6, 5)), 5, cfg)
    args = np.array([[0, 2, 3], [2, 3, 0]]), np.array([[2, 3, 0], [4, 0, 0]]), np.array([1, 3])
    run = lambda: nn.wordchar_run(p, *args, cfg)
    numeric(p, lambda: run()[1], run()[2])


def test_blstm_overfits():
    cfg = nn.BLSTMConfig(hidden=12, labels=3, epochs=40, rate=2e-2, drop_embedding=0, drop_hidden=0, patience=40)
    rng = np.random.default_rng(1)
    ids = rng.integers(2, 12, (20, 6))
    gold = (ids[:, ::-1] % 3)  # the label hangs on a far word
    p = nn.blstm_params(rng.normal(0, 0.3, (12, 8)), cfg)
    data = ids, np.ones(ids.shape), gold
    score = lambda q: float((nn.blstm_run(q, ids, data[1], None, cfg)[0].argmax(2) == gold).mean())
    nn.train(p, lambda r: iter([data]), nn.blstm_run, cfg, score)
    assert score(p) > 0.7


def canon(df):
    df = df[sorted(df.columns)]
    clean = lambda v: None if v is None or v != v or str(v) in ("<NA>", "NaT") else round(float(v), 5) if isinstance(v, (int, float, np.number)) and not isinstance(v, bool) else str(v)
    return sorted((tuple(map(clean, r)) for r in df.itertuples(index=False)), key=repr)


QUERIES, ORACLES = load()
CHOSEN = [k for i, k in enumerate(sorted(ORACLES)) if i % 6 == 0] + ["crf_viterbi_fixed", "crf_logz_fixed", "i_index_corpus", "stream_m_index_daily", "semi_automatic", "apply_corrections", "join_asof_corrections", "count_model_decode", "bootstrap_sources", "dev_words", "stream_late_data", "stream_user_switch_rate", "clean_attrition"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("key", sorted(set(CHOSEN)))
def test_oracle(spark, duck, key):
    """A sixth of the oracles and the hardest ones; all of them run in the driver's check."""
    assert canon(QUERIES[key](spark, SF).toPandas()) == canon(duck.sql(ORACLES[key]).df())


def test_plans(spark):
    from switchlab.plans.corpus import gold

    t = gold(spark, SF)
    plan = metrics.report(t)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and plan.count("Exchange hashpartitioning(corpus") <= 2
    for df in (metrics.report(t), stats.label_distribution(t), metrics.i_index(t, scope="corpus")):
        assert "SinglePartition" not in df._jdf.queryExecution().executedPlan().toString()


def test_sample_bounds_training_posts_only(spark):
    from switchlab.operators import experiments

    rows = [("c", split, i, 1, "tok", "lang1") for split in ("train", "dev", "test") for i in range(500)]
    tokens = spark.createDataFrame(rows, "corpus string, split string, post_id long, pos int, tok string, gold string")
    got = {r["split"]: r["count"] for r in experiments.sample_posts(tokens, experiments.Sample()).groupBy("split").count().collect()}
    assert got == {"train": 400, "dev": 500, "test": 500}


def test_vectors_learn_from_the_whole_mix(spark, monkeypatch):
    from switchlab.operators import experiments

    mix = spark.range(9_000).selectExpr("'s' AS source", "array('a', 'b') AS words")
    monkeypatch.setattr(experiments, "training_mix", lambda *_: mix)
    monkeypatch.setattr(experiments.SubwordSkipGram, "fit", lambda self, sents: sents.count())
    assert experiments.small_vectors(spark, "", mix, experiments.Sample()) == 9_000


def test_cells_label_every_post_and_whole_words(spark):
    from switchlab.operators import experiments as X
    from switchlab.operators.embed import SubwordSkipGram

    rows = [("c", i, "train" if i < 40 else "dev" if i < 60 else "test", [f"w{i % 7}", "x" * 30 + str(i % 2), ":)"], [0, i % 2, 4], [1, 1, 1], [i % 7, 100 + i % 2, 50], [0, 0, 0]) for i in range(100)]
    superset = spark.createDataFrame(rows, "corpus string, post_id long, split string, toks array<string>, gold array<int>, n array<int>, h array<long>, fam array<int>")
    s = X.Sample(train=40, stop=10, evaluations=8, epochs=2, blstm_hidden=4, wordchar_hidden=6)
    assert {tuple(r) for r in X.to_learn_from(superset, s).groupBy("split").count().collect()} == {("train", 40), ("dev", 10)}
    sents = spark.createDataFrame([(["w1", "w2", "w3"],)] * 10, "words array<string>")
    v = {"c": SubwordSkipGram(dim=4, epochs=1, min_count=1, buckets=64).fit(sents)}
    cells = X.train_cells(superset, X.cells(spark, [("c", x, 1, 0) for x in ("crf", "blstm", "wordchar")]), s, v)
    cells = cells.persist()
    got = X.label_posts(superset, cells, v)
    assert {tuple(r) for r in got.groupBy("system", "split").count().collect()} == {(x, p, n) for x in ("crf", "blstm", "wordchar") for p, n in (("dev", 60), ("test", 120))}
    counts = X.label_posts(superset, cells, v, counts=True)
    assert {tuple(r) for r in counts.groupBy("system").sum("n").collect()} == {(x, 180) for x in ("crf", "blstm", "wordchar")}
    assert X.weighted(counts).filter("system = 'crf'").first()["f1_weighted"] == 1.0
    assert X.best_cells(counts.filter("system = 'crf'")).count() == 1


def test_characters_past_the_twentieth_count():
    rng = np.random.default_rng(0)
    cfg = nn.WordCharConfig(hidden=5, labels=3, parts="char")
    p = nn.wordchar_params(np.zeros((2, 4)), 30, cfg)
    a = rng.integers(2, 30, 28)
    b = a.copy()
    b[25] = 2 + (b[25] - 1) % 28
    z = nn.wordchar_run(p, np.zeros((2, 5), int), nn.pad([a.tolist(), b.tolist()]), None, cfg)[0]
    assert not np.allclose(z[0], z[1])


def test_count_decode_takes_the_best_path(spark):
    from switchlab.functions.labels import LABELS

    rng = np.random.default_rng(4)
    rows = [("c", p, i + 1, f"w{rng.integers(6)}", LABELS[rng.integers(3)], "train" if p < 30 else "test") for p in range(36) for i in range(4)]
    t = spark.createDataFrame(rows, "corpus string, post_id long, pos int, tok string, gold string, split string")
    words, moves = crf.count_weights(t)
    w = {(r["word"], r["gold"]): round(r["w"], 6) for r in words.collect()}
    a = {(r["before"], r["gold"]): round(r["w"], 6) for r in moves.collect()}
    n = {x: sum(r[4] == x and r[5] == "train" for r in rows) for x in LABELS[:3]}
    v = len({r[3] for r in rows if r[5] == "train"})
    score = lambda word, x: w.get((word, x), round(math.log(1 / (n[x] + v + 1)), 6))
    got = {}
    for r in crf.count_decode(t).orderBy("post_id", "pos").collect():
        got.setdefault(r["post_id"], []).append(r["pred"])
    for p in range(30, 36):
        own = [r[3] for r in rows if r[1] == p]
        total = lambda path: sum(score(x, y) for x, y in zip(own, path)) + sum(a[x, y] for x, y in itertools.pairwise(path))  # noqa: B023, E731
        assert total(got[p]) == pytest.approx(max(total(path) for path in itertools.product(LABELS[:3], repeat=4)))


def test_flags_of_repeated_posts(spark):
    from switchlab.operators import clean

    rows = [(i, i % 2, "the same text again and again") for i in range(50)] + [(100, 1, "one of a kind"), (101, None, "twice here now"), (102, None, "Twice  here now"), (None, 3, "no id at all"), (103, 3, None), (104, 4, None)]
    got = {(r["post_id"], r["text"]): r for r in clean.flags(spark.createDataFrame(rows, "post_id long, doc_id long, text string"), min_docs=2).collect()}
    assert len(got) == 56 and [k for k, r in got.items() if r["not_duplicate"] and "same" in (k[1] or "")] == [(0, rows[0][2])]
    assert not got[0, rows[0][2]]["no_promotion"] and got[100, "one of a kind"]["no_promotion"] and got[100, "one of a kind"]["not_duplicate"]
    assert got[101, "twice here now"]["not_duplicate"] and not got[102, "Twice  here now"]["not_duplicate"] and got[101, "twice here now"]["no_promotion"]


def test_late_rows_are_dropped_and_counted(spark):
    from switchlab.streaming import live

    got = live.late_data(spark, SF).collect()
    assert got and all(r["dropped"] == len(got) for r in got)
    days = {str(r["d"]): r["n"] for r in spark.read.parquet(f"{SF}/events.parquet").groupBy(F.to_date("ts").alias("d")).agg(F.count("*").alias("n")).collect()}
    assert all(days[str(r["day"])[:10]] == r["n"] for r in got)


def test_shared_folder_is_asked_for_off_local_masters(monkeypatch):
    from switchlab import session

    class Conf:
        def get(self, *_):
            return None

    class Context:
        master, applicationId = "spark://host:7077", "app"
        getConf = lambda self: Conf()

    class Session:
        sparkContext, conf = Context(), Conf()

    with pytest.raises(RuntimeError):
        session.shared_root(Session())


def test_gold_shares_its_parts_and_ranks_in_ranges(spark):
    """No part of the corpora is computed anew for each reader, and no language is numbered in one task."""
    from switchlab.sources import fixture

    plan = fixture._pairs(spark, SF, [])._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Window") == 2  # places in a post alone: one a pair
    named = dict(fixture.parts(fixture.statement(fixture.SPARK)))
    assert "PARTITION BY lang, bucket ORDER BY m, s" in named["spa_eng_sent"]
    fix = {"distinct": "SELECT lang, s FROM {t}", "c": "x", "per": 2}
    t = spark.range(3000).selectExpr("CASE WHEN id % 3 = 0 THEN 'en' ELSE 'de' END AS lang", "concat('s', id) AS s")
    ours = spark.sql("WITH " + fixture.BY_BUCKET.format(**fix) + " SELECT lang, s, CAST(id AS long) AS id, CAST(half AS long) AS half FROM x_sent", t=t)
    theirs = spark.sql("WITH " + fixture.AT_ONCE.replace("//", "div").format(**fix) + " SELECT lang, s, CAST(id AS long) AS id, CAST(half AS long) AS half FROM x_sent", t=t)
    assert ours.exceptAll(theirs).isEmpty() and ours.count() == 3000


def test_a_batch_moves_composed_vectors_as_their_subwords(spark, monkeypatch):
    """Sentences are computed once a fit, and between two steps of the subwords a composed vector moves as its rows will."""
    import numpy as np

    from switchlab.operators import embed

    rng = np.random.default_rng(1)
    m = embed.SubwordSkipGram(dim=4, negatives=3, noise=8)
    vecs, b, n = rng.normal(size=(5, 4)).astype(np.float32), rng.normal(size=(6, 4)).astype(np.float32), np.array([1, 3, 2, 4, 1])
    before, moved, seen = vecs.copy(), np.zeros_like(vecs), np.zeros(6)
    c, o = np.array([0, 1, 1, 3, 0, 3, 3]), np.array([1, 2, 3, 4, 5, 0, 1])
    m._learn(vecs, moved, n, c, b, seen, o, np.cumsum(np.full(6, 1 / 6)), 0.05, rng)
    assert np.allclose(vecs - before, moved * n[:, None], atol=1e-6) and not moved[[2, 4]].any() and np.abs(moved[[0, 1, 3]]).min(axis=1).all()
    assert np.isclose(seen.sum(), len(c) * (1 + m.negatives))  # as many negatives in all as pairs times negatives

    read = []
    monkeypatch.setattr(embed, "staged", lambda df, name: (read.append("staged"), df)[1])
    monkeypatch.setattr(embed, "unstaged", lambda *_: None)
    own = embed.vocabulary
    monkeypatch.setattr(embed, "vocabulary", lambda *a: (read.append("vocabulary"), own(*a))[1])
    v = embed.SubwordSkipGram(dim=4, epochs=1, min_count=1, buckets=64).fit(spark.range(50).selectExpr("array('uno', 'dos', concat('w', id % 3)) AS words"))
    assert read == ["staged", "vocabulary"] and len(v.index) == 5 and all(np.isfinite(v.vector(w)).all() and v.vector(w).any() for w in v.index)


@pytest.mark.parametrize("kind", ["blstm", "wordchar", "word", "char"])
def test_labels_are_those_of_the_training_pass(kind, monkeypatch):
    """Labels without a tape are the same, and a word's letters are read once wherever it stands."""
    from switchlab.operators import experiments as X

    rng = np.random.default_rng(4)
    toks = [[str(w) for w in rng.choice(["a", "bcd", "ef", "x" * 40, "q"], n)] for n in (1, 9, 3, 14, 2)]
    index, letters = {w: i + 2 for i, w in enumerate(["a", "bcd", "ef", "x" * 40])}, {c: i + 2 for i, c in enumerate("abcdex")}
    ids = [[index.get(t, 1) for t in row] for row in toks]
    table = np.concatenate([np.zeros((1, 6)), rng.normal(size=(5, 6))])
    read, states = [], nn.lstm_states
    monkeypatch.setattr(nn, "lstm_states", lambda pre, at, *a: (read.append(at.shape), states(pre, at, *a))[1])
    if kind == "blstm":
        cfg = nn.BLSTMConfig(hidden=7, labels=5)
        p = nn.blstm_params(table, cfg)
        want = [nn.blstm_run(p, np.array([row]), np.ones((1, len(row))), None, cfg)[0][0].argmax(1) for row in ids]
        got = X.blstm_labels(X.NetCell(kind, cfg, p, index, 1.0, {}), p, ids, toks)
    else:
        cfg = nn.WordCharConfig(hidden=7, labels=5, parts="both" if kind == "wordchar" else kind)
        p = nn.wordchar_params(table, 8, cfg)
        want = [nn.wordchar_run(p, np.array(nn.windows(row, 2)), nn.pad([[letters.get(c, 1) for c in t] for t in ts]), None, cfg)[0].argmax(1) for row, ts in zip(ids, toks, strict=True)]
        cell = X.NetCell("wordchar", cfg, p, index, 1.0, letters)
        got = X.wordchar_labels(cell, p, ids, toks, cell.spelt)
        assert kind == "word" or sum(n for n, t in read if t != 5) == len({t for row in toks for t in row})
        read.clear()
        assert (X.wordchar_labels(cell, p, ids, toks, cell.spelt) == got).all()
        assert all(t == 5 for _, t in read)
    assert (got == np.concatenate(want)).all()


def test_networks_learn_in_single_precision():
    rng = np.random.default_rng(5)
    ids, gold = rng.integers(1, 6, (3, 4)), rng.integers(0, 4, (3, 4))
    cfg = nn.BLSTMConfig(hidden=3, labels=4)
    p = nn.single(nn.blstm_params(rng.normal(size=(6, 5)), cfg))
    z, _, g = nn.blstm_run(p, ids, np.ones((3, 4)), gold, cfg, rng)
    nn.Adam().step(p, g)
    wc = nn.WordCharConfig(hidden=3, labels=4, window=1, char_width=4)
    q = nn.single(nn.wordchar_params(rng.normal(size=(6, 5)), 7, wc))
    y, _, k = nn.wordchar_run(q, rng.integers(0, 6, (4, 3)), rng.integers(0, 7, (4, 6)), gold[0], wc, rng)
    nn.Adam().step(q, k)
    assert {x.dtype for x in (z, y, *g.values(), *k.values(), *p.values(), *q.values())} == {np.dtype(np.float32)}


def test_corpora_share_the_sentences(spark, tmp_path, monkeypatch):
    """The documents are cut into words once for the vectors of all corpora."""
    from switchlab.operators import embed

    spark.createDataFrame([(1, "en", "One two. Three four"), (2, "de", "Rot und gut"), (3, "es", "uno dos"), (4, "fr", "un deux")], "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    tokens = spark.createDataFrame([("spa_eng", 1, 1, "the", "train"), ("spa_eng", 1, 2, "casa", "train"), ("hin_eng", 2, 1, "und", "train"), ("hin_eng", 2, 2, "we", "train")], "corpus string, post_id long, pos int, tok string, split string")
    times, read = [], embed.read
    monkeypatch.setattr(embed, "read", lambda *a: (times.append(a), read(*a))[1])
    got = {c: sorted(tuple(r["words"]) for r in embed.training_mix(spark, str(tmp_path), tokens, c).collect()) for c in embed.MIXED_FROM}
    assert got["spa_eng"] == [("one", "two"), ("the", "casa"), ("three", "four"), ("uno", "dos")]
    assert got["hin_eng"] == [("one", "two"), ("rot", "und", "gut"), ("three", "four"), ("und", "we")]
    assert len(got["multi"]) == 6
    assert len(times) == 1


def test_subwords_are_summed_run_by_run():
    from switchlab.operators import embed

    rng = np.random.default_rng(0)
    table, n = rng.normal(size=(50, 4)).astype(np.float32), np.sort(np.concatenate([rng.integers(0, 9, 200), [70, 300]]))[::-1]
    rows = rng.integers(0, 50, n.sum())
    start = np.cumsum(n) - n
    want = np.stack([table[rows[s : s + m]].astype(np.float64).sum(axis=0) for s, m in zip(start, n, strict=True)])
    assert np.allclose(embed._falling_sums(table, rows.astype(np.uint16), start, n), want, atol=1e-4)
    for kind in (np.uint16, np.uint32):
        x = rng.integers(0, 1 << (16 if kind is np.uint16 else 18), 5000).astype(kind)
        assert (embed._sorted(x) == np.argsort(x, kind="stable")).all()


def test_a_post_of_two_corpora_is_encoded_once(spark):
    from pyspark.sql import functions as F

    from switchlab.operators import experiments as X

    rows = [(c, i, p, t, g, s) for c in ("spa_eng", "hin_eng") for s, at in (("train", 0), ("dev", 100), ("test", 200)) for i in range(at, at + 5) for p, (t, g) in enumerate([(f"word{i}", "lang1"), ("casa", "lang2"), (":)", "other")], 1)]
    pairs = spark.createDataFrame(rows, "corpus string, post_id long, pos int, tok string, gold string, split string")
    second = F.col("corpus") == "hin_eng"
    multi = pairs.select(F.lit("multi").alias("corpus"), F.when(second, F.col("post_id") + X.APART).otherwise(F.col("post_id")).alias("post_id"), "pos", "tok", F.when(second & (F.col("gold") == "lang2"), "lang3").otherwise(F.col("gold")).alias("gold"), "split")
    lexicon = spark.createDataFrame([("general_es", "casa", "casa", 3), ("general_en", "word1", "word1", 2), ("general_de", "word2", "word2", 2)], "name string, form string, target string, n long")
    every, s = pairs.unionByName(multi), X.Sample(train=3)
    got = X.superset_of_pairs(pairs, every, lexicon, s)
    want = X.encoded_superset(X.sample_posts(every, s), lexicon).select(*got.columns)
    assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    assert got.count() == 49


def test_each_cell_has_a_partition_of_its_own(spark):
    from pyspark.sql import functions as F

    from switchlab.operators import experiments as X

    grid = X.cells(spark, [(c, s, 3, 2) for c in ("a", "b", "c") for s in ("crf", "blstm", "wordchar")])
    rows = grid.repartition(9, "place").select("system", F.spark_partition_id().alias("p")).collect()
    assert sorted(r["p"] for r in rows) == list(range(9))
    assert {r["p"] for r in rows if r["system"] == "crf"} == {6, 7, 8}


def test_threads_make_a_kept_table_once(spark):
    from concurrent.futures import ThreadPoolExecutor

    from switchlab.session import kept

    made = []

    def make():
        made.append(1)
        return spark.range(10)

    with ThreadPoolExecutor(4) as pool:
        got = list(pool.map(lambda _: kept(spark, ("threads", "t"), make).count(), range(4)))
    assert got == [10] * 4 and made == [1]


def test_staged_tables_leave_no_shuffle_files(spark):
    import time

    from switchlab.session import CLEAN_UP, staged

    was, written = spark.conf.get(CLEAN_UP), []
    df = spark.range(1000).selectExpr("id % 7 AS k").groupBy("k").count()
    before = set(spark._jsc.sc().env().blockManager().diskBlockManager().getAllFiles().mkString("\n").split("\n"))
    assert staged(df, "seven").columns == ["k", "count"]
    for _ in range(50):
        after = set(spark._jsc.sc().env().blockManager().diskBlockManager().getAllFiles().mkString("\n").split("\n"))
        written = [f for f in after - before if "shuffle_" in f]
        if not written:
            break
        time.sleep(0.1)
    assert not written
    assert spark.conf.get(CLEAN_UP) == was


def test_gold_parts_go_when_nothing_reads_them(spark, tmp_path, monkeypatch):
    from switchlab.sources import fixture

    gone, real = [], fixture.unstaged
    monkeypatch.setattr(fixture, "unstaged", lambda *x: (gone.extend(x), real(*x)))
    shared = []
    left = fixture._pairs(spark, SF, shared)
    assert left.count() > 0
    assert len(gone) == 7 and len(shared) == 4  # sentences, ranges and lines are gone before the posts are written
    real(*shared)


@pytest.mark.parametrize("size", [60, 4096])
def test_cells_learn_from_every_post(spark, size):
    """Posts past the four hundredth are learnt from, in many parts or one, and all development posts stop the rounds."""
    from switchlab.operators import experiments as X
    from switchlab.operators import whole
    from switchlab.operators.embed import SubwordSkipGram

    split = lambda i: "train" if i < 450 else "dev" if i < 570 else "test"
    rows = [("c", i, split(i), [f"Own{i}", "a" if i % 2 else "ö", ":)"], [0, i % 2, 4], [1, 1, 1], [1000 + i, i % 2, 50], [0, 0, 0], i % 4 < 2) for i in range(600)]
    posts = spark.createDataFrame(rows, "corpus string, post_id long, split string, toks array<string>, gold array<int>, n array<int>, h array<long>, fam array<int>, half boolean")
    v = {"c": SubwordSkipGram(dim=4, epochs=1, min_count=1, buckets=64).fit(spark.createDataFrame([(["own1", "a", "b"],)] * 10, "words array<string>"))}
    keys = [("c", x, 1, 0) for x in ("crf", "half_crf", "blstm", "half_blstm", "wordchar", "wordchar_char")]
    got = whole.train(posts, keys, X.Sample(evaluations=8, epochs=3, blstm_hidden=4, wordchar_hidden=6), v, size).persist()
    words = {f"own{i}" for i in range(570)} | {"a", "ö", ":)", X.EMOTICON_MARK.lower()}
    for x in ("blstm", "wordchar"):
        learnt = {r["a"]: np.frombuffer(r["model"], np.float32) for r in got.filter(f"system = '{x}' AND kind = 'row'").collect()}
        assert set(learnt) == words and all(r.shape == (4,) for r in learnt.values())
        assert len({tuple(learnt[f"own{i}"]) for i in range(450)}) == 450
    models = {r["system"]: pickle.loads(bytes(r["model"])) for r in got.filter("kind = 'model'").collect()}
    assert len(models["crf"].keep) == 453 and len(models["half_crf"].keep) == 229
    labelled = whole.label_posts(posts, got, v, size)
    assert {tuple(r) for r in labelled.groupBy("system", "split").count().collect()} == {(x, p, n) for _, x, _, _ in keys for p, n in (("dev", 360), ("test", 90))}
    right = {r["system"]: r["share"] for r in labelled.groupBy("system").agg({"pos": "max", "gold": "max"}).select("system").join(labelled.selectExpr("system", "int(gold = pred) AS ok").groupBy("system").avg("ok").withColumnRenamed("avg(ok)", "share"), "system").collect()}
    assert right["crf"] == 1.0 and right["wordchar"] > 0.95 and right["blstm"] > 0.6


def test_parts_are_averaged_by_their_updates():
    import pyarrow as pa

    from switchlab.operators import whole

    raw = lambda *x: np.array(x, np.float32).tobytes()
    rows = [(1, "", 10.0, 3, 4, raw(1, 1)), (1, "", 30.0, 5, 6, raw(5, 5)), (1, "a", 0.0, 0, 0, raw(7)), (1, "a", 2.0, 0, 0, raw(1)), (1, "b", 0.0, 0, 0, raw(9))]
    t = pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), whole._KINDS)], schema=whole._KINDS)
    got = {r["word"]: r for r in whole._mean(t).to_pylist()}
    assert (got[""]["right"], got[""]["total"]) == (8, 10)
    assert [np.frombuffer(got[w]["data"], np.float32).tolist() for w in ("", "a", "b")] == [[4.0, 4.0], [1.0], [9.0]]


def test_grids_with_networks_learn_from_every_post(spark, monkeypatch):
    from switchlab.plans import models as M

    read = []
    posts = spark.range(3)
    monkeypatch.setattr(M, "every_post", lambda *_: posts)
    monkeypatch.setattr(M, "vector_sets", lambda *_: {})
    monkeypatch.setattr(M, "kept", lambda _s, _k, make: make())
    monkeypatch.setattr(M.whole, "train", lambda given, grid, *_: (read.append((given, len(grid))), given)[1])
    for name, grid in (("systems", M.SYSTEMS), ("halves", [("spa_eng", "half_blstm", 3, 2)])):
        M.learnt(spark, "", name, grid, True)
    assert read == [(posts, 9), (posts, 1)]


def test_pictures_have_all_development_words(spark, monkeypatch):
    from switchlab.operators import embed
    from switchlab.operators import experiments as X
    from switchlab.plans import models as M

    rows = spark.createDataFrame([("multi", x, 3, 2, "row", "the", None, None, np.array([2.0], np.float32).tobytes()) for x in ("blstm", "wordchar")]
                                 + [("multi", x, 3, 2, "model", None, None, None, pickle.dumps(X.NetCell("blstm", None, {}, {}, 0.5, {}))) for x in ("blstm", "wordchar")], X.LEARNT)
    monkeypatch.setattr(M, "learnt", lambda *_: rows)
    none = embed.Vectors(embed.SubwordSkipGram(dim=1), {}, {}, np.zeros((0, 1)), np.zeros(0, np.uint16), np.zeros(0, np.int64))
    monkeypatch.setattr(M, "vectors", lambda *_: none)
    monkeypatch.setattr(M, "kept", lambda _s, _k, make: make())
    every = M.gold_all(spark, SF).filter("corpus = 'multi' AND split = 'dev'").select(F.lower("tok").alias("word")).distinct()
    got = M.learnt_words(spark, SF)
    assert got.count() == 2 * every.count() == 2 * M.dev_words(spark, SF, 10_000).count() > 2 * M.dev_words(spark, SF).count()
    assert {r["vec"][0] for r in got.filter("word = 'the'").collect()} <= {2.0} and {r["vec"][0] for r in got.filter("word <> 'the'").collect()} == {0.0}


def test_crf_evaluations_leave_no_shuffle_files(spark):
    import time

    files = lambda: {x for x in spark._jsc.sc().env().blockManager().diskBlockManager().getAllFiles().mkString("\n").split("\n") if "shuffle_" in x}
    posts = spark.range(400).select(F.lit("train").alias("split"), F.array((F.col("id") % 2).cast("int")).alias("gold"), F.array(F.lit(1)).alias("n"), F.array(F.col("id") % 50).alias("h"))
    names = spark.createDataFrame([(i,) for i in range(50)], "h long")
    before = files()
    assert len(crf.fit(posts, names, crf.CRFConfig(evaluations=6)).trace) > 3
    for _ in range(50):
        if len(left := files() - before) < 24:  # those of the names
            break
        time.sleep(0.1)
    assert len(left) < 24


def test_all_vectors_have_the_printed_settings(spark, monkeypatch):
    from switchlab.operators import embed
    from switchlab.plans import models as M

    seen = []

    def fit(self, sents):
        seen.append(self)
        return embed.Vectors(self, {"a": 0, "b": 1}, {}, np.arange(2.0 * self.dim).reshape(2, -1), np.zeros(0, np.uint16), np.zeros(2, np.int64))

    monkeypatch.setattr(embed.SubwordSkipGram, "fit", fit)
    monkeypatch.setattr(M, "gold", lambda *_: None)
    monkeypatch.setattr(embed, "training_mix", lambda *_: None)
    rows = M.all_vectors(spark, "").collect()
    assert [(x.dim, x.epochs, x.rate, x.min_count, x.window) for x in seen] == [(300, 250, 1e-3, 5, 5)] * 3
    assert {(r["corpus"], r["word"], r["vec"][0], len(r["vec"])) for r in rows} == {(c, w, v, 300) for c in M.ALL for w, v in (("a", 0.0), ("b", 300.0))}


def test_training_leaves_no_broadcast_files(spark):
    import os

    from switchlab.operators import embed

    files = lambda: set(os.listdir(spark.sparkContext._temp_dir))
    posts = spark.range(40).select(F.lit("train").alias("split"), F.array((F.col("id") % 2).cast("int")).alias("gold"), F.array(F.lit(1)).alias("n"), F.array(F.col("id") % 5).alias("h"))
    sents = spark.range(50).selectExpr("array('uno', 'dos', concat('w', id % 3)) AS words")
    names = spark.createDataFrame([(i,) for i in range(5)], "h long")
    before = files()
    crf.fit(posts, names, crf.CRFConfig(evaluations=4))
    assert files() == before
    embed.SubwordSkipGram(dim=4, epochs=3, min_count=1, buckets=64).fit(sents)
    assert files() == before


def test_epochs_of_vectors_leave_no_shuffle_files(spark):
    from switchlab.operators import embed
    from switchlab.session import CLEAN_UP

    files = lambda: {x for x in spark._jsc.sc().env().blockManager().diskBlockManager().getAllFiles().mkString("\n").split("\n") if "shuffle_" in x}
    sents = spark.range(50).selectExpr("array('uno', 'dos', concat('w', id % 3)) AS words").repartition(4)
    left, was = [], spark.conf.get(CLEAN_UP, None)
    for epochs in (1, 5):
        before = files()
        embed.SubwordSkipGram(dim=4, epochs=epochs, min_count=1, buckets=64).fit(sents)
        left.append(len(files() - before))
    assert left[1] <= left[0] + 4 and spark.conf.get(CLEAN_UP, None) == was
