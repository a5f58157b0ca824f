"""Registered queries on models: sequence labeller, neural labellers, vectors, projection, experiments."""

from __future__ import annotations

from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.functions.text import hash_bucket
from switchlab.operators import annotate, baseline, crf, embed, evaluate, features, project
from switchlab.operators import experiments as X
from switchlab.operators import whole
from switchlab.session import kept
from switchlab.sources import posts

from .corpus import CLASS, HALF, SEMI, T, base_pred, corrections, foreign_tokens, gold, gold_all, halve, semi, word_lists
from .registry import add, rounded

S = X.Sample()

# ---------------------------------------------------------------- fixed weights: emissions, best path, log partition
MOVES = [[1.5, -0.75, 0.25], [-0.5, 1.25, -1.0], [0.125, -0.375, 0.875]]
FIX = T + f""", em AS (SELECT post_id, pos AS t, y, (cast('0x' || substr(md5('em:' || lower(tok) || ':' || y), 1, 7) AS bigint) % 1000 - 500) / 100.0::double AS e FROM pairs, (SELECT unnest([0, 1, 2]) AS y) WHERE corpus = 'spa_eng' AND split = 'test'),
 tr(x, y, w) AS (VALUES {', '.join(f'({i}, {j}, {w}::double)' for i, r in enumerate(MOVES) for j, w in enumerate(r))})"""


def fixed_emissions(spark: SparkSession, d: str) -> DataFrame:
    """post_id, pos (array), e (array of three scores a token) of the test posts of one corpus."""
    t = gold(spark, d).filter("corpus = 'spa_eng' AND split = 'test'")
    score = [(hash_bucket(F.concat(F.lower("tok"), F.lit(f":{y}")), "em", 1000) - 500) / 100.0 for y in range(3)]
    rows = t.groupBy("post_id").agg(F.array_sort(F.collect_list(F.struct("pos", F.array(*score).alias("e")))).alias("x"))
    return rows.select("post_id", F.transform("x", lambda v: v["pos"]).alias("pos"), F.transform("x", lambda v: v["e"]).alias("e"))


def viterbi_fixed(spark: SparkSession, d: str) -> DataFrame:
    best = fixed_emissions(spark, d).withColumn("y", crf.viterbi_column(F.col("e"), MOVES))
    return best.select("post_id", F.explode(F.arrays_zip("pos", "y")).alias("x")).select("post_id", "x.pos", F.col("x.y").alias("pred"))


add("crf_viterbi_fixed", viterbi_fixed, FIX.replace("WITH", "WITH RECURSIVE", 1) + """, rec AS (SELECT post_id, t, y, e AS s, [y] AS path FROM em WHERE t = 1
 UNION ALL SELECT post_id, t, y, s, path FROM (SELECT em.post_id, em.t, em.y, r.s + a.w + em.e AS s, list_append(r.path, em.y) AS path, row_number() OVER (PARTITION BY em.post_id, em.t, em.y ORDER BY r.s + a.w DESC, r.y) AS k FROM rec r JOIN em ON em.post_id = r.post_id AND em.t = r.t + 1 JOIN tr a ON a.x = r.y AND a.y = em.y) WHERE k = 1),
 fin AS (SELECT post_id, path FROM (SELECT *, row_number() OVER (PARTITION BY post_id ORDER BY t DESC, s DESC, y) AS k FROM rec) WHERE k = 1)
 SELECT post_id, unnest(range(1, len(path) + 1))::int AS pos, unnest(path)::int AS pred FROM fin""")
add("crf_logz_fixed", lambda s, d: rounded(fixed_emissions(s, d).select("post_id", crf.log_z_column(F.col("e"), MOVES).alias("log_z"))), FIX.replace("WITH", "WITH RECURSIVE", 1) + """, rec AS (SELECT post_id, t, y, e AS s FROM em WHERE t = 1
 UNION ALL SELECT em.post_id, em.t, em.y, max(r.s + a.w) + ln(sum(exp(r.s + a.w - r.top))) - max(a.w * 0) - (max(r.s + a.w) - max(r.top)) + max(em.e) FROM (SELECT *, max(s) OVER (PARTITION BY post_id) AS top FROM rec) r JOIN em ON em.post_id = r.post_id AND em.t = r.t + 1 JOIN tr a ON a.x = r.y AND a.y = em.y GROUP BY em.post_id, em.t, em.y),
 top AS (SELECT post_id, max(t) AS n FROM rec GROUP BY post_id)
 SELECT rec.post_id, round(max(s) + ln(sum(exp(s - m))), 6) AS log_z FROM (SELECT rec.*, max(s) OVER (PARTITION BY rec.post_id, rec.t) AS m FROM rec) rec JOIN top ON top.post_id = rec.post_id AND top.n = rec.t GROUP BY rec.post_id""")


def emissions_fixed(spark: SparkSession, d: str) -> DataFrame:
    """Sums of hashed weights over word and affix features by an exchange join."""
    t = gold(spark, d).filter("corpus = 'spa_eng' AND split = 'test'")
    each = t.select("post_id", "pos", F.explode(F.concat(F.array(features.word(F.col("tok"))), features.affixes(F.col("tok")))).alias("feature"))
    names = each.select("feature").distinct()
    weights = names.select("feature", F.explode(F.array(*[F.struct(F.lit(x).alias("label"), ((hash_bucket(F.concat(F.col("feature"), F.lit(":" + x)), "w", 1000) - 500) / 100.0).alias("w")) for x in ("lang1", "lang2")])).alias("z")).select("feature", "z.label", "z.w")
    return rounded(crf.emissions_join(each, weights))


add("crf_emissions_fixed", emissions_fixed, T + """, f AS (SELECT post_id, pos, unnest(list_concat(['w=' || lower(tok)], list_transform(range(1, least(length(tok) - 1, 4) + 1), lambda i: 'p=' || substr(lower(tok), 1, i)), list_transform(range(1, least(length(tok) - 1, 4) + 1), lambda i: 's=' || substr(lower(tok), length(tok) - i + 1, i)))) AS feature FROM pairs WHERE corpus = 'spa_eng' AND split = 'test')
 SELECT post_id, pos, label, round(sum((cast('0x' || substr(md5('w:' || feature || ':' || label), 1, 7) AS bigint) % 1000 - 500) / 100.0::double), 6) AS score FROM f, (SELECT unnest(['lang1', 'lang2']) AS label) GROUP BY ALL""")

# ---------------------------------------------------------------- count-initialised model
CW = T + """, trn AS (SELECT corpus, post_id, pos, lower(tok) AS word, gold, lag(gold) OVER (PARTITION BY corpus, post_id ORDER BY pos) AS before FROM pairs WHERE split = 'train'),
 cn AS (SELECT corpus, gold, count(*) AS n FROM trn GROUP BY ALL), cv AS (SELECT corpus, count(DISTINCT word) AS v FROM trn GROUP BY ALL), ck AS (SELECT corpus, count(*) AS k FROM cn GROUP BY ALL),
 wst AS (SELECT c.corpus, word, c.gold, ln((count(*) + 1.0) / (n + 1.0 * (v + 1))) AS w FROM trn c JOIN cn ON cn.corpus = c.corpus AND cn.gold = c.gold JOIN cv ON cv.corpus = c.corpus GROUP BY c.corpus, word, c.gold, n, v),
 wtr AS (SELECT p.corpus, p.before, p.gold, ln((p.c + 1.0) / (sum(p.c) OVER (PARTITION BY p.corpus, p.before) + 1.0 * k)) AS w FROM (SELECT corpus, before, gold, count(*) AS c FROM trn WHERE before IS NOT NULL GROUP BY ALL) p JOIN ck ON ck.corpus = p.corpus)"""
add("count_model_weights", lambda s, d: rounded(crf.count_weights(gold(s, d))[0]), CW + " SELECT corpus, word, gold, round(w, 6) AS w FROM wst")
add("transition_logodds", lambda s, d: rounded(crf.count_weights(gold(s, d))[1]), CW + " SELECT corpus, before, gold, round(w, 6) AS w FROM wtr")


# best paths by recursion over places; ties go to the first label of the fixed order
DECODE = CW.replace("WITH", "WITH RECURSIVE", 1) + """, lb AS MATERIALIZED (SELECT cn.corpus, cn.gold, list_position(['lang1','lang2','lang3','ne','other','mixed','ambiguous','fw','unk'], cn.gold) AS y, round(ln(1.0 / (n + 1.0 * (v + 1))), 6) AS miss FROM cn JOIN cv ON cv.corpus = cn.corpus),
 bt AS (SELECT corpus, before, sum(c) AS t FROM (SELECT corpus, before, count(*) AS c FROM trn WHERE before IS NOT NULL GROUP BY ALL) GROUP BY ALL),
 mv AS MATERIALIZED (SELECT a.corpus, a.y AS x, b.y, coalesce(round(w, 6), round(ln(1.0 / (coalesce(t, 0) + 1.0 * k)), 6)) AS w FROM lb a JOIN lb b ON a.corpus = b.corpus JOIN ck ON ck.corpus = a.corpus LEFT JOIN bt ON bt.corpus = a.corpus AND bt.before = a.gold LEFT JOIN wtr ON wtr.corpus = a.corpus AND wtr.before = a.gold AND wtr.gold = b.gold),
 em AS MATERIALIZED (SELECT p.corpus, post_id, pos AS t, lb.y, coalesce(round(w, 6), miss) AS e FROM pairs p JOIN lb ON lb.corpus = p.corpus LEFT JOIN wst ON wst.corpus = p.corpus AND wst.word = lower(p.tok) AND wst.gold = lb.gold WHERE split = 'test'),
 rec AS (SELECT corpus, post_id, t, y, e AS s, [y] AS path FROM em WHERE t = 1
 UNION ALL SELECT corpus, post_id, t, y, s, path FROM (SELECT em.corpus, em.post_id, em.t, em.y, r.s + a.w + em.e AS s, list_append(r.path, em.y) AS path, row_number() OVER (PARTITION BY em.corpus, em.post_id, em.t, em.y ORDER BY r.s + a.w DESC, r.y) AS k FROM rec r JOIN em ON em.corpus = r.corpus AND em.post_id = r.post_id AND em.t = r.t + 1 JOIN mv a ON a.corpus = em.corpus AND a.x = r.y AND a.y = em.y) WHERE k = 1),
 fin AS (SELECT corpus, post_id, path FROM (SELECT *, row_number() OVER (PARTITION BY corpus, post_id ORDER BY t DESC, s DESC, y) AS k FROM rec) WHERE k = 1)
 SELECT corpus, post_id, unnest(range(1, len(path) + 1))::int AS pos, unnest(list_transform(path, lambda y: ['lang1','lang2','lang3','ne','other','mixed','ambiguous','fw','unk'][y])) AS pred FROM fin"""
add("count_model_decode", lambda s, d: crf.count_decode(gold(s, d)), DECODE)
add("feature_logodds", lambda s, d: rounded(annotate.ranked(crf.count_weights(gold(s, d))[0].filter(F.col("gold").isin("lang1", "lang2")).withColumn("w", F.round("w", 6)), ["corpus", "gold"], [F.desc("w"), F.col("word")], 20)), CW + " SELECT * FROM (SELECT corpus, word, gold, round(w, 6) AS w, row_number() OVER (PARTITION BY corpus, gold ORDER BY round(w, 6) DESC, word)::int AS rank FROM wst WHERE gold IN ('lang1', 'lang2')) WHERE rank <= 20")


# ---------------------------------------------------------------- distributed sequence labeller
def encoded(spark: SparkSession, d: str, corpus: str, level: int = 3, context: int = 2) -> tuple[DataFrame, DataFrame]:
    t = X.sample_posts(gold(spark, d).filter(F.col("corpus") == corpus), S)
    spec = features.FeatureSpec(level=level, context=context, accent=corpus == "spa_eng")
    f = crf.nested_features(t, spec)
    return crf.hashed(f), crf.kept_hashes(f, spec)


def trained(spark: SparkSession, d: str, corpus: str = "spa_eng") -> tuple[crf.CRFModel, DataFrame, DataFrame]:
    enc, names = encoded(spark, d, corpus)
    key = (spark.sparkContext.applicationId, d, corpus)
    if key not in _MODELS:
        _MODELS[key] = crf.fit(enc, names, crf.CRFConfig(evaluations=15))
    return _MODELS[key], enc, names


_MODELS: dict[tuple[str, str, str], crf.CRFModel] = {}

add("crf_predict", lambda s, d: (lambda m: m[0].predict(m[1].filter("split = 'test'")))(trained(s, d)))
add("crf_top_transitions", lambda s, d: trained(s, d)[0].top_transitions(s))


def crf_cross_rank(spark: SparkSession, d: str) -> DataFrame:
    """Rank of each language-to-language move among all moves."""
    from pyspark.sql import Window

    m = trained(spark, d)[0].transitions(spark)
    ranked = m.withColumn("rank", F.rank().over(Window.orderBy(F.desc("weight"))))  # K * K rows
    return ranked.filter(F.col("from_label").isin("lang1", "lang2") & F.col("to_label").isin("lang1", "lang2"))


def crf_top_features(spark: SparkSession, d: str) -> DataFrame:
    model, _, names = trained(spark, d)
    return annotate.ranked(model.state_weights(spark, names), ["label"], [F.desc("weight"), F.col("feature")], 10)


add("crf_cross_rank", crf_cross_rank)
add("crf_top_features", crf_top_features)


def bootstrap_sources(spark: SparkSession, d: str) -> DataFrame:
    """corpus, post_id, pos, tok, source, label: training posts with labels of three origins.

    A hashed third of the training posts is annotated by rules, lists and
    corrections (``own``), a third comes under each of two foreign label schemes
    and is mapped by hand.
    """
    t = gold(spark, d).filter("split = 'train'").withColumn("third", hash_bucket(F.col("post_id"), "origin", 3))
    own = semi(spark, d).join(t.filter("third = 0").select("corpus", "post_id", "pos"), ["corpus", "post_id", "pos"], "left_semi")
    mapped = annotate.map_labels(foreign_tokens(spark, d), annotate.label_map(spark)).select("corpus", "post_id", "pos", "source", "label")
    other = t.filter("third > 0").select("corpus", "post_id", "pos", "tok").join(mapped, ["corpus", "post_id", "pos"])
    cols = ["corpus", "post_id", "pos", "tok", "source", "label"]
    return own.withColumn("source", F.lit("own")).select(*cols).unionByName(other.select(*cols))


ORIGIN = "cast('0x' || substr(md5('origin:' || post_id), 1, 7) AS bigint) % 3"
add("bootstrap_sources", bootstrap_sources, SEMI + f""" SELECT corpus, post_id, pos, tok, CASE WHEN {ORIGIN} = 0 THEN 'own' WHEN corpus = 'spa_eng' THEN 'query' ELSE 'chat' END AS source,
 CASE WHEN {ORIGIN} = 0 THEN label WHEN gold IN ('lang1', 'lang2', 'ne', 'other') THEN gold ELSE 'unk' END AS label FROM sa WHERE split = 'train'""")
_BOOT: dict[tuple[str, str], crf.CRFModel] = {}
GRAMS = features.FeatureSpec(level=1, context=0)


def bootstrap_model(spark: SparkSession, d: str) -> crf.CRFModel:
    """The character-n-gram labeller learnt from the three origins."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _BOOT:
        whole = bootstrap_sources(spark, d).select(F.lit("both").alias("corpus"), _own_id().alias("post_id"), "pos", "tok", F.col("label").alias("gold"), F.lit("train").alias("split"))
        f = crf.nested_features(X.sample_posts(whole, S), GRAMS)
        _BOOT[key] = crf.fit(crf.hashed(f), crf.kept_hashes(f, GRAMS), crf.CRFConfig(evaluations=15))
    return _BOOT[key]


def _own_id() -> F.Column:
    """Posts of both corpora in one: ids apart."""
    return F.when(F.col("corpus") == "hin_eng", F.col("post_id") + 1_000_000_000).otherwise(F.col("post_id"))


def bootstrap(spark: SparkSession, d: str) -> DataFrame:
    """The unlabelled pool (conversation turns) as that labeller labels it; posts that it finds switched stay."""
    pool = posts.posts_from_conversations(spark, d).select(F.lit("pool").alias("corpus"), (F.col("thread") * 1000 + F.col("turn")).alias("post_id"), "text")
    toks = posts.tokens(pool, "corpus", "post_id").withColumn("gold", F.lit("unk")).withColumn("split", F.lit("pool"))
    pred = bootstrap_model(spark, d).predict(crf.hashed(crf.nested_features(toks, GRAMS)))
    return annotate.select_switched(pred).select("corpus", "post_id", "pos", "pred")


def bootstrap_grown(spark: SparkSession, d: str) -> DataFrame:
    """The annotated corpus, and the test posts that the labeller finds switched, with their corrections."""
    t = gold(spark, d).filter("split = 'test'")
    pred = bootstrap_test(spark, d).select("corpus", "post_id", "pos", "pred").join(t.select("corpus", "post_id", "pos", "tok"), ["corpus", "post_id", "pos"])
    start = bootstrap_sources(spark, d).withColumnRenamed("label", "gold")
    return annotate.grow(start, pred, corrections(spark, d))


def bootstrap_test(spark: SparkSession, d: str) -> DataFrame:
    """Predictions for the whole test part of both corpora, with corpus and gold label."""
    t = gold(spark, d).filter("split = 'test'")
    both = t.withColumn("own", F.col("corpus")).withColumn("corpus", F.lit("both")).withColumn("post_id", F.when(F.col("own") == "hin_eng", F.col("post_id") + 1_000_000_000).otherwise(F.col("post_id"))).drop("own")
    pred = bootstrap_model(spark, d).predict(crf.hashed(crf.nested_features(both, GRAMS)))
    second = F.col("post_id") >= 1_000_000_000
    return pred.withColumn("corpus", F.when(second, "hin_eng").otherwise("spa_eng")).withColumn("post_id", F.when(second, F.col("post_id") - 1_000_000_000).otherwise(F.col("post_id")))


add("bootstrap", bootstrap)
add("bootstrap_grown", bootstrap_grown)
add("w_bootstrap", lambda s, d: rounded(evaluate.weighted_f1(bootstrap_test(s, d)).withColumn("system", F.lit("bootstrap crf"))))


# ---------------------------------------------------------------- experiments
def superset(spark: SparkSession, d: str) -> DataFrame:
    def make() -> DataFrame:
        every = gold_all(spark, d)
        mine = F.broadcast(halve(every).join(F.broadcast(X._first(every, "train", S.train)), ["corpus", "post_id"], "left_semi"))  # of the sample's posts
        return X.with_halves(X.superset_of_pairs(gold(spark, d), every, word_lists(spark, d), S), mine)

    return kept(spark, ("superset", d), make)


def every_post(spark: SparkSession, d: str) -> DataFrame:
    """All posts of all corpora, encoded; those of ``multi`` are the pairs', written once."""
    def make() -> DataFrame:
        return X.with_halves(X.encoded_superset(gold(spark, d), word_lists(spark, d)), halve(gold(spark, d)))

    return X.with_multi(kept(spark, ("posts", d), make))


def vectors(spark: SparkSession, d: str, corpus: str = "multi"):  # noqa: ANN201
    """Each corpus has vectors of its own; those of ``multi`` are learnt from all."""
    key = (spark.sparkContext.applicationId, d, corpus)
    if key not in _VECTORS:
        _VECTORS[key] = X.small_vectors(spark, d, gold(spark, d), S, corpus)
    return _VECTORS[key]


def vector_sets(spark: SparkSession, d: str, corpora: Iterable[str]) -> dict[str, object]:
    """The vectors of each corpus; sets not learnt yet are learnt side by side, and the posts are encoded meanwhile."""
    names = sorted(set(corpora))
    if any((spark.sparkContext.applicationId, d, c) not in _VECTORS for c in names):
        gold(spark, d)  # all of them read it
        with ThreadPoolExecutor(3) as pool:
            for job in [pool.submit(every_post, spark, d), *(pool.submit(vectors, spark, d, c) for c in names)]:
                job.result()
    return {c: vectors(spark, d, c) for c in names}


_VECTORS: dict[tuple[str, str, str], object] = {}


def learnt(spark: SparkSession, d: str, name: str, grid: list[tuple[str, str, int, int]], neural: bool) -> DataFrame:
    """The models of a grid, and their transitions and feature families; a grid with networks learns from all training posts."""
    if neural:
        own = vector_sets(spark, d, (c for c, *_ in grid))
        return kept(spark, (f"learnt_{name}", d), lambda: whole.train(every_post(spark, d), grid, S, own))
    return kept(spark, (f"learnt_{name}", d), lambda: X.train_cells(superset(spark, d), X.cells(spark, grid), S))


def labelled(spark: SparkSession, d: str, name: str, grid: list[tuple[str, str, int, int]]) -> DataFrame:
    """A row a token of all development and test posts for each cell of a grid with networks."""
    return whole.label_posts(every_post(spark, d), learnt(spark, d, name, grid, True), vector_sets(spark, d, (c for c, *_ in grid)))


def confusion(rows: DataFrame) -> DataFrame:
    return rows.groupBy(*X.CELL, "split", "gold", "pred").agg(F.count("*").alias("n"))


def counts(spark: SparkSession, d: str, name: str, grid: list[tuple[str, str, int, int]], neural: bool) -> DataFrame:
    """Confusion rows of a grid over all development and test posts."""
    if neural:
        return kept(spark, (f"counts_{name}", d), lambda: confusion(labelled(spark, d, name, grid)))
    return kept(spark, (f"counts_{name}", d), lambda: X.label_posts(superset(spark, d), learnt(spark, d, name, grid, False), counts=True))


PAIRS = ("spa_eng", "hin_eng")
ALL = (*PAIRS, "multi")
SYSTEMS = [(c, s, 3, 2) for c in ALL for s in ("crf", "blstm", "wordchar")]


def systems(spark: SparkSession, d: str) -> DataFrame:
    """A row a token of all development and test posts for each system."""
    return kept(spark, ("systems", d), lambda: labelled(spark, d, "systems", SYSTEMS))


def system_counts(spark: SparkSession, d: str) -> DataFrame:
    return confusion(systems(spark, d))


def crf_grid(corpus: str) -> list[tuple[str, str, int, int]]:
    return [(corpus, "crf", v, c) for v in range(1, 7) for c in range(3)]


def grid_of(corpus: str):  # noqa: ANN201
    def run(spark: SparkSession, d: str) -> DataFrame:
        got = X.weighted(counts(spark, d, f"grid_{corpus}", crf_grid(corpus), False))
        base = evaluate.weighted_f1(base_pred(spark, d)).filter(F.col("corpus") == corpus).select("corpus", F.lit("lexicon").alias("system"), F.lit(0).alias("level"), F.lit(0).alias("context"), "f1_weighted")
        return rounded(base.unionByName(got))

    return run


add("w_table6", grid_of("hin_eng"))
add("w_table7", grid_of("spa_eng"))


def best_crf(spark: SparkSession, d: str) -> DataFrame:
    """What the best CRF of each pair has learnt: the cell of Tables 6 and 7 of best development score."""
    out = None
    for c in PAIRS:
        best = X.best_cells(counts(spark, d, f"grid_{c}", crf_grid(c), False))
        got = learnt(spark, d, f"grid_{c}", crf_grid(c), False).join(F.broadcast(best), X.CELL, "left_semi")  # one row
        out = got if out is None else out.unionByName(got)
    return out


def w_table8(spark: SparkSession, d: str) -> DataFrame:
    model = X.weighted(system_counts(spark, d)).select("corpus", "system", "f1_weighted")
    base = evaluate.weighted_f1(base_pred(spark, d, True)).select("corpus", F.lit("lexicon").alias("system"), "f1_weighted")
    return rounded(evaluate.gains(base.unionByName(model), "lexicon"))


add("w_table8", w_table8)
add("w_best_cells", lambda s, d: X.best_cells(counts(s, d, "grid_spa_eng", crf_grid("spa_eng"), False)).unionByName(X.best_cells(counts(s, d, "grid_hin_eng", crf_grid("hin_eng"), False))))
add("w_table9", lambda s, d: annotate.ranked(best_crf(s, d).filter("kind = 'transition'").select("corpus", F.col("a").alias("from_label"), F.col("b").alias("to_label"), F.col("value").alias("weight")), ["corpus"], [F.desc("weight"), F.col("from_label"), F.col("to_label")], 10))
add("w_table10", lambda s, d: rounded(X.scores(system_counts(s, d)).filter(F.col("label").isin("lang1", "lang2", "ne") & (F.col("corpus") != "multi")).groupBy("corpus", "system").agg(*[F.max(F.when(F.col("label") == x, F.col("f1"))).alias(x) for x in ("lang1", "lang2", "ne")])))


def importance(spark: SparkSession, d: str) -> DataFrame:
    """Mean of the largest absolute weight of each feature by family, in the CRFs of all families (coarse and universal tags) and context 2."""
    out = None
    for c in PAIRS:
        got = learnt(spark, d, f"grid_{c}", crf_grid(c), False).filter("kind = 'family' AND level >= 5 AND context = 2").select("corpus", "level", F.col("a").alias("family"), F.col("value").alias("mean_abs_weight"))
        out = got if out is None else out.unionByName(got)
    return rounded(out)


add("w_importance", importance)
add("w_halving", lambda s, d: rounded(halving(s, d)))


def halving(spark: SparkSession, d: str) -> DataFrame:
    """F1 of each system with all and with half of its training posts, and the drop in points."""
    half = counts(spark, d, "halves", [(c, f"half_{s}", 3, 2) for c in PAIRS for s in ("crf", "blstm", "wordchar")], True)
    h = X.weighted(half).select("corpus", F.regexp_replace("system", "half_", "").alias("system"), F.col("f1_weighted").alias("f1_half"))
    full = X.weighted(system_counts(spark, d)).select("corpus", "system", F.col("f1_weighted").alias("f1_full"))
    return full.join(h, ["corpus", "system"]).withColumn("drop_points", 100 * (F.col("f1_full") - F.col("f1_half")))


def halving_baseline(spark: SparkSession, d: str) -> DataFrame:
    """The majority floor learnt from all and from half of the training posts."""
    t = gold(spark, d)
    half = halve(t).select("corpus", "post_id")
    small = t.filter("split = 'train'").join(half, ["corpus", "post_id"], "left_semi").unionByName(t.filter("split <> 'train'"))
    f = lambda x, n: evaluate.weighted_f1(baseline.majority(x)).withColumnRenamed("f1_weighted", n)
    return rounded(f(t, "f1_full").join(f(small, "f1_half"), "corpus"))


MAJ = """, {n} AS (SELECT corpus, (2.0 * sum(n) FILTER (gold = pred)::double / (sum(n) FILTER (gold = pred) + sum(n))) * sum(n) FILTER (gold = pred) / sum(n) AS w FROM (SELECT p.corpus, gold, m.pred, count(*) AS n FROM pairs p JOIN (SELECT corpus, arg_min(gold, (-n, gold)) AS pred FROM (SELECT corpus, gold, count(*) AS n FROM pairs {j} WHERE split = 'train' GROUP BY ALL) GROUP BY corpus) m ON m.corpus = p.corpus WHERE split = 'test' GROUP BY ALL) GROUP BY corpus)"""
add("halving_baseline", halving_baseline, T + ", " + CLASS + HALF + MAJ.format(n="mf", j="") + MAJ.format(n="mh", j="SEMI JOIN hv USING (corpus, post_id)") + " SELECT mf.corpus, round(mf.w, 6) AS f1_full, round(mh.w, 6) AS f1_half FROM mf JOIN mh ON mf.corpus = mh.corpus")
add("w_windows", lambda s, d: rounded(X.weighted(counts(s, d, "windows", [(c, "wordchar", 3, w) for c in PAIRS for w in (1, 2, 3)], True)).withColumnRenamed("context", "window").drop("level")))
add("blstm_variants", lambda s, d: rounded(X.weighted(counts(s, d, "blstm-variants", [("spa_eng", v, 3, 2) for v in ("blstm", "blstm_random", "blstm_one_way")], True)).drop("level", "context")))
add("wordchar_variants", lambda s, d: rounded(X.weighted(counts(s, d, "wordchar-variants", [("spa_eng", v, 3, 2) for v in ("wordchar", "wordchar_word", "wordchar_char")], True)).drop("level", "context")))


def token_labels(system: str):  # noqa: ANN201
    """A row a token of the whole test part."""
    return lambda s, d: systems(s, d).filter((F.col("system") == system) & (F.col("split") == "test")).select("corpus", "post_id", "pos", "gold", "pred")


add("blstm_predict", token_labels("blstm"))
add("wordchar_predict", token_labels("wordchar"))


def w_accent(spark: SparkSession, d: str) -> DataFrame:
    """Development score of one corpus with and without the accent feature."""
    t = X.sample_posts(gold(spark, d).filter("corpus = 'spa_eng'"), S)
    out = None
    for on in (True, False):
        enc = X.encoded_superset(t, word_lists(spark, d), on)
        cell = X.train_cells(enc, X.cells(spark, [("spa_eng", "crf", 2, 0)]), S)
        got = X.weighted(X.label_posts(enc, cell, counts=True), "dev").select("corpus", F.lit(on).alias("accent"), "f1_weighted")
        out = got if out is None else out.unionByName(got)
    return rounded(out)


add("w_accent", w_accent)


def wordchar_windows(spark: SparkSession, d: str) -> DataFrame:
    """The two words on each side of every token, padded at the edges."""
    t = posts.nest(gold(spark, d).select("corpus", "post_id", "pos", "tok"))
    at = lambda i: F.coalesce(F.get("seq", i)["tok"], F.lit("<pad>"))
    each = t.select("corpus", "post_id", "seq", F.posexplode("seq").alias("i", "x"))
    near = [F.when(F.col("i") + k >= 0, at(F.col("i") + k)).otherwise("<pad>") for k in range(-2, 3)]
    return each.select("corpus", "post_id", "x.pos", F.concat_ws("\x01", *near).alias("window"))


add("wordchar_windows", wordchar_windows, T + " SELECT corpus, post_id, pos, " + " || chr(1) || ".join("tok" if k == 0 else f"coalesce({'lag' if k < 0 else 'lead'}(tok, {abs(k)}) OVER w, '<pad>')" for k in range(-2, 3)) + " AS \"window\" FROM pairs WINDOW w AS (PARTITION BY corpus, post_id ORDER BY pos)")

# ---------------------------------------------------------------- vectors
MIX = T + """, ms AS (SELECT 'mono_' || lang AS source, unnest(regexp_split_to_array(text, '[.!?\n]+')) AS s FROM documents WHERE lang IN ('en','es','de')),
 mixw AS (SELECT source, list_transform(list_filter(regexp_extract_all(s, '{rx}'), lambda t: regexp_matches(t, '^[\\p{L}]')), lambda t: lower(t)) AS words FROM ms
  UNION ALL SELECT 'switched_' || corpus, list(lower(regexp_replace(tok, '^#', '')) ORDER BY pos, tok) FROM pairs WHERE split = 'train' GROUP BY corpus, post_id), mix AS (SELECT * FROM mixw WHERE len(words) > 1)"""
MIX = MIX.replace("{rx}", __import__("switchlab.functions.text", fromlist=["TOKEN"]).TOKEN.replace("'", "''"))


def mix(spark: SparkSession, d: str) -> DataFrame:
    return embed.training_mix(spark, d, gold(spark, d))


add("embed_mix", lambda s, d: mix(s, d).groupBy("source").agg(F.count("*").alias("sentences"), F.sum(F.size("words")).alias("words")), MIX + " SELECT source, count(*)::bigint AS sentences, sum(len(words))::bigint AS words FROM mix GROUP BY source")
add("embed_vocab", lambda s, d: embed.vocabulary(mix(s, d)), MIX + " SELECT word, count(*)::bigint AS n FROM (SELECT unnest(words) AS word FROM mix) GROUP BY word HAVING count(*) >= 5")
add("embed_pairs", lambda s, d: embed.pairs(mix(s, d).filter("source LIKE 'switched%'"), 2), MIX + ", ix AS (SELECT words, unnest(range(1, len(words) + 1)) AS i FROM mix WHERE source LIKE 'switched%'), nr AS (SELECT words[i] AS centre, words[i + k] AS context FROM ix, (SELECT unnest([-2, -1, 1, 2]) AS k) WHERE i + k BETWEEN 1 AND len(words)) SELECT centre, context, count(*)::bigint AS n FROM nr GROUP BY ALL")


def all_vectors(spark: SparkSession, d: str) -> DataFrame:
    """corpus, word, vec of the three sets, one a pair, one of both, in the printed settings: 300 dimensions, 250 epochs at a rate of 0.001, words that occur 5 times."""
    out = None
    for c in ALL:
        own = embed.SubwordSkipGram().fit(embed.training_mix(spark, d, gold(spark, d), c))
        got = own.frame(spark).select(F.lit(c).alias("corpus"), "word", "vec")
        out = got if out is None else out.unionByName(got)
    return out


add("embed_vectors", all_vectors)
add("embed_neighbours", lambda s, d: embed.neighbours(vectors(s, d).frame(s), "the", 10))


def word2vec(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.ml.feature import Word2Vec

    part = mix(spark, d).filter("source LIKE 'switched%'").select("words")
    return Word2Vec(vectorSize=16, minCount=5, maxIter=1, stepSize=0.025, seed=1, inputCol="words", outputCol="v").fit(part).getVectors().select("word", F.col("vector").cast("string").alias("vector"))


add("embed_word2vec", word2vec)


def cosine_topk(spark: SparkSession, d: str) -> DataFrame:
    """The ten nearest of vector 0 by cosine."""
    v = posts.read(spark, d, "embeddings").select(F.col("vec_id").cast("string").alias("word"), F.col("embedding").alias("vec"))
    return rounded(embed.neighbours(v, "0").withColumn("cosine", F.round("cosine", 6)).select(F.col("word").cast("long").alias("vec_id"), "cosine"))


add("cosine_topk", cosine_topk, "WITH q AS (SELECT list_transform(embedding, lambda x: x::double) AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_cosine_similarity(list_transform(embedding, lambda x: x::double), e), 6) AS cosine FROM embeddings, q WHERE vec_id <> 0 ORDER BY list_cosine_similarity(list_transform(embedding, lambda x: x::double), e) DESC, vec_id::varchar LIMIT 10")


def pca_embeddings(spark: SparkSession, d: str) -> DataFrame:
    return rounded(project.pca2(posts.read(spark, d, "embeddings"), "embedding").select("vec_id", "label", "x", "y"), 4)


add("pca_embeddings", pca_embeddings)
add("pca_separation", lambda s, d: rounded(project.separation(posts.read(s, d, "embeddings"), [F.get("embedding", F.lit(i)) for i in range(64)], key="vec_id")), """WITH x AS (SELECT vec_id, label, unnest(embedding)::double AS v, unnest(range(64)) AS i FROM embeddings), c AS (SELECT label AS other, i, avg(v) AS m FROM x GROUP BY ALL),
 d AS (SELECT vec_id, label, other, round(sum((v - m) * (v - m)), 9) AS d FROM x JOIN c USING (i) GROUP BY ALL), b AS (SELECT vec_id, label, arg_min(other, (d, other)) AS best FROM d GROUP BY ALL)
 SELECT label, count(*)::bigint AS n, round(avg((best = label)::int), 6) AS own_nearest_share FROM b GROUP BY label""")


def dev_words(spark: SparkSession, d: str, share: int = 5000) -> DataFrame:
    """word, label of a hashed half (``share`` in 10,000) of the development words of the combined corpus; the label is the most frequent one."""
    dev = gold_all(spark, d).filter("corpus = 'multi' AND split = 'dev'").select(F.lower("tok").alias("word"), "gold")
    n = dev.filter(hash_bucket(F.col("word"), "picture", 10000) < share).groupBy("word", "gold").agg(F.count("*").alias("n"))
    return n.groupBy("word").agg(F.min(F.struct((-F.col("n")).alias("m"), "gold")).alias("o")).select("word", F.col("o.gold").alias("label"))


add("dev_words", dev_words, T + """, dw AS (SELECT lower(tok) AS word, CASE WHEN corpus = 'hin_eng' AND gold = 'lang2' THEN 'lang3' ELSE gold END AS label, count(*) AS n FROM pairs WHERE split = 'dev' GROUP BY ALL)
 SELECT word, arg_min(label, (-n, label)) AS label FROM dw WHERE cast('0x' || substr(md5('picture:' || word), 1, 7) AS bigint) % 10000 < 5000 GROUP BY word""")


def pca_words(spark: SparkSession, d: str) -> DataFrame:
    """Development words by the vectors that the networks start from, with label and colour."""
    v = vectors(spark, d).frame(spark)
    return rounded(project.coloured(project.pca2(dev_words(spark, d).join(v, "word"))).select("word", "label", "colour", "x", "y"), 4)


def learnt_words(spark: SparkSession, d: str) -> DataFrame:
    """system, word, label, vec: what both networks of the combined corpus have learnt for all development words."""
    nets = learnt(spark, d, "systems", SYSTEMS, True).filter("corpus = 'multi' AND system IN ('blstm', 'wordchar')")
    return kept(spark, ("learnt_words", d), lambda: whole.word_vectors(nets, dev_words(spark, d, 10_000), vectors(spark, d)))


def w_fig5(spark: SparkSession, d: str) -> DataFrame:
    """Two pictures: each network's word representations, projected apart."""
    out = None
    for system in ("blstm", "wordchar"):
        own = learnt_words(spark, d).filter(F.col("system") == system)
        got = project.coloured(project.pca2(own)).select("system", "word", "label", "colour", "x", "y")
        out = got if out is None else out.unionByName(got)
    return rounded(out, 4)


def fig5_separation(spark: SparkSession, d: str) -> DataFrame:
    """How many words of each label lie nearest their own label's centre, in each network."""
    out = None
    for system in ("blstm", "wordchar"):
        own = learnt_words(spark, d).filter(F.col("system") == system)
        got = project.separation(own, [F.get("vec", F.lit(i)) for i in range(S.dim)], key="word").withColumn("system", F.lit(system))
        out = got if out is None else out.unionByName(got)
    return rounded(out)


add("pca_words", pca_words)
add("w_fig5", w_fig5)
add("w_fig5_separation", fig5_separation)
