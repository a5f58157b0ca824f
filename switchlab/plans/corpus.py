"""Registered queries on the gold corpora: metrics, statistics, annotation, baseline, scores, features."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.functions import switching, text
from switchlab.operators import annotate, baseline, clean, evaluate, features, metrics, stats
from switchlab.session import kept
from switchlab.sources import fixture, lexicon, posts

from .registry import add, rounded

T = fixture.duck_prefix()
LW = "('lang1','lang2','lang3','fw')"
L3 = "('lang1','lang2','lang3')"


def gold(spark: SparkSession, d: str) -> DataFrame:
    return fixture.tokens(spark, d)


def gold_all(spark: SparkSession, d: str) -> DataFrame:
    return fixture.tokens(spark, d, "tokens")


def word_lists(spark: SparkSession, d: str) -> DataFrame:
    """The lexicon, read from its documents once an application."""
    return kept(spark, ("lexicon", d), lambda: lexicon.lexicon(spark, d))


def on_tokens(f, every: bool = False):  # noqa: ANN001, ANN201
    return lambda spark, d: rounded(f((gold_all if every else gold)(spark, d)))


add("gold_tokens", gold, T + " SELECT * FROM pairs")
add("combine_pairs", gold_all, T + " SELECT * FROM tokens")

# ---------------------------------------------------------------- metrics
M_SQL = """ SELECT corpus, count(*)::bigint AS k, sum(n)::bigint AS words, round(CASE WHEN count(*) <= 1 THEN 0.0 ELSE (1 - sum(n * n)::double / (sum(n) * sum(n))) / ((count(*) - 1) * (sum(n * n)::double / (sum(n) * sum(n)))) END, 6) AS m_index
 FROM (SELECT corpus, gold, count(*) AS n FROM pairs WHERE gold IN """ + L3 + " GROUP BY corpus, gold) GROUP BY corpus"
add("m_index", on_tokens(metrics.m_index), T + M_SQL)
add("m_index_k3", on_tokens(lambda t: metrics.m_index(t, k=3, langs=("lang1", "lang2", "fw"))), T + """ SELECT corpus, 3::bigint AS k, sum(n)::bigint AS words, round((1 - sum(n * n)::double / (sum(n) * sum(n))) / (2 * (sum(n * n)::double / (sum(n) * sum(n)))), 6) AS m_index
 FROM (SELECT corpus, gold, count(*) AS n FROM pairs WHERE gold IN ('lang1','lang2','fw') GROUP BY corpus, gold) GROUP BY corpus""")
add("m_index_multi", on_tokens(lambda t: metrics.m_index(t.filter("corpus = 'multi'")), True), T + M_SQL.replace("FROM pairs WHERE", "FROM tokens WHERE corpus = 'multi' AND"))


def i_sql(source: str, partition: str, keep: str, differs: str) -> str:
    return T + f""" SELECT corpus, sum(CASE WHEN {differs} THEN 1 ELSE 0 END)::bigint AS switches, count(b)::bigint AS pairs, round(sum(CASE WHEN {differs} THEN 1 ELSE 0 END)::double / nullif(count(b), 0), 6) AS i_index
 FROM (SELECT corpus, gold AS g, lag(gold) OVER (PARTITION BY {partition} ORDER BY post_id, pos) AS b FROM {source} {keep}) GROUP BY corpus"""


KEEP = f"WHERE gold IN {L3}"
add("i_index_post", on_tokens(metrics.i_index), i_sql("pairs", "corpus, post_id", KEEP, "g <> b"))
add("i_index_corpus", on_tokens(lambda t: metrics.i_index(t, scope="corpus")), i_sql("pairs", "corpus", KEEP, "g <> b"))
add("i_index_all_tags", on_tokens(lambda t: metrics.i_index(t, mode="all_tags")), i_sql("pairs", "corpus, post_id", "", "g <> b"))
add("i_index_adjacent", on_tokens(lambda t: metrics.i_index(t, mode="adjacent")), i_sql("pairs", "corpus, post_id", "", f"g <> b AND g IN {L3} AND b IN {L3}"))
add("i_index_adjacent_corpus", on_tokens(lambda t: metrics.i_index(t, mode="adjacent", scope="corpus")), i_sql("pairs", "corpus", "", f"g <> b AND g IN {L3} AND b IN {L3}"))

CMI = f"""cmi AS (SELECT corpus, post_id, count(*)::bigint AS n, (count(*) - count(*) FILTER (gold IN {LW}))::bigint AS u,
  greatest(count(*) FILTER (gold = 'lang1'), count(*) FILTER (gold = 'lang2'), count(*) FILTER (gold = 'lang3'), count(*) FILTER (gold = 'fw'))::bigint AS max_w FROM {{src}} GROUP BY corpus, post_id),
cmis AS (SELECT *, CASE WHEN n > u THEN 100.0 * (n - u - max_w)::double / (n - u) ELSE 0.0 END AS cmi FROM cmi)"""
CP = T + ", " + CMI.format(src="pairs")
add("cmi_utterance", on_tokens(metrics.cmi), CP + " SELECT corpus, post_id, n, u, max_w, round(cmi, 6) AS cmi FROM cmis")
add("cmi_nested", on_tokens(lambda t: metrics.cmi_nested(metrics.tag_lists(t))), CP + " SELECT corpus, post_id, n, u, max_w, round(cmi, 6) AS cmi FROM cmis")
SUMMARY = " SELECT corpus, count(*)::bigint AS posts, count(*) FILTER (cmi > 0)::bigint AS cs_posts, round(avg(cmi), 6) AS cmi_all, round(avg(cmi) FILTER (cmi > 0), 6) AS cmi_mixed FROM cmis GROUP BY corpus"
add("cmi_summary", on_tokens(metrics.cmi_summary), CP + SUMMARY)


def report_sql(src: str, group: str = "corpus", extra: str = "") -> str:
    return T + ", " + CMI.format(src=src) + f""", sp AS (SELECT DISTINCT corpus, post_id, split FROM {src}),
 w AS (SELECT corpus, post_id, gold AS g, lag(gold) OVER (PARTITION BY corpus, post_id ORDER BY pos) AS b FROM {src} WHERE gold IN {L3}),
 p AS (SELECT corpus, post_id, count(*) FILTER (g = 'lang1') AS a1, count(*) FILTER (g = 'lang2') AS a2, count(*) FILTER (g = 'lang3') AS a3, count(*) FILTER (g <> b) AS s, count(b) AS q FROM w GROUP BY corpus, post_id),
 x AS (SELECT c.corpus, sp.split, cmi, coalesce(a1, 0) AS a1, coalesce(a2, 0) AS a2, coalesce(a3, 0) AS a3, coalesce(s, 0) AS s, coalesce(q, 0) AS q FROM cmis c JOIN sp ON c.corpus = sp.corpus AND c.post_id = sp.post_id LEFT JOIN p ON c.corpus = p.corpus AND c.post_id = p.post_id),
 y AS (SELECT {group.replace('ROLLUP ', '').strip('()') if not extra else extra}, sum(a1)::double AS a1, sum(a2)::double AS a2, sum(a3)::double AS a3, sum(s) AS s, sum(q) AS q, avg(cmi) AS ca, avg(cmi) FILTER (cmi > 0) AS cm FROM x GROUP BY {group}),
 z AS (SELECT *, (a1 * a1 + a2 * a2 + a3 * a3) / ((a1 + a2 + a3) * (a1 + a2 + a3)) AS sq, (a1 > 0)::int + (a2 > 0)::int + (a3 > 0)::int AS k FROM y)
 SELECT {extra or group}, round(CASE WHEN k = 0 THEN NULL WHEN k = 1 THEN 0 ELSE (1 - sq) / ((k - 1) * sq) END, 6) AS m_index, round(s::double / nullif(q, 0), 6) AS i_index, round(ca, 6) AS cmi_all, round(cm, 6) AS cmi_mixed FROM z"""


add("metrics_report", on_tokens(metrics.report), report_sql("pairs"))
add("metrics_report_multi", on_tokens(metrics.report, True), report_sql("tokens"))
add("metrics_rollup", on_tokens(metrics.rollup), report_sql("pairs", "ROLLUP (corpus, split)", "corpus, split"))
add("w_table5", on_tokens(metrics.report), report_sql("pairs"))


def four_languages(spark: SparkSession, d: str) -> DataFrame:
    """Each word of ``documents`` tagged by its document's language, all of a source in one stream."""
    docs = posts.read(spark, d, "documents").filter(F.col("lang").isin("en", "es", "de", "fr"))
    return docs.select(F.lit("all").alias("corpus"), F.col("lang").alias("gold"), F.size(F.split(F.trim("text"), "[ \n]+")).alias("n"))


def m_index_k4(spark: SparkSession, d: str) -> DataFrame:
    words = four_languages(spark, d).groupBy("corpus", "gold").agg(F.sum("n").alias("n"))
    n = F.col("n").cast("double")
    s = words.groupBy("corpus").agg(F.count("*").alias("k"), F.sum("n").alias("words"), F.sum(n * n).alias("sq"))
    share = F.col("sq") / (F.col("words").cast("double") * F.col("words"))
    return rounded(s.select("corpus", "k", "words", ((1 - share) / ((F.col("k") - 1) * share)).alias("m_index")))


add("m_index_k4", m_index_k4, """WITH w AS (SELECT lang, sum(len(regexp_split_to_array(trim(text), '[ \n]+')))::double AS n FROM documents WHERE lang IN ('en','es','de','fr') GROUP BY lang)
 SELECT 'all' AS corpus, count(*)::bigint AS k, sum(n)::bigint AS words, round((1 - sum(n*n) / (sum(n)*sum(n))) / ((count(*) - 1) * (sum(n*n) / (sum(n)*sum(n)))), 6) AS m_index FROM w""")

SEQ = {
    "seq_lineitem": ("lineitem", ("l_orderkey",), ("l_linenumber", "l_partkey", "l_suppkey"), "l_returnflag", ("A", "N", "R")),
    "seq_orders": ("orders", ("o_custkey",), ("o_orderdate", "o_orderkey"), "o_orderpriority", ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")),
    "seq_events": ("events", ("user_id",), ("ts", "event_id"), "event_type", ("click", "login", "logout", "purchase", "view")),
}


def seq_query(name: str, group: tuple[str, ...], order: tuple[str, ...], tag: str):  # noqa: ANN201
    def run(spark: SparkSession, d: str) -> DataFrame:
        df = posts.read(spark, d, name).select(*group, *order, tag)
        values = sorted(r[0] for r in df.select(tag).distinct().limit(64).collect())  # the tag set, a closed domain
        return rounded(metrics.sequence_report(df, group, order, tag, values))

    return run


for _key, (_t, _g, _o, _tag, _) in SEQ.items():
    add(_key, seq_query(_t, _g, _o, _tag), f"""WITH s AS (SELECT {_g[0]} AS g, {_tag} AS t, lag({_tag}) OVER (PARTITION BY {_g[0]} ORDER BY {', '.join(_o)}, {_tag}) AS b FROM {_t}),
 per AS (SELECT g, 100.0 * (count(*) - max(c)) / count(*) AS cmi FROM (SELECT g, count(*) OVER (PARTITION BY g, t) AS c FROM s) GROUP BY g),
 v AS (SELECT t, count(*)::double AS n FROM s GROUP BY t)
 SELECT count(*)::bigint AS n, count(*) FILTER (t <> b)::bigint AS switches, round(count(*) FILTER (t <> b)::double / count(b), 6) AS i_index,
  (SELECT round((1 - sum(n*n) / (sum(n)*sum(n))) / ((count(*) - 1) * (sum(n*n) / (sum(n)*sum(n)))), 6) FROM v) AS m_index, (SELECT round(avg(cmi), 6) FROM per) AS mean_cmi FROM s""")


def sql_cmi(spark: SparkSession, d: str) -> DataFrame:
    switching.register(spark)
    return rounded(metrics.tag_lists(gold(spark, d)).select("corpus", "post_id", F.call_function("cmi", F.col("tags")).alias("cmi"), F.call_function("switch_rate", F.col("tags")).alias("switch_rate")))


add("sql_cmi", sql_cmi, CP + f""", r AS (SELECT corpus, post_id, count(*) FILTER (g <> b)::double / nullif(count(b), 0) AS switch_rate FROM (SELECT corpus, post_id, gold AS g, lag(gold) OVER (PARTITION BY corpus, post_id ORDER BY pos) AS b FROM pairs WHERE gold IN {L3}) GROUP BY corpus, post_id)
 SELECT c.corpus, c.post_id, round(cmi, 6) AS cmi, round(switch_rate, 6) AS switch_rate FROM cmis c LEFT JOIN r ON c.corpus = r.corpus AND c.post_id = r.post_id""")

# ---------------------------------------------------------------- statistics
DIST = " SELECT corpus, gold AS label, count(*)::bigint AS n, round(100.0 * count(*) / sum(count(*)) OVER (PARTITION BY corpus), 6) AS pct FROM pairs GROUP BY corpus, gold"
SIZE = " SELECT corpus, count(DISTINCT post_id)::bigint AS posts, count(*)::bigint AS tokens, count(DISTINCT tok)::bigint AS unique_tokens, round(100.0 * count(DISTINCT tok) / count(*), 6) AS token_ratio FROM pairs GROUP BY corpus"
CLASS = f"""cls AS (SELECT corpus, post_id, CASE WHEN count(DISTINCT gold) FILTER (gold IN {LW}) >= 2 THEN 'switched' WHEN bool_or(gold = 'lang1') THEN 'lang1_only' WHEN bool_or(gold = 'lang2') THEN 'lang2_only' WHEN bool_or(gold = 'lang3') THEN 'lang3_only' ELSE 'other' END AS post_class FROM pairs GROUP BY corpus, post_id)"""
CLASSES = " SELECT corpus, post_class, count(*)::bigint AS posts, round(100.0 * count(*) / sum(count(*)) OVER (PARTITION BY corpus), 6) AS pct FROM cls GROUP BY corpus, post_class"
add("label_distribution", on_tokens(stats.label_distribution), T + DIST)
add("w_table2", on_tokens(stats.label_distribution), T + DIST)
add("corpus_size", on_tokens(stats.corpus_size), T + SIZE)
add("w_table3", on_tokens(stats.corpus_size), T + SIZE)
add("corpus_size_approx", on_tokens(lambda t: stats.corpus_size(t, exact=False)))
add("post_classes", on_tokens(stats.post_classes), T + ", " + CLASS + " SELECT * FROM cls")
add("post_distribution", on_tokens(stats.post_distribution), T + ", " + CLASS + CLASSES)
add("w_table4", on_tokens(stats.post_distribution), T + ", " + CLASS + CLASSES)

LETTER = "regexp_matches(tok, '[\\p{L}]')"
FORM = "lower(regexp_replace(tok, '^#', ''))"
VOC = f"voc AS (SELECT corpus, gold AS label, {FORM} AS form, count(*)::bigint AS n FROM pairs WHERE gold IN ('lang1','lang2','ne') AND {LETTER} GROUP BY ALL)"
MASK = "msk AS (SELECT corpus, form, bit_or(CASE label WHEN 'lang1' THEN 1 WHEN 'lang2' THEN 2 ELSE 4 END) AS mask FROM voc GROUP BY corpus, form)"
OVER = T + ", " + VOC + """, lab(l) AS (VALUES ('lang1'), ('lang2'), ('ne')), prs AS (SELECT a.l AS label_a, b.l AS label_b FROM lab a JOIN lab b ON a.l < b.l),
 sz AS (SELECT corpus, label, count(*)::bigint AS n FROM voc GROUP BY ALL), sh AS (SELECT a.corpus, a.label AS label_a, b.label AS label_b, count(*)::bigint AS shared FROM voc a JOIN voc b ON a.corpus = b.corpus AND a.form = b.form AND a.label < b.label GROUP BY ALL)
 SELECT c.corpus, p.label_a, p.label_b, x.n AS size_a, y.n AS size_b, coalesce(shared, 0)::bigint AS shared, round(coalesce(shared, 0)::double / x.n, 6) AS overlap_left, round(coalesce(shared, 0)::double / y.n, 6) AS overlap_right,
  round(coalesce(shared, 0)::double / (x.n + y.n - coalesce(shared, 0)), 6) AS overlap_union, round(coalesce(shared, 0)::double / least(x.n, y.n), 6) AS overlap_min
 FROM (SELECT DISTINCT corpus FROM voc) c, prs p JOIN sz x ON x.corpus = c.corpus AND x.label = p.label_a JOIN sz y ON y.corpus = c.corpus AND y.label = p.label_b LEFT JOIN sh ON sh.corpus = c.corpus AND sh.label_a = p.label_a AND sh.label_b = p.label_b"""
add("vocab_overlap", on_tokens(stats.vocab_overlap), OVER)
add("w_fig1", on_tokens(stats.vocab_overlap), OVER)
add("vocab_venn_regions", on_tokens(stats.venn_regions), T + ", " + VOC + ", " + MASK + " SELECT corpus, mask::int AS mask, count(*)::bigint AS forms FROM msk GROUP BY ALL")
WORDS = T + ", " + VOC + """, b AS (SELECT corpus, form, sum(n) FILTER (label = 'lang1')::bigint AS n_a, sum(n) FILTER (label = 'lang2')::bigint AS n_b FROM voc GROUP BY ALL HAVING sum(n) FILTER (label = 'lang1') > 0 AND sum(n) FILTER (label = 'lang2') > 0)
 SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY corpus ORDER BY n_a + n_b DESC, form)::int AS rank FROM b) WHERE rank <= """
add("overlap_words", on_tokens(stats.overlap_words), WORDS + "20")
add("homographs", on_tokens(stats.homographs), WORDS + "50")
GRAMS = T + ", " + VOC + ", g AS (SELECT corpus, label, n AS freq, k AS n, unnest(list_transform(range(1, length(form) - k + 2), lambda i: substr(form, i, k))) AS gram FROM voc, (SELECT unnest([2,3,4,5,6]) AS k) WHERE label <> 'ne' AND length(form) >= k), two AS (SELECT corpus, n, gram, coalesce(sum({w}) FILTER (label = 'lang1'), 0)::bigint AS c1, coalesce(sum({w}) FILTER (label = 'lang2'), 0)::bigint AS c2 FROM g GROUP BY ALL)"
OVG = GRAMS.replace("{w}", "1") + " SELECT corpus, n::int AS n, count(*) FILTER (c1 > 0)::bigint AS grams_1, count(*) FILTER (c2 > 0)::bigint AS grams_2, count(*) FILTER (c1 > 0 AND c2 > 0)::bigint AS shared, round(count(*) FILTER (c1 > 0 AND c2 > 0)::double / count(*), 6) AS overlap FROM two GROUP BY ALL"
add("ngram_overlap", on_tokens(stats.ngram_overlap), OVG)
add("w_fig2", on_tokens(stats.ngram_overlap), OVG)
AMB = GRAMS.replace("{w}", "freq")
add("ngram_ambiguity", on_tokens(stats.ngram_ambiguity), AMB + " SELECT corpus, n::int AS n, gram, c1, c2, round(c1::double / (c1 + c2), 6) AS p_lang1 FROM two WHERE c1 > 0 AND c2 > 0")
BAND = ", per AS (SELECT corpus, n::int AS n, count(*)::bigint AS shared, count(*) FILTER (c1::double / (c1 + c2) BETWEEN 0.4 AND 0.6)::bigint AS in_band, count(*) FILTER (c1::double / (c1 + c2) BETWEEN 0.4 AND 0.6)::double / count(*) AS fraction FROM two WHERE c1 > 0 AND c2 > 0 GROUP BY ALL) SELECT corpus, n, shared, in_band, round(fraction, 6) AS fraction FROM per UNION ALL SELECT corpus, 0, sum(shared)::bigint, sum(in_band)::bigint, round(avg(fraction), 6) FROM per GROUP BY corpus"
add("ambiguous_band", on_tokens(stats.ambiguous_band), AMB + BAND)
add("ambiguous_band_types", on_tokens(lambda t: stats.ambiguous_band(t, weight="type")), GRAMS.replace("{w}", "1") + BAND)
add("w_band", on_tokens(stats.ambiguous_band), AMB + BAND)
STEP = f"st AS (SELECT corpus, post_id, pos, tok, gold, lag(gold) OVER w AS b, lag(pos) OVER w AS bp FROM pairs WHERE gold IN {L3} WINDOW w AS (PARTITION BY corpus, post_id ORDER BY pos))"
KINDS = T + ", " + STEP + " SELECT corpus, count(*) FILTER (pos - bp = 1)::bigint AS direct, count(*) FILTER (pos - bp <> 1)::bigint AS across, round(count(*) FILTER (pos - bp = 1)::double / count(*), 6) AS direct_share FROM st WHERE b <> gold GROUP BY corpus"
add("switch_kinds", on_tokens(stats.switch_kinds), KINDS)
add("w_switching", on_tokens(stats.switch_kinds), KINDS)
add("prev_language_word", lambda s, d: stats.language_steps(gold(s, d)), T + ", " + STEP + " SELECT corpus, post_id, pos, tok, gold, b AS before, bp AS before_pos FROM st")
DOM = f"dm AS (SELECT corpus, post_id, gold AS language, n, n::double / sum(n) OVER (PARTITION BY corpus, post_id) AS share, row_number() OVER (PARTITION BY corpus, post_id ORDER BY n DESC, gold) AS r, row_number() OVER (PARTITION BY corpus, post_id ORDER BY n DESC, mp) AS rm FROM (SELECT corpus, post_id, gold, count(*)::bigint AS n, min(pos) AS mp FROM pairs WHERE gold IN {L3} GROUP BY ALL))"
add("dominant_language", on_tokens(stats.dominant_language), T + ", " + DOM + " SELECT corpus, post_id, language, n AS words, round(share, 6) AS share FROM dm WHERE r = 1")
RUNS = T + ", " + DOM + f""", ins AS (SELECT p.corpus, p.post_id, p.pos, lower(p.tok) AS word, p.gold <> m.language AS odd, sum((p.gold = m.language)::int) OVER (PARTITION BY p.corpus, p.post_id ORDER BY pos) AS run
 FROM pairs p JOIN dm m ON m.corpus = p.corpus AND m.post_id = p.post_id AND m.rm = 1 WHERE gold IN {L3}), cnt AS (SELECT corpus, post_id, count(DISTINCT run)::bigint AS insertions FROM ins WHERE odd GROUP BY ALL)"""
add("insertions", on_tokens(stats.insertions), RUNS + " SELECT * FROM cnt")
add("insertion_histogram", on_tokens(stats.insertion_histogram), RUNS + " SELECT corpus, insertions, count(*)::bigint AS posts FROM cnt GROUP BY ALL")
add("top_inserted", on_tokens(stats.top_inserted), RUNS + " SELECT * FROM (SELECT corpus, word, count(*)::bigint AS n, row_number() OVER (PARTITION BY corpus ORDER BY count(*) DESC, word)::int AS rank FROM ins WHERE odd GROUP BY corpus, word) WHERE rank <= 10")
NE = T + ", e AS (SELECT {d} corpus, split, lower(tok) AS form FROM pairs WHERE gold = 'ne'), tr AS (SELECT DISTINCT corpus, form, 1 AS seen FROM e WHERE split = 'train') SELECT e.corpus, count(*)::bigint AS test_forms, count(seen)::bigint AS seen_forms, round(count(seen)::double / count(*), 6) AS share FROM e LEFT JOIN tr ON tr.corpus = e.corpus AND tr.form = e.form WHERE e.split = 'test' GROUP BY e.corpus"
add("entity_overlap", on_tokens(stats.entity_overlap), NE.replace("{d}", "DISTINCT"))
add("entity_overlap_tokens", on_tokens(lambda t: stats.entity_overlap(t, by="token")), NE.replace("{d}", ""))
add("w_ne_overlap", on_tokens(stats.entity_overlap), NE.replace("{d}", "DISTINCT"))
# DuckDB counts bytes: accented letters stand as capitals
ASCII_A = "translate(a.form, 'áéíóúñçàèêâîôûäöüß', 'AEIOUNCBDFGHJKLMPQ')"
add("spelling_variants", on_tokens(stats.spelling_variants), T + f""", v AS (SELECT corpus, form, n FROM (SELECT corpus, gold, {FORM} AS form, count(*)::bigint AS n FROM pairs WHERE gold = 'lang2' AND {LETTER} GROUP BY ALL) WHERE length(form) >= 4),
 k0 AS (SELECT *, regexp_replace(form, '[aeiouyáéíóúàèêâîôûäöüh]', '', 'g') AS key0 FROM v),
 k1 AS (SELECT corpus, form, n, list_reduce(list_prepend('', regexp_split_to_array(key0, '')), lambda a, c: CASE WHEN right(a, 1) = c THEN a ELSE a || c END) AS key FROM k0)
 SELECT a.corpus, a.form AS form_a, b.form AS form_b, a.n AS n_a, b.n AS n_b, levenshtein({{A}}, {{B}})::int AS dist FROM k1 a JOIN k1 b ON a.corpus = b.corpus AND a.key = b.key AND a.form < b.form WHERE length(a.key) >= 3 AND levenshtein({{A}}, {{B}}) <= 2""".replace('{A}', ASCII_A).replace('{B}', ASCII_A.replace('a.form', 'b.form')))
add("switch_levels", on_tokens(stats.switch_levels), T + f""", c AS (SELECT *, coalesce(sum((tok IN ('.','!','?'))::int) OVER (PARTITION BY corpus, post_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS s FROM pairs),
 sn AS (SELECT corpus, post_id, s, count(DISTINCT gold) FILTER (gold IN {L3}) AS k, min(gold) FILTER (gold IN {L3}) AS lo, max(gold) FILTER (gold IN {L3}) AS hi, bool_or(gold = 'mixed') AS mx FROM c GROUP BY ALL),
 ps AS (SELECT corpus, CASE WHEN bool_or(mx) THEN 'word' WHEN max(k) >= 2 THEN 'sentence' WHEN min(lo) <> max(hi) THEN 'post' ELSE 'none' END AS level FROM sn GROUP BY corpus, post_id)
 SELECT corpus, level, count(*)::bigint AS posts, round(count(*)::double / sum(count(*)) OVER (PARTITION BY corpus), 6) AS share FROM ps GROUP BY corpus, level""")
add("independent_share", on_tokens(stats.independent_share), T + f" SELECT corpus, count(*)::bigint AS tokens, count(*) FILTER (gold NOT IN {LW})::bigint AS independent, round(count(*) FILTER (gold NOT IN {LW})::double / count(*), 6) AS share FROM pairs GROUP BY corpus")

# ---------------------------------------------------------------- sources and cleaning
SENT = "sn AS (SELECT doc_id, lang, unnest(a) AS s, unnest(range(len(a))) AS pos FROM (SELECT doc_id, lang, regexp_split_to_array(text, '[.!?\n]+') AS a FROM documents))"
add("posts_documents", posts.posts_from_documents, f"WITH {SENT} SELECT lang AS corpus, doc_id, pos::int AS pos, trim(s) AS text FROM sn WHERE trim(s) <> ''")
add("posts_conversations", posts.posts_from_conversations, "SELECT conv_id AS thread, turn, role, text FROM conversations")
add("posts_pages", posts.posts_from_pages, r"""SELECT page_id, url, trim(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<(?:script|style)[^>]*>.*?</(?:script|style)>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[ \t\n\r]+', ' ', 'g')) AS text FROM pages""")
add("sample_posts", lambda s, d: posts.sample_posts(posts.posts_from_conversations(s, d).withColumn("key", F.concat_ws(":", "thread", "turn")), "key", 0.1).drop("key"), "SELECT conv_id AS thread, turn, role, text FROM conversations WHERE cast('0x' || substr(md5('sample:' || conv_id || ':' || turn), 1, 7) AS bigint) % 10000 < 1000")


def sentences(spark: SparkSession, d: str) -> DataFrame:
    """Sentence posts with an id of their own."""
    return posts.posts_from_documents(spark, d).withColumn("post_id", F.col("doc_id") * 100000 + F.col("pos"))


SP = f"WITH {SENT}, ps AS (SELECT lang AS corpus, doc_id, pos::int AS pos, trim(s) AS text, doc_id * 100000 + pos AS post_id, md5(trim(lower(regexp_replace(trim(s), '[ \t\n\r]+', ' ', 'g')))) AS dg FROM sn WHERE trim(s) <> '')"
LONG = "len(regexp_extract_all(text, '[^ \t\n\r]+')) >= 3"
NOURL = "NOT regexp_matches(text, 'https?://|www[.]')"
SCRIPT = "length(regexp_replace(text, '[^\\p{L}]', '', 'g')) - length(regexp_replace(text, '[^\\p{Latin}]', '', 'g')) <= 0"
NOPROMO = f"NOT regexp_matches(text, '{clean.PROMOTION}')"
COLS = " SELECT corpus, doc_id, pos, text, post_id FROM "
add("clean_script", lambda s, d: clean.drop_native_script(sentences(s, d)), SP + COLS + f"ps WHERE {SCRIPT}")
add("clean_urls", lambda s, d: clean.drop_urls(sentences(s, d)), SP + COLS + f"ps WHERE {NOURL}")
add("clean_short", lambda s, d: clean.drop_short(sentences(s, d)), SP + COLS + f"ps WHERE {LONG}")
add("clean_dedup", lambda s, d: clean.drop_duplicates(sentences(s, d)), SP + COLS + "ps WHERE post_id IN (SELECT min(post_id) FROM ps GROUP BY dg)")
add("clean_promo", lambda s, d: clean.drop_promotional(sentences(s, d)), SP + COLS + f"ps WHERE {NOPROMO} AND dg NOT IN (SELECT dg FROM ps GROUP BY dg HAVING count(DISTINCT doc_id) >= 3)")
FL = SP + f", fl AS (SELECT p.*, {LONG} AS c1, {NOURL} AS c2, {SCRIPT} AS c3, {NOPROMO} AND q.k < 3 AS c4, p.post_id = q.f AS c5 FROM ps p JOIN (SELECT dg, count(DISTINCT doc_id) AS k, min(post_id) AS f FROM ps GROUP BY dg) q ON p.dg = q.dg)"
add("clean_pipeline", lambda s, d: clean.pipeline(sentences(s, d)), FL + COLS + "fl WHERE c1 AND c2 AND c3 AND c4 AND c5")
add("clean_attrition", lambda s, d: clean.attrition(sentences(s, d)), FL + """, n AS (SELECT count(*) AS n0, count(*) FILTER (c1) AS n1, count(*) FILTER (c1 AND c2) AS n2, count(*) FILTER (c1 AND c2 AND c3) AS n3, count(*) FILTER (c1 AND c2 AND c3 AND c4) AS n4, count(*) FILTER (c1 AND c2 AND c3 AND c4 AND c5) AS n5 FROM fl)
 SELECT 'long_enough' AS step, n1::bigint AS kept, (n0 - n1)::bigint AS dropped FROM n UNION ALL SELECT 'no_url', n2, n1 - n2 FROM n UNION ALL SELECT 'script', n3, n2 - n3 FROM n UNION ALL SELECT 'no_promotion', n4, n3 - n4 FROM n UNION ALL SELECT 'not_duplicate', n5, n4 - n5 FROM n""")
RX = text.TOKEN.replace("'", "''")
TOK = f"tk AS (SELECT lang AS corpus, doc_id, unnest(a) AS tok, unnest(range(len(a)))::int AS pos FROM (SELECT doc_id, lang, regexp_extract_all(coalesce(text, ''), '{RX}') AS a FROM documents))"


def doc_tokens(spark: SparkSession, d: str) -> DataFrame:
    return posts.tokens(posts.read(spark, d, "documents").withColumnRenamed("lang", "corpus"), "corpus", "doc_id")


add("tokens", doc_tokens, f"WITH {TOK} SELECT corpus, doc_id, pos, tok FROM tk")
OTHER = f"(regexp_full_match(tok, '{text.USER}') OR regexp_full_match(tok, '{text.EMOTICON}') OR NOT regexp_matches(tok, '\\p{{L}}'))"
add("rule_labels", lambda s, d: annotate.rule_labels(gold(s, d)), T + f" SELECT *, CASE WHEN {OTHER} THEN 'other' END AS rule_label FROM pairs")
add("mask_emoticons", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", text.mask_emoticons(F.col("tok")).alias("tok")), T + f" SELECT corpus, post_id, pos, CASE WHEN regexp_full_match(tok, '{text.EMOTICON}') THEN '{text.EMOTICON_MARK}' ELSE tok END AS tok FROM pairs")

# ---------------------------------------------------------------- lexicons, annotation, baseline
LEX = f"""lexd AS (SELECT lang, unnest(regexp_extract_all(text, '{RX}')) AS tok FROM documents WHERE lang IN ('en','es','de') AND cast('0x' || substr(md5('lex:' || doc_id), 1, 7) AS bigint) % 10000 < 3000),
lexn AS (SELECT lang, {FORM} AS target, count(*)::bigint AS n FROM lexd WHERE regexp_matches(tok, '^[\\p{{L}}]') GROUP BY ALL),
lex AS (SELECT 'general_' || lang AS name, CASE WHEN lang = 'de' THEN replace(translate(target, 'äöüÄÖÜ', 'aouAOU'), 'ß', 's') ELSE target END AS form, min(target) AS target, sum(n)::bigint AS n FROM lexn GROUP BY ALL HAVING sum(n) >= 2),
lexf AS MATERIALIZED (SELECT form, max(f) FILTER (name = 'general_en') AS en, max(f) FILTER (name = 'general_es') AS es, max(f) FILTER (name = 'general_de') AS de FROM (SELECT form, name, n::double / sum(n) OVER (PARTITION BY name) AS f FROM lex) GROUP BY form)"""
add("lexicon", lexicon.lexicon, f"WITH {LEX} SELECT name, form, target, n FROM lex")
LAB = f"labd AS (SELECT p.*, coalesce(en, 0) AS a, coalesce(CASE WHEN corpus = 'hin_eng' THEN de ELSE es END, 0) AS b FROM pairs p LEFT JOIN lexf ON lexf.form = {FORM}), labl AS (SELECT corpus, post_id, pos, tok, gold, split, CASE WHEN {OTHER} THEN 'other' END AS rule_label, CASE WHEN a > 0 AND a >= b THEN 'lang1' WHEN b > 0 THEN 'lang2' END AS lex_label FROM labd)"
add("lexicon_labels", lambda s, d: annotate.lexicon_labels(gold(s, d), lexicon.lexicon(s, d)), T + ", " + LEX + ", " + LAB + " SELECT corpus, post_id, pos, tok, gold, split, lex_label FROM labl")


def corrections(spark: SparkSession, d: str) -> DataFrame:
    """Reviewed labels: two versions for hashed choices among the labels that rules and lists can't give."""
    t = gold(spark, d).filter(F.col("gold").isin("ne", "fw", "mixed", "ambiguous", "unk"))
    key = F.concat_ws(":", "corpus", "post_id", "pos")
    picked = t.filter(text.hash_bucket(key, "fix") < 9000)
    base = picked.select("corpus", "post_id", "pos", F.col("gold").alias("label"), F.lit(2).alias("version"), F.lit("2024-02-01").cast("timestamp").alias("ts"))
    return base.unionByName(picked.select("corpus", "post_id", "pos", F.lit("unk").alias("label"), F.lit(1).alias("version"), F.lit("2024-01-01").cast("timestamp").alias("ts")))


REVIEWED = "gold IN ('ne','fw','mixed','ambiguous','unk') AND cast('0x' || substr(md5('fix:' || corpus || ':' || post_id || ':' || pos), 1, 7) AS bigint) % 10000 < 9000"
FIXED = f"fx AS (SELECT corpus, post_id, pos, gold AS fixed FROM pairs WHERE {REVIEWED})"
add("apply_corrections", lambda s, d: annotate.apply_corrections(gold(s, d).select("corpus", "post_id", "pos", F.lit("unk").alias("label")), corrections(s, d)), T + f" SELECT corpus, post_id, pos, CASE WHEN {REVIEWED} THEN gold ELSE 'unk' END AS label FROM pairs")
add("join_asof_corrections", lambda s, d: annotate.apply_corrections(gold(s, d).select("corpus", "post_id", "pos", F.lit("other").alias("label")), corrections(s, d), as_of="2024-01-15"), T + f" SELECT corpus, post_id, pos, CASE WHEN {REVIEWED} THEN 'unk' ELSE 'other' END AS label FROM pairs")
SEMI = T + ", " + LEX + ", " + LAB + f", sa AS (SELECT corpus, post_id, pos, tok, gold, split, CASE WHEN {REVIEWED} THEN gold ELSE coalesce(rule_label, lex_label, 'unk') END AS label FROM labl)"


def semi(spark: SparkSession, d: str) -> DataFrame:
    return annotate.semi_automatic(gold(spark, d), lexicon.lexicon(spark, d), corrections(spark, d))


add("semi_automatic", semi, SEMI + " SELECT corpus, post_id, pos, tok, gold, split, label FROM sa")
AGREE = ", t AS (SELECT {a} AS a, {b} AS b, count(*)::double AS n FROM {src} WHERE {a} IS NOT NULL AND {b} IS NOT NULL GROUP BY ALL), m AS (SELECT sum(n) AS n, sum(n) FILTER (a = b) / sum(n) AS o FROM t), e AS (SELECT sum(x.na * y.nb) AS e FROM (SELECT a, sum(n) AS na FROM t GROUP BY a) x JOIN (SELECT b, sum(n) AS nb FROM t GROUP BY b) y ON x.a = y.b) SELECT m.n::bigint AS n, round(o, 6) AS observed, round(e / (n * n), 6) AS expected, round(CASE WHEN e / (n * n) < 1 THEN (o - e / (n * n)) / (1 - e / (n * n)) END, 6) AS kappa FROM m, e"
add("agreement_kappa", lambda s, d: rounded(annotate.agreement(semi(s, d), "gold", "label")), SEMI + AGREE.format(a="gold", b="label", src="sa"))
add("agreement_observed", lambda s, d: rounded(annotate.agreement(posts.read(s, d, "labels"), "quality", "toxic")), "WITH z AS (SELECT 1)" + AGREE.format(a="quality", b="toxic", src="labels"))


def foreign_tokens(spark: SparkSession, d: str) -> DataFrame:
    """Gold tokens under two foreign label schemes, by corpus; labels a scheme lacks are empty."""
    t = gold(spark, d)
    src = F.when(F.col("corpus") == "spa_eng", "query").otherwise("chat")
    chat = F.when(F.col("gold") == "lang1", "en").when(F.col("gold") == "lang2", "hi").when(F.col("gold") == "other", "univ").when(F.col("gold") == "ne", "acro").otherwise("undef2")
    query = F.when(F.col("gold") == "lang1", "E").when(F.col("gold") == "lang2", "S").when(F.col("gold") == "ne", "NE").when(F.col("gold") == "other", "O").otherwise("?")
    return t.select("corpus", "post_id", "pos", src.alias("source"), F.when(F.col("corpus") == "spa_eng", query).otherwise(chat).alias("src_label"))


add("map_labels", lambda s, d: annotate.map_labels(foreign_tokens(s, d), annotate.label_map(s)), T + """ SELECT corpus, post_id, pos, CASE WHEN corpus = 'spa_eng' THEN 'query' ELSE 'chat' END AS source,
 CASE WHEN corpus = 'spa_eng' THEN CASE gold WHEN 'lang1' THEN 'E' WHEN 'lang2' THEN 'S' WHEN 'ne' THEN 'NE' WHEN 'other' THEN 'O' ELSE '?' END ELSE CASE gold WHEN 'lang1' THEN 'en' WHEN 'lang2' THEN 'hi' WHEN 'other' THEN 'univ' WHEN 'ne' THEN 'acro' ELSE 'undef2' END END AS src_label,
 CASE WHEN gold IN ('lang1','lang2','ne','other') THEN gold ELSE 'unk' END AS label FROM pairs""")


def base_pred(spark: SparkSession, d: str, every: bool = False) -> DataFrame:
    return baseline.lexicon_predict((gold_all if every else gold)(spark, d), word_lists(spark, d))


def base_sql(src: str) -> str:
    return T + ", " + LEX + f""", dl AS (SELECT corpus, arg_min(gold, (-n, gold)) AS fallback FROM (SELECT corpus, gold, count(*) AS n FROM {src} WHERE split = 'train' AND gold IN {L3} GROUP BY ALL) GROUP BY corpus),
 bp0 AS (SELECT p.*, coalesce(en, 0) AS a, coalesce(CASE WHEN p.corpus = 'hin_eng' THEN de ELSE es END, 0) AS b, CASE WHEN p.corpus = 'multi' THEN coalesce(de, 0) ELSE 0 END AS c, fallback FROM {src} p LEFT JOIN lexf ON lexf.form = {FORM} LEFT JOIN dl ON dl.corpus = p.corpus),
 bp AS (SELECT corpus, post_id, pos, gold, CASE WHEN {OTHER} THEN 'other' WHEN a > 0 AND a >= b AND a >= c THEN 'lang1' WHEN b > 0 AND b >= c THEN 'lang2' WHEN c > 0 THEN 'lang3' ELSE fallback END AS pred, split, tok FROM bp0)"""


BP, BPM = base_sql("pairs"), base_sql("tokens")
PC = " SELECT corpus, post_id, pos, gold, pred, split FROM bp"
add("baseline_predict", base_pred, BP + PC)
add("baseline_predict_multi", lambda s, d: base_pred(s, d, True), BPM + PC)
add("baseline_majority", lambda s, d: baseline.majority(gold(s, d)), T + ", n AS (SELECT corpus, gold, count(*) AS n FROM pairs WHERE split = 'train' GROUP BY ALL) SELECT p.corpus, post_id, pos, gold, pred, split FROM pairs p JOIN (SELECT corpus, arg_min(gold, (-n, gold)) AS pred FROM n GROUP BY corpus) m ON m.corpus = p.corpus")
SEL = ", sw AS (SELECT corpus, post_id FROM bp GROUP BY ALL HAVING count(DISTINCT pred) FILTER (pred IN " + L3 + ") >= 2)"
add("select_switched", lambda s, d: annotate.select_switched(base_pred(s, d)), BP + SEL + PC + " SEMI JOIN sw USING (corpus, post_id)")


def grow_corpus(spark: SparkSession, d: str) -> DataFrame:
    t = gold(spark, d)
    pool = t.filter("split = 'dev'").select("corpus", "post_id", "pos", "tok").join(base_pred(spark, d).select("corpus", "post_id", "pos", "pred"), ["corpus", "post_id", "pos"])
    return annotate.grow(t.filter("split = 'train'"), pool, corrections(spark, d))


add("grow_corpus", grow_corpus, BP + SEL + ", " + FIXED + " SELECT corpus, post_id, pos, tok, gold FROM pairs WHERE split = 'train' UNION ALL SELECT b.corpus, b.post_id, b.pos, tok, coalesce(fixed, pred) FROM bp b SEMI JOIN sw USING (corpus, post_id) LEFT JOIN fx USING (corpus, post_id, pos) WHERE split = 'dev'")

# ---------------------------------------------------------------- scores
CONF = ", cf AS (SELECT corpus, gold, pred, count(*)::bigint AS n FROM bp WHERE split = 'test' GROUP BY ALL)"
PER = """, lb AS (SELECT {by}, gold AS label, sum(n) AS s, sum(n) FILTER (gold = pred) AS tp FROM cf GROUP BY ALL), pd AS (SELECT {by}, pred AS label, sum(n) AS p FROM cf GROUP BY ALL),
 pl AS (SELECT {by}, label, CASE WHEN coalesce(p, 0) > 0 THEN coalesce(tp, 0)::double / p ELSE 0.0 END AS precision, CASE WHEN coalesce(s, 0) > 0 THEN coalesce(tp, 0)::double / s ELSE 0.0 END AS recall,
  CASE WHEN coalesce(s, 0) + coalesce(p, 0) > 0 THEN 2.0 * coalesce(tp, 0)::double / (coalesce(s, 0) + coalesce(p, 0)) ELSE 0.0 END AS f1, coalesce(s, 0)::bigint AS support FROM lb FULL JOIN pd USING ({by}, label))"""
P1 = PER.format(by="corpus")
WF = " round(sum(f1 * support) / sum(support), 6) AS f1_weighted"
add("confusion", lambda s, d: evaluate.confusion(base_pred(s, d)), BP + CONF + " SELECT * FROM cf")
add("confusion_pivot", lambda s, d: evaluate.confusion_pivot(base_pred(s, d), ("lang1", "lang2", "other")), BP + CONF + " SELECT corpus, gold, " + ", ".join(f"coalesce(sum(n) FILTER (pred = '{x}'), 0)::bigint AS {x}" for x in ("lang1", "lang2", "other")) + " FROM cf GROUP BY ALL")
add("f1_per_label", lambda s, d: rounded(evaluate.per_label(base_pred(s, d))), BP + CONF + P1 + " SELECT corpus, label, round(precision, 6) AS precision, round(recall, 6) AS recall, round(f1, 6) AS f1, support FROM pl")
add("f1_weighted", lambda s, d: rounded(evaluate.weighted_f1(base_pred(s, d, True))), BPM + CONF + P1 + " SELECT corpus," + WF + " FROM pl GROUP BY corpus")
add("f1_summary", lambda s, d: rounded(evaluate.summary(base_pred(s, d))), BP + CONF + P1 + " SELECT corpus, sum(support)::bigint AS tokens, round(sum(recall * support) / sum(support), 6) AS accuracy, round(avg(f1) FILTER (support > 0), 6) AS macro_f1," + WF + " FROM pl GROUP BY corpus")
MJ = ", mj AS (SELECT p.corpus, gold, m.pred, count(*) AS n FROM pairs p JOIN (SELECT corpus, arg_min(gold, (-n, gold)) AS pred FROM (SELECT corpus, gold, count(*) AS n FROM pairs WHERE split = 'train' GROUP BY ALL) GROUP BY corpus) m ON m.corpus = p.corpus WHERE split = 'test' GROUP BY ALL), mw AS (SELECT corpus, (2.0 * sum(n) FILTER (gold = pred)::double / (sum(n) FILTER (gold = pred) + sum(n))) * sum(n) FILTER (gold = pred) / sum(n) AS w FROM mj GROUP BY corpus)"


def f1_gain(spark: SparkSession, d: str) -> DataFrame:
    both = evaluate.weighted_f1(base_pred(spark, d)).withColumn("system", F.lit("lexicon")).unionByName(evaluate.weighted_f1(baseline.majority(gold(spark, d))).withColumn("system", F.lit("majority")))
    return rounded(evaluate.gains(both, "majority"))


add("f1_gain", f1_gain, BP + CONF + P1 + MJ + ", ws AS (SELECT corpus, 'lexicon' AS system, sum(f1 * support) / sum(support) AS f FROM pl GROUP BY corpus UNION ALL SELECT corpus, 'majority', w FROM mw) SELECT ws.corpus, system, round(f, 6) AS f1_weighted, round(100 * (f - w), 6) AS gain FROM ws JOIN mw ON mw.corpus = ws.corpus")
add("table10_baseline", lambda s, d: rounded(evaluate.majority_labels(base_pred(s, d))), BP + CONF + P1 + " SELECT corpus, " + ", ".join(f"round(max(f1) FILTER (label = '{x}'), 6) AS {x}" for x in ("lang1", "lang2", "ne")) + " FROM pl GROUP BY corpus")
add("f1_seen_unseen", lambda s, d: rounded(evaluate.by_seen(base_pred(s, d), gold(s, d))), BP + ", tf AS (SELECT DISTINCT corpus, lower(tok) AS form FROM pairs WHERE split = 'train'), cf AS (SELECT b.corpus, tf.form IS NOT NULL AS seen, gold, pred, count(*)::bigint AS n FROM bp b LEFT JOIN tf ON tf.corpus = b.corpus AND tf.form = lower(b.tok) WHERE split = 'test' GROUP BY ALL)" + PER.format(by="corpus, seen") + " SELECT corpus, seen, label, round(precision, 6) AS precision, round(recall, 6) AS recall, round(f1, 6) AS f1, support FROM pl")
add("f1_by_insertions", lambda s, d: rounded(evaluate.by_insertions(base_pred(s, d), gold(s, d))), RUNS.replace(T, BP) + ", cf AS (SELECT b.corpus, least(coalesce(insertions, 0), 3)::bigint AS insertions, gold, pred, count(*)::bigint AS n FROM bp b LEFT JOIN cnt USING (corpus, post_id) WHERE split = 'test' GROUP BY ALL)" + PER.format(by="corpus, insertions") + " SELECT corpus, insertions," + WF + " FROM pl GROUP BY ALL")
add("f1_by_post_class", lambda s, d: rounded(evaluate.by_post_class(base_pred(s, d), gold(s, d))), BP + ", " + CLASS + ", cf AS (SELECT b.corpus, post_class, gold, pred, count(*)::bigint AS n FROM bp b JOIN cls USING (corpus, post_id) WHERE split = 'test' GROUP BY ALL)" + PER.format(by="corpus, post_class") + " SELECT corpus, post_class," + WF + " FROM pl GROUP BY ALL")
add("top_confusions", lambda s, d: evaluate.top_confusions(base_pred(s, d)), BP + CONF + " SELECT * FROM (SELECT corpus, gold, pred, n, row_number() OVER (PARTITION BY corpus ORDER BY n DESC, gold, pred)::int AS rank FROM cf WHERE gold <> pred) WHERE rank <= 5")


def halve(tokens: DataFrame) -> DataFrame:
    """The training half: per corpus and post class the first half of posts by hash."""
    from pyspark.sql import Window

    train = stats.post_classes(tokens.filter("split = 'train'"))
    w = Window.partitionBy("corpus", "post_class")
    ranked = train.withColumn("r", F.row_number().over(w.orderBy(F.md5(F.col("post_id").cast("string")), "post_id"))).withColumn("m", F.count("*").over(w))
    return ranked.filter(F.col("r") <= F.ceil(F.col("m") / 2)).select("corpus", "post_id", "post_class")


HALF = ", hc AS (SELECT cls.* FROM cls SEMI JOIN (SELECT corpus, post_id FROM pairs WHERE split = 'train') t USING (corpus, post_id)), hv AS (SELECT corpus, post_id, post_class FROM (SELECT *, row_number() OVER (PARTITION BY corpus, post_class ORDER BY md5(post_id::varchar), post_id) AS r, count(*) OVER (PARTITION BY corpus, post_class) AS m FROM hc) WHERE r <= ceil(m / 2.0))"
add("halve_stratified", lambda s, d: halve(gold(s, d)), T + ", " + CLASS + HALF + " SELECT * FROM hv")

# ---------------------------------------------------------------- features
add("feat_word", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", features.word(F.col("tok")).alias("feature")), T + " SELECT corpus, post_id, pos, 'w=' || lower(tok) AS feature FROM pairs")
NG = "flatten(list_transform(range({lo}, {hi}), lambda n: list_transform(range(1, greatest(length({x}) - n + 2, 1)), lambda i: '{m}' || substr({x}, i, n))))"
add("feat_char_ngrams", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", F.array_join(features.char_grams(F.col("tok")), "\x01").alias("grams")), T + " SELECT corpus, post_id, pos, coalesce(array_to_string(" + NG.format(lo=1, hi=6, x="lower(tok)", m="g=") + ", chr(1)), '') AS grams FROM pairs")
add("feat_ngram_dictionary", lambda s, d: features.gram_dictionary(gold(s, d)), T + " SELECT gram, count(*)::bigint AS n FROM (SELECT unnest(" + NG.format(lo=1, hi=6, x="lower(tok)", m="") + ") AS gram FROM pairs WHERE split = 'train') GROUP BY gram HAVING count(*) >= 5")
add("feat_shape", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", *[c.alias(k) for k, c in features.shape(F.col("tok")).items()]), T + """ SELECT corpus, post_id, pos, regexp_full_match(tok, '[0-9]+') AS is_digit, regexp_full_match(tok, '[^\\p{L}0-9]+') AS is_special, regexp_matches(tok, '\\p{Lu}') AND NOT regexp_matches(tok, '\\p{Ll}') AS all_caps,
 regexp_full_match(tok, '\\p{Lu}\\p{Ll}+') AS title_case, starts_with(tok, '@') AS at_start, regexp_matches(tok, '[À-ÖØ-öø-ÿ]') AS has_accent, regexp_matches(tok, '[''’]') AS has_apostrophe FROM pairs""".replace("\\\\", "\\"))
add("feat_affixes", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", F.array_join(features.affixes(F.col("tok")), "\x01").alias("affixes")), T + " SELECT corpus, post_id, pos, coalesce(array_to_string(list_concat(list_transform(range(1, least(length(tok) - 1, 4) + 1), lambda i: 'p=' || substr(lower(tok), 1, i)), list_transform(range(1, least(length(tok) - 1, 4) + 1), lambda i: 's=' || substr(lower(tok), length(tok) - i + 1, i))), chr(1)), '') AS affixes FROM pairs")


def context_query(c: int):  # noqa: ANN201
    def run(spark: SparkSession, d: str) -> DataFrame:
        nested = posts.nest(gold(spark, d).select("corpus", "post_id", "pos", "tok"))
        each = nested.select("corpus", "post_id", F.posexplode(F.transform("seq", lambda t, i: F.struct(t["pos"].alias("pos"), F.array_join(features.context(F.col("seq"), i, c), "\x01").alias("context")))).alias("i", "x"))
        return each.select("corpus", "post_id", "x.pos", "x.context")

    return run


for _c in (1, 2):
    _parts = " || chr(1) || ".join(f"'c{_d:+d}=' || coalesce({'lag' if _d < 0 else 'lead'}(lower(tok), {abs(_d)}) OVER w, '{'<s>' if _d < 0 else '</s>'}')" for _d in [*range(-_c, 0), *range(1, _c + 1)])
    add(f"feat_context_{_c}", context_query(_c), T + f" SELECT corpus, post_id, pos, {_parts} AS context FROM pairs WINDOW w AS (PARTITION BY corpus, post_id ORDER BY pos)")


def feat_lexicons(spark: SparkSession, d: str) -> DataFrame:
    t = annotate.lexicon_frequencies(gold(spark, d), lexicon.lexicon(spark, d))
    return t.select("corpus", "post_id", "pos", *[F.coalesce(F.col(x) > 0, F.lit(False)).alias(x) for x in features.LISTS])


add("feat_lexicons", feat_lexicons, T + ", " + LEX + f" SELECT corpus, post_id, pos, coalesce(en > 0, false) AS general_en, coalesce(es > 0, false) AS general_es, coalesce(de > 0, false) AS general_de FROM pairs LEFT JOIN lexf ON lexf.form = {FORM}")


def tag_sql(lang: str) -> str:
    out = f"CASE WHEN NOT {LETTER} THEN 'PUNCT' WHEN {FORM} IN ({', '.join(repr(w) for w in lexicon.FUNCTION_WORDS[lang])}) THEN 'FW'"
    for suffix, tag in lexicon.SUFFIXES[lang]:
        out += f" WHEN ends_with({FORM}, '{suffix}') THEN '{tag}'"
    return out + f" ELSE '{'NC' if lang == 'es' else 'NN'}' END"


UNI = "CASE {x} " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in lexicon.UNIVERSAL.items()) + " END"
add("feat_pos", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", *[lexicon.pos_tag(F.col("tok"), x).alias(f"pos_{x}") for x in ("en", "es", "de")]), T + " SELECT corpus, post_id, pos, " + ", ".join(f"{tag_sql(x)} AS pos_{x}" for x in ("en", "es", "de")) + " FROM pairs")
add("feat_upos", lambda s, d: gold(s, d).select("corpus", "post_id", "pos", *[lexicon.universal(lexicon.pos_tag(F.col("tok"), x)).alias(f"upos_{x}") for x in ("en", "es", "de")]), T + ", tg AS (SELECT corpus, post_id, pos, " + ", ".join(f"{tag_sql(x)} AS t_{x}" for x in ("en", "es", "de")) + " FROM pairs) SELECT corpus, post_id, pos, " + ", ".join(UNI.format(x=f"t_{x}") + f" AS upos_{x}" for x in ("en", "es", "de")) + " FROM tg")
