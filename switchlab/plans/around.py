"""Registered queries of the surrounding operators and of the streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.operators import metrics, surround
from switchlab.session import shared_root
from switchlab.sources import conll, lexicon, posts
from switchlab.streaming import live

from .corpus import CMI, CP, FORM, L3, LETTER, LEX, STEP, T, VOC, gold, on_tokens
from .registry import add, rounded

add("filter_language_words", on_tokens(surround.filter_language_words), T + f" SELECT * FROM pairs WHERE gold IN {L3}")
SEEN = T + ", tf AS (SELECT DISTINCT corpus, lower(tok) AS form FROM pairs WHERE split = 'train') SELECT p.corpus, post_id, pos, tok FROM pairs p {j} JOIN tf ON tf.corpus = p.corpus AND tf.form = lower(p.tok) WHERE split = 'test'"
add("join_semi_seen", lambda s, d: surround.seen_in_training(gold(s, d), True), SEEN.replace("{j}", "SEMI"))
add("join_anti_oov", lambda s, d: surround.seen_in_training(gold(s, d), False), SEEN.replace("{j}", "ANTI"))
add("join_range_length", on_tokens(surround.length_classes), T + ", n AS (SELECT corpus, post_id, count(*) AS n FROM pairs GROUP BY ALL) SELECT corpus, CASE WHEN n <= 7 THEN 'short' WHEN n <= 15 THEN 'medium' ELSE 'long' END AS class, count(*)::bigint AS posts, sum(n)::bigint AS tokens FROM n GROUP BY ALL")
add("cross_label_pairs", on_tokens(surround.label_pairs), T + ", l AS (SELECT DISTINCT gold FROM pairs), n AS (SELECT b AS a, gold AS b, count(*) AS n FROM (SELECT gold, lag(gold) OVER (PARTITION BY corpus, post_id ORDER BY pos) AS b FROM pairs) WHERE b IS NOT NULL GROUP BY ALL) SELECT x.gold AS a, y.gold AS b, coalesce(n, 0)::bigint AS n FROM l x CROSS JOIN l y LEFT JOIN n ON n.a = x.gold AND n.b = y.gold")
add("label_cube", on_tokens(surround.label_cube), T + " SELECT corpus, split, gold, count(*)::bigint AS n FROM pairs GROUP BY CUBE (corpus, split, gold)")
add("label_grouping_sets", on_tokens(surround.label_grouping_sets), T + " SELECT corpus, split, gold, count(*)::bigint AS n FROM pairs GROUP BY GROUPING SETS ((corpus, gold), (split), ())")
add("length_percentiles", on_tokens(surround.length_percentiles), T + ", n AS (SELECT corpus, post_id, count(*) AS n FROM pairs GROUP BY ALL) SELECT corpus, quantile_cont(n, 0.25) AS p25, quantile_cont(n, 0.5) AS p50, round(quantile_cont(n, 0.9), 6) AS p90 FROM n GROUP BY corpus")
add("approx_vocab", on_tokens(surround.approx_vocab))
add("running_switches", on_tokens(surround.running_switches), T + ", " + STEP + " SELECT corpus, post_id, pos, sum(coalesce((b <> gold)::int, 0)) OVER (PARTITION BY corpus, post_id ORDER BY pos)::bigint AS switches FROM st")
add("rank_words_per_label", on_tokens(surround.rank_words), T + f", v AS (SELECT corpus, gold AS label, {FORM} AS form, count(*)::bigint AS n FROM pairs WHERE gold IN {L3} AND {LETTER} GROUP BY ALL) SELECT * FROM (SELECT *, dense_rank() OVER (PARTITION BY corpus, label ORDER BY n DESC)::int AS rank FROM v) WHERE rank <= 15")
add("topk_words", on_tokens(surround.topk_words), T + " SELECT lower(tok) AS word, count(*)::bigint AS n FROM pairs GROUP BY ALL ORDER BY n DESC, word LIMIT 25")
add("top_cmi_posts", on_tokens(surround.top_cmi_posts), CP + " SELECT corpus, post_id, n, u, max_w, round(cmi, 6) AS cmi, rank FROM (SELECT *, row_number() OVER (PARTITION BY corpus ORDER BY round(cmi, 6) DESC, n DESC, post_id)::int AS rank FROM cmis) WHERE rank <= 10")
SETS = T + ", " + VOC + " SELECT corpus, form FROM voc WHERE label = 'lang1' {op} SELECT corpus, form FROM voc WHERE label = 'lang2'"
for _op in ("intersect", "except", "union"):
    add(f"vocab_{_op}", (lambda op: lambda s, d: surround.vocab_sets(gold(s, d), op))(_op), SETS.replace("{op}", _op.upper()))
add("nested_roundtrip", on_tokens(surround.nested_roundtrip), T + " SELECT corpus, post_id, pos, tok, gold FROM pairs")
add("event_props", lambda s, d: surround.event_props(posts.read(s, d, "events")), "SELECT json_extract_string(props, '$.page') AS page, event_type, count(*)::bigint AS n FROM events GROUP BY ALL")
add("udaf_switch_rate", on_tokens(surround.udaf_switch_rate), T + f", g AS (SELECT corpus, post_id, gold, lag(gold) OVER (PARTITION BY corpus, post_id ORDER BY pos) AS b FROM pairs WHERE gold IN {L3}), a AS (SELECT DISTINCT corpus, post_id FROM pairs) SELECT a.corpus, a.post_id, count(*) FILTER (g.b <> g.gold)::bigint AS switches, count(g.b)::bigint AS pairs FROM a LEFT JOIN g ON g.corpus = a.corpus AND g.post_id = a.post_id GROUP BY a.corpus, a.post_id")
add("udtf_ngrams", lambda s, d: surround.udtf_ngrams(s, gold(s, d)), T + ", f AS (SELECT DISTINCT corpus, lower(tok) AS form FROM pairs WHERE gold = 'lang2') SELECT corpus, n::int AS n, gram, count(*)::bigint AS forms FROM (SELECT corpus, n, unnest(list_transform(range(1, greatest(length(form) - n + 2, 1)), lambda i: substr(form, i, n))) AS gram FROM f, (SELECT unnest([2, 3]) AS n)) GROUP BY ALL")
add("conll_export", lambda s, d: conll.export_lines(gold(s, d)), T + " SELECT corpus, post_id, string_agg(tok || chr(9) || gold, chr(10) ORDER BY pos) AS body FROM pairs GROUP BY ALL")


def conll_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    """Label counts of the test posts after writing and reading the two-column files."""
    import uuid

    path = f"{shared_root(spark)}/conll-{uuid.uuid4().hex}"
    conll.write(gold(spark, d).filter("split = 'test'"), path)
    return conll.read(spark, path).groupBy("gold").agg(F.count("*").alias("n"), F.countDistinct("post").alias("posts"))


add("conll_roundtrip", conll_roundtrip, T + " SELECT gold, count(*)::bigint AS n, count(DISTINCT corpus || post_id)::bigint AS posts FROM pairs WHERE split = 'test' GROUP BY gold")


def tagged_documents(spark: SparkSession, d: str) -> DataFrame:
    """Words of each document as tokens of its source, tagged by the document's language."""
    docs = posts.read(spark, d, "documents").filter(F.col("lang").isin("en", "es", "de"))
    n = F.size(F.split(F.trim("text"), "[ \n]+"))
    tag = F.when(F.col("lang") == "en", "lang1").when(F.col("lang") == "es", "lang2").otherwise("lang3")
    return docs.select("source", tag.alias("gold"), n.cast("long").alias("n"))


def metrics_by_source(spark: SparkSession, d: str) -> DataFrame:
    """M-Index per source and over all sources."""
    g = tagged_documents(spark, d).groupBy("source", "gold").agg(F.sum("n").alias("n"))
    every = g.groupBy(F.lit("all").alias("source"), "gold").agg(F.sum("n").alias("n"))
    x = F.col("n").cast("double")
    s = g.unionByName(every).groupBy("source").agg(F.count("*").alias("k"), F.sum("n").alias("words"), F.sum(x * x).alias("sq"))
    share = F.col("sq") / (F.col("words").cast("double") * F.col("words"))
    return rounded(s.select("source", "words", F.when(F.col("k") <= 1, 0.0).otherwise((1 - share) / ((F.col("k") - 1) * share)).alias("m_index")))


add("metrics_by_source", metrics_by_source, """WITH w AS (SELECT source, lang, sum(len(regexp_split_to_array(trim(text), '[ \n]+')))::double AS n FROM documents WHERE lang IN ('en','es','de') GROUP BY ALL), u AS (SELECT * FROM w UNION ALL SELECT 'all', lang, sum(n) FROM w GROUP BY lang)
 SELECT source, sum(n)::bigint AS words, round(CASE WHEN count(*) <= 1 THEN 0.0 ELSE (1 - sum(n*n)/(sum(n)*sum(n))) / ((count(*) - 1) * (sum(n*n)/(sum(n)*sum(n)))) END, 6) AS m_index FROM u GROUP BY source""")


def w_sources(spark: SparkSession, d: str) -> DataFrame:
    """Metrics of conversation threads whose words a lexicon tags, by role."""
    from switchlab.functions.text import word_form

    p = posts.posts_from_conversations(spark, d).select(F.col("role").alias("corpus"), F.concat_ws(":", "thread", "turn").alias("post_id"), "text")
    toks = posts.tokens(p, "corpus", "post_id")
    forms = lexicon.by_form(lexicon.lexicon(spark, d)).withColumnRenamed("form", "lf")
    side = F.broadcast(forms) if forms.count() <= 2_000_000 else forms
    j = toks.join(side, word_form(F.col("tok")) == F.col("lf"), "left")
    en, es = F.coalesce("general_en", F.lit(0.0)), F.coalesce("general_es", F.lit(0.0))
    tagged = j.select("corpus", "post_id", "pos", F.when((en > 0) & (en >= es), "lang1").when(es > 0, "lang2").otherwise("other").alias("gold"))
    return rounded(metrics.cmi_summary(tagged))


RX = __import__("switchlab.functions.text", fromlist=["TOKEN"]).TOKEN.replace("'", "''")
add("w_sources", w_sources, f"WITH {LEX}, ct AS (SELECT role AS corpus, conv_id || ':' || turn AS post_id, unnest(regexp_extract_all(text, '{RX}')) AS tok FROM conversations), tg AS (SELECT corpus, post_id, CASE WHEN coalesce(en, 0) > 0 AND coalesce(en, 0) >= coalesce(es, 0) THEN 'lang1' WHEN coalesce(es, 0) > 0 THEN 'lang2' ELSE 'other' END AS gold FROM ct LEFT JOIN lexf ON lexf.form = {FORM}), " + CMI.format(src="tg") + " SELECT corpus, count(*)::bigint AS posts, count(*) FILTER (cmi > 0)::bigint AS cs_posts, round(avg(cmi), 6) AS cmi_all, round(avg(cmi) FILTER (cmi > 0), 6) AS cmi_mixed FROM cmis GROUP BY corpus")

# ---------------------------------------------------------------- streams
ARR = "arr AS (SELECT e.event_id, e.ts, e.user_id, d.lang AS tag, d.text FROM events e JOIN documents d ON e.event_id % (SELECT count(*) FROM documents) = d.doc_id)"
MW = " SELECT window_start, sum(n)::bigint AS words, round(CASE WHEN count(*) <= 1 THEN 0.0 ELSE (1 - sum(n*n)::double/(sum(n)*sum(n))) / ((count(*) - 1) * (sum(n*n)::double/(sum(n)*sum(n)))) END, 6) AS m_index FROM c GROUP BY window_start"
ntz = lambda df, c: df.withColumn(c, F.col(c).cast("timestamp_ntz"))
add("stream_m_index_daily", lambda s, d: rounded(ntz(live.m_index_windows(s, d), "window_start")), f"WITH {ARR}, c AS (SELECT date_trunc('day', ts)::timestamp AS window_start, tag, count(*) AS n FROM arr GROUP BY ALL)" + MW)
add("stream_m_index_sliding", lambda s, d: rounded(ntz(live.m_index_windows(s, d, "2 days", "1 day"), "window_start")), f"WITH {ARR}, c AS (SELECT (date_trunc('day', ts) - to_days(k))::timestamp AS window_start, tag, count(*) AS n FROM arr, (SELECT unnest([0, 1]) AS k) GROUP BY ALL)" + MW)
add("stream_sessions", lambda s, d: ntz(live.sessions(s, d), "session_start"), f"WITH {ARR}, b AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM arr WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS grp FROM b) SELECT user_id, min(ts)::timestamp AS session_start, count(*)::bigint AS n FROM g GROUP BY user_id, grp")
add("stream_user_switch_rate", lambda s, d: live.user_switch_rate(s, d), f"WITH {ARR}, l AS (SELECT user_id, tag, lag(tag) OVER (PARTITION BY user_id ORDER BY ts, tag) AS b FROM arr) SELECT user_id, count(*)::bigint AS n, count(*) FILTER (tag <> b)::bigint AS switches FROM l GROUP BY user_id")
add("stream_dedup", lambda s, d: live.live_dedup(s, d), f"WITH {ARR} SELECT user_id, count(DISTINCT md5(text))::bigint AS n FROM arr GROUP BY user_id")
add("stream_label", lambda s, d: live.live_labels(s, d, lexicon.by_form(lexicon.lexicon(s, d))), f"WITH {ARR}, {LEX} SELECT event_id, lower(regexp_extract(text, '^[\\p{{L}}]+')) AS first, coalesce(en > 0, false) AS english FROM arr LEFT JOIN lexf ON lexf.form = lower(regexp_extract(text, '^[\\p{{L}}]+'))")
add("stream_late_data", lambda s, d: ntz(live.late_data(s, d), "day"), """WITH top AS (SELECT max(ts) - INTERVAL 1 HOUR AS w FROM events), d AS (SELECT date_trunc('day', ts)::timestamp AS day, count(*)::bigint AS n FROM events GROUP BY ALL)
 SELECT day, n, count(*) OVER ()::bigint AS dropped FROM d, top WHERE day + INTERVAL 1 DAY <= w""")
add("metrics_by_day", lambda s, d: rounded(ntz(surround.metrics_by_day(live.arrivals(s, d, stream=False)), "day")), f"WITH {ARR}, c AS (SELECT date_trunc('day', ts)::timestamp AS day, tag, count(*) AS n FROM arr GROUP BY ALL)" + MW.replace("window_start", "day"))
