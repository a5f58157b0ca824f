"""The queries of the training-data operators: each applies its operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_bpe, factor_machine, html_extract, packing, quality_rules, simhash, suffix_dedup, token_files, topk, url_filter
from .common import table

# fixed values: the url rules of the query
URL_RULES = [("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/")]


def vocabulary(name: str) -> str:
    """Where the installed package of public tokenizers keeps a file."""
    from switchlab import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"), [url_filter.parse_rule(v, t) for v, t in URL_RULES])


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from switchlab import _tokenizer_assets

    return byte_bpe.round_trip(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.dedup(table(spark, sf_dir, "documents"))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = simhash.link_fingerprints(table(spark, sf_dir, "documents"))
    return got.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_factor_machine(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return factor_machine.score(docs, factor_machine.fit(docs, table(spark, sf_dir, "labels")))


def op6_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.search(table(spark, sf_dir, "embeddings"))


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.read_back(*token_files.write_files(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json")))


def op8_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(table(spark, sf_dir, "pages"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = quality_rules.judge(table(spark, sf_dir, "documents"))
    return got.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_url_filter, op2_byte_bpe, op3_suffix_dedup, op4_simhash, op5_factor_machine, op6_topk, op7_token_files, op8_html_extract, op9_quality_rules, op10_packing]
    return {f.__name__: f for f in own}


ORACLES = {
    "op1_url_filter": """
        WITH rule(verdict, host, path) AS (VALUES ('allow','com','/'),('block','example.com','/en/'),('allow','www.example.com','/en/'),('block','net','/es/'),('block','net','/fr/')),
        page AS (SELECT row_number() OVER () AS k, page_id,
                        translate(regexp_extract(coalesce(url,''), '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                        regexp_extract(coalesce(url,''), '://[^/?#]*([^?#]*)', 1) AS path FROM pages),
        fits AS (SELECT k, r.verdict, r.host || r.path AS rule, row_number() OVER (PARTITION BY k ORDER BY length(r.host || r.path) DESC, length(r.host) DESC) AS n
                 FROM page JOIN rule r ON (page.host = r.host OR ends_with(page.host, '.' || r.host)) AND starts_with(page.path, r.path))
        SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM page LEFT JOIN fits ON page.k = fits.k AND n = 1""",
    "op6_topk": """
        WITH v AS (SELECT row_number() OVER () AS k, vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 256)) AS e FROM embeddings
                   WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
        s AS (SELECT q.k, q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
              FROM v q JOIN v c ON q.k <> c.k AND len(q.e) = len(c.e) WHERE q.vec_id % 50 = 0),
        r AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY score DESC, vec_id) AS n FROM s)
        SELECT query_id, CAST(n AS INTEGER) AS rank, vec_id, score FROM r WHERE n <= 5""",
    "op3_suffix_dedup": """
        WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS b, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
        w AS (SELECT doc_id, i, b[i:i + 49] AS s FROM (SELECT doc_id, b, unnest(range(1, n - 48)) AS i FROM d WHERE n >= 50)),
        m AS (SELECT s, min(doc_id) AS least FROM w GROUP BY s HAVING min(doc_id) < max(doc_id)),
        hit AS (SELECT w.doc_id, w.i FROM w JOIN m USING (s) WHERE m.least < w.doc_id),
        gap AS (SELECT doc_id, i, i - lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS step FROM hit),
        spans AS (SELECT doc_id, min(i) AS a, max(i) + 49 AS z FROM (SELECT *, sum(CASE WHEN step <= 50 THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY i) AS g FROM gap) GROUP BY doc_id, g),
        cut AS (SELECT doc_id, a, z, coalesce(lag(z) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before FROM spans),
        kept AS (SELECT c.doc_id, string_agg(CASE WHEN a - before > 1 THEN hex(b[before + 1:a - 1]) ELSE '' END, '' ORDER BY a) AS h, sum(z - a + 1) AS gone, count(*) AS k, max(z) AS last FROM cut c JOIN d USING (doc_id) GROUP BY c.doc_id)
        SELECT d.doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(k, 0) AS BIGINT) AS n_spans,
               sha256(CASE WHEN gone IS NULL THEN b ELSE unhex(kept.h || CASE WHEN last < n THEN hex(b[last + 1:n]) ELSE '' END) END) AS kept_sha256
        FROM d LEFT JOIN kept USING (doc_id)""",
    "op9_quality_rules": r"""
        WITH d AS (SELECT row_number() OVER () AS k, doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
        win AS (SELECT k, i, w[i:i + 4] AS v FROM (SELECT k, w, unnest(range(1, len(w) - 3)) AS i FROM d WHERE len(w) > 5)),
        rep AS (SELECT k, count(DISTINCT p) AS n FROM (SELECT k, unnest(range(i, i + 5)) AS p FROM win JOIN (SELECT k, v FROM win GROUP BY k, v HAVING count(*) > 1) USING (k, v)) GROUP BY k),
        line AS (SELECT k, source, array_to_string(v, ' ') AS l, len(v) AS n FROM (SELECT k, source, regexp_extract_all(translate(unnest(string_split(t, chr(10))), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS v FROM d) WHERE len(v) > 0),
        often AS (SELECT a.source, l FROM (SELECT source, l, count(DISTINCT k) AS n FROM line GROUP BY source, l) a JOIN (SELECT source, count(*) AS h FROM d GROUP BY source) b ON a.source IS NOT DISTINCT FROM b.source WHERE n > 25 AND n > h * 0.05),
        gone AS (SELECT k, sum(n) AS n FROM line JOIN often o ON line.source IS NOT DISTINCT FROM o.source AND line.l = o.l GROUP BY k),
        s AS (SELECT d.k, doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars, CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
               CAST(len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]'))) - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))) AS BIGINT) AS n_dup_lines,
               CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words, len(w) - coalesce(gone.n, 0) AS own FROM d LEFT JOIN rep ON rep.k = d.k LEFT JOIN gone ON gone.k = d.k)
        SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
               NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AND own >= 10 AND own >= n_words * 0.25 AS kept FROM s""",
}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
