"""Gold corpora spliced from ``documents`` by hashes, alike in any SQL engine.

``spa_eng`` mixes English and Spanish sentences, ``hin_eng`` English and German
with umlauts written in ASCII in two spellings, ``multi`` is both with a third
language. The statement is a template: Spark and DuckDB fill in their own
spelling of the few functions that differ, so both engines see the same rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from switchlab.session import kept, staged, unstaged

from .posts import read


@dataclass(frozen=True)
class Dialect:
    number: str  # hex digits {x} as a number
    sentences: str  # FROM documents, one row a piece named s
    words: str  # FROM {table}, one row a word: i (from 1), w
    table: str  # how a given table is named
    size: str
    div: str
    ranked: str  # sentences of {distinct} numbered per language by hash

    def h(self, key: str, salt: str, modulo: int = 10000) -> str:
        return "(" + self.number.format(x=f"substr(md5(concat('{salt}:', {key})), 1, 7)") + f" % {modulo})"


AT_ONCE = """{c}_sent AS (SELECT lang, s, (row_number() OVER (PARTITION BY lang ORDER BY md5(s), s) - 1) // {per} AS id, (row_number() OVER (PARTITION BY lang ORDER BY md5(s), s) - 1) % {per} AS half
  FROM ({distinct}))"""
# the same numbers without one task a language: places within 4,096 ranges of the hash, and how many sentences lie in the ranges before
BY_BUCKET = """{c}_uniq AS (SELECT lang, s, md5(s) AS m, substr(md5(s), 1, 3) AS bucket FROM ({distinct})),
{c}_before AS (SELECT lang AS bl, bucket AS bb, coalesce(sum(count(*)) OVER (PARTITION BY lang ORDER BY bucket ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM {c}_uniq GROUP BY lang, bucket),
{c}_sent AS (SELECT lang, s, r div {per} AS id, r % {per} AS half
  FROM (SELECT lang, s, before + row_number() OVER (PARTITION BY lang, bucket ORDER BY m, s) - 1 AS r FROM {c}_uniq JOIN {c}_before ON lang = bl AND bucket = bb) q)"""
SPARK = Dialect("cast(conv({x}, 16, 10) as bigint)", "{documents} LATERAL VIEW explode(split(text, '[.!?\\n]+')) e AS s", "{t} LATERAL VIEW posexplode(split(s, ' +')) e AS i0, w", "{{{name}}}", "size(split({x}, ' +'))", "div", BY_BUCKET)
DUCK = Dialect("cast('0x' || {x} as bigint)", "(SELECT doc_id, lang, unnest(regexp_split_to_array(text, '[.!?\\n]+')) AS s FROM documents)", "(SELECT *, unnest(regexp_split_to_array(s, ' +')) AS w, unnest(range(len(regexp_split_to_array(s, ' +')))) AS i0 FROM {t})", "{name}", "len(regexp_split_to_array({x}, ' +'))", "//", AT_ONCE)

# fixed values of the corpora: share of posts in 1/10000 (switched, then lang1 only, then lang2 only), share with lang1 as host, kinds of switched posts (one insertion, two), inserted words
SHAPES = {
    "spa_eng": {"l2": "es", "most": 40, "per": 1, "cs": 3475, "one": 3353, "two": 2894, "host": 5000, "single": 6000, "double": 8500, "mid": 2, "first": 1, "last": 2},
    "hin_eng": {"l2": "de", "most": 20, "per": 2, "cs": 4362, "one": 5177, "two": 402, "host": 7500, "single": 2500, "double": 7500, "mid": 3, "first": 2, "last": 3},
}
FOREIGN = "avec nous leur mais cette tout elles chez alors quand jamais toujours beaucoup pourquoi maintenant aujourd ensuite comment voici moins".split()
BOTH = "no a die in an la de es en me".split()
SUFFIX = {"spa_eng": "mente", "hin_eng": "ung"}


def _corpus(c: str, d: Dialect) -> str:
    p = SHAPES[c]
    occ = f"concat('{c}:', id, ':', ord)"
    name = "concat(upper(substr(nm, 1, 1)), substr(nm, 2))"
    part = d.table.format(name="part" if c == "hin_eng" else "customer")
    person = ("p_partkey", "p_name") if c == "hin_eng" else ("c_custkey", "c_name")
    foreign = "CASE " + d.h(occ, "fw2", len(FOREIGN)) + " " + " ".join(f"WHEN {i} THEN '{w}'" for i, w in enumerate(FOREIGN)) + " END"
    form = "regexp_replace(w, '[,;:|]+$', '')"
    plain = form if c == "spa_eng" else (
        f"CASE WHEN {d.h(occ, 'translit', 2)} = 0 THEN replace(replace(replace(replace(replace(replace(replace({form}, 'ä', 'ae'), 'ö', 'oe'), 'ü', 'ue'), 'ß', 'ss'), 'Ä', 'Ae'), 'Ö', 'Oe'), 'Ü', 'Ue') "
        f"ELSE replace(replace(replace(replace(replace(replace(replace({form}, 'ä', 'a'), 'ö', 'o'), 'ü', 'u'), 'ß', 's'), 'Ä', 'A'), 'Ö', 'O'), 'Ü', 'U') END"
    )
    mid, first, last = p["mid"], p["first"], p["last"]
    distinct = f"SELECT DISTINCT lang, s FROM sent WHERE lang IN ('en', '{p['l2']}') AND {d.size.format(x='s')} BETWEEN 3 AND {p['most']}"
    return f"""
{d.ranked.format(c=c, per=p['per'], distinct=distinct)},
{c}_word AS (SELECT id, CASE WHEN lang = 'en' THEN 1 ELSE 2 END AS side, half * 1000 + i0 AS k, w FROM {d.words.format(t=c + '_sent')} WHERE w <> ''),
{c}_line AS (SELECT id, side, w, row_number() OVER (PARTITION BY id, side ORDER BY k) AS i, count(*) OVER (PARTITION BY id, side) AS n FROM {c}_word),
{c}_post AS (SELECT a.id, CASE WHEN {d.h('a.id', c + 'class')} < {p['cs']} THEN 'cs' WHEN {d.h('a.id', c + 'class')} < {p['cs'] + p['one']} THEN 'one' WHEN {d.h('a.id', c + 'class')} < {p['cs'] + p['one'] + p['two']} THEN 'two' ELSE 'none' END AS class,
    CASE WHEN {d.h('a.id', c + 'host')} < {p['host']} THEN 1 ELSE 2 END AS host,
    CASE WHEN {d.h('a.id', c + 'kind')} < {p['single']} THEN 'mid' WHEN {d.h('a.id', c + 'kind')} < {p['double']} THEN 'ends' ELSE 'alt' END AS kind
  FROM (SELECT DISTINCT id FROM {c}_line WHERE side = 1) a JOIN (SELECT DISTINCT id FROM {c}_line WHERE side = 2) b ON a.id = b.id),
{c}_pick AS (SELECT l.id, l.w, l.side, p.class, CAST(CASE
      WHEN class = 'one' AND side = 1 OR class = 'two' AND side = 2 THEN i * 100
      WHEN class = 'cs' AND kind = 'alt' AND side = 1 AND i <= (n + 1) {d.div} 2 THEN i * 100
      WHEN class = 'cs' AND kind = 'alt' AND side = 2 AND i > n {d.div} 2 THEN 500000 + i * 100
      WHEN class = 'cs' AND kind <> 'alt' AND side = host THEN i * 100
      WHEN class = 'cs' AND kind = 'mid' AND side <> host AND i <= {mid} THEN (m {d.div} 2) * 100 + i
      WHEN class = 'cs' AND kind = 'ends' AND side <> host AND i <= {first} THEN 100 + i
      WHEN class = 'cs' AND kind = 'ends' AND side <> host AND i <= {first + last} THEN (m - 1) * 100 + i END AS bigint) * 10 AS ord
  FROM {c}_line l JOIN {c}_post p ON l.id = p.id JOIN (SELECT id AS hid, side AS hside, max(n) AS m FROM {c}_line GROUP BY id, side) q ON q.hid = p.id AND q.hside = p.host),
{c}_deco AS (SELECT id, ord, class, {plain} AS w0, CASE WHEN side = 1 THEN 'lang1' ELSE 'lang2' END AS l0, regexp_extract(w, '([,;:|]+)$', 1) AS tail, {d.h(occ, 'deco')} AS r, {d.h(occ, 'amb')} AS r2, {foreign} AS foreign_word, substr(md5({occ}), 1, 6) AS junk FROM {c}_pick WHERE ord IS NOT NULL),
{c}_tok AS (
  SELECT id, ord, CASE WHEN NOT regexp_like(w0, '[a-zA-ZÀ-ÿ]') THEN w0 WHEN r < 40 THEN foreign_word WHEN r < 60 THEN concat('zq', junk) WHEN r < 110 AND l0 = 'lang1' AND class = 'cs' THEN concat(w0, '{SUFFIX[c]}')
      WHEN r < 310 THEN concat('#', w0) WHEN r < 410 AND l0 = 'lang1' THEN concat(w0, '''s') ELSE w0 END AS tok,
    CASE WHEN NOT regexp_like(w0, '[a-zA-ZÀ-ÿ]') THEN 'other' WHEN r < 40 THEN 'fw' WHEN r < 60 THEN 'unk' WHEN r < 110 AND l0 = 'lang1' AND class = 'cs' THEN 'mixed'
      WHEN r >= 410 AND r2 < 1000 AND lower(w0) IN ({', '.join(f"'{x}'" for x in BOTH)}) THEN 'ambiguous' ELSE l0 END AS gold FROM {c}_deco WHERE w0 <> ''
  UNION ALL SELECT id, ord + 1, tail, 'other' FROM {c}_deco WHERE tail <> ''
  UNION ALL SELECT id, CAST(-1 AS bigint), concat('@user', id), 'other' FROM {c}_post WHERE class = 'none' OR {d.h('id', c + 'user')} < 3500
  UNION ALL SELECT id, CAST(90000000 AS bigint), CASE {d.h('id', c + 'face', 3)} WHEN 0 THEN ':)' WHEN 1 THEN ':D' ELSE ';)' END, 'other' FROM {c}_post WHERE class = 'none' OR {d.h('id', c + 'emo')} < 3000
  UNION ALL SELECT id, CAST(1005 AS bigint), {name}, 'ne' FROM (SELECT p.id, {"substr(" + person[1] + ", 1, instr(" + person[1] + ", ' ') - 1)" if c == "hin_eng" else person[1]} AS nm FROM {c}_post p JOIN {part} x ON x.{person[0]} = {d.h('p.id', c + 'ne', 100 if c == 'hin_eng' else 2000)} WHERE p.class <> 'none' AND {d.h('p.id', c + 'name')} < {5000 if c == 'hin_eng' else 2200}) z
  {"UNION ALL SELECT id, CAST(1006 AS bigint), " + name + ", 'ne' FROM (SELECT p.id, substr(p_name, instr(p_name, ' ') + 1) AS nm FROM hin_eng_post p JOIN " + part + " x ON x.p_partkey = " + d.h('p.id', c + 'ne', 100) + " WHERE p.class <> 'none' AND " + d.h('p.id', c + 'name') + " < 5000) z" if c == "hin_eng" else ""}
),
{c} AS (SELECT '{c}' AS corpus, CAST(id AS bigint) AS post_id, CAST(row_number() OVER (PARTITION BY id ORDER BY ord, tok) AS int) AS pos, tok, gold,
  CASE WHEN {d.h('id', 'split')} < 7000 THEN 'train' WHEN {d.h('id', 'split')} < 8000 THEN 'dev' ELSE 'test' END AS split FROM {c}_tok)"""


def statement(d: Dialect) -> str:
    """The WITH list that ends in ``pairs`` (both pairs) and ``tokens`` (pairs and ``multi``)."""
    return f"""WITH sent AS (SELECT lang, trim(s) AS s FROM {d.sentences} WHERE lang IN ('en', 'es', 'de') AND {d.h('doc_id', 'lex')} >= 3000 AND NOT regexp_like(s, 'https?://')),
{_corpus('spa_eng', d)},
{_corpus('hin_eng', d)},
pairs AS (SELECT * FROM spa_eng UNION ALL SELECT * FROM hin_eng),
tokens AS (SELECT * FROM pairs UNION ALL SELECT 'multi', CASE WHEN corpus = 'hin_eng' THEN post_id + 1000000000 ELSE post_id END, pos, tok, CASE WHEN corpus = 'hin_eng' AND gold = 'lang2' THEN 'lang3' ELSE gold END, split FROM pairs)"""


def duck_prefix() -> str:
    """The same for DuckDB, where ``regexp_like`` is ``regexp_matches``."""
    return statement(DUCK).replace("regexp_like", "regexp_matches").replace("\npairs AS (", "\npairs AS MATERIALIZED (")


#: Parts of the statement that several later parts read: Spark would compute them anew for each.
SHARED = ("sent", *(f"{c}_{x}" for c in SHAPES for x in ("uniq", "line", "post", "pick")))


def parts(sql: str) -> list[tuple[str, str]]:
    """Name and query of each part of a WITH list."""
    named = [x.split(" AS (", 1) for x in re.split(r",\n+(?=\w+ AS \()", sql.removeprefix("WITH "))]
    return [(name, body.removesuffix(")")) for name, body in named]


def _pairs(spark: SparkSession, sf_dir: str, shared: list[DataFrame]) -> DataFrame:
    """``pairs`` by the statement, its shared parts staged one by one and removed when no later part reads them; ``shared`` gets the others."""
    frames = {t: read(spark, sf_dir, t) for t in ("documents", "part", "customer")}
    todo = parts(statement(SPARK).replace("\\n", "\\\\n"))
    todo = todo[: [name for name, _ in todo].index("pairs") + 1]
    known: dict[str, str] = {}
    live: dict[str, DataFrame] = {}
    for k, (name, body) in enumerate(todo):
        known[name] = body
        if name in SHARED:
            frames[name] = live[name] = staged(spark.sql(_with(known, name), **frames), name)
            known[name] = f"SELECT * FROM {{{name}}}"
            later = known | dict(todo[k + 1 :])
            over = [x for x in live if all(x not in _read(later, y) for y, _ in todo[k + 1 :] if y in SHARED or y == "pairs")]
            unstaged(*(live.pop(x) for x in over))
    shared.extend(live.values())
    return spark.sql(_with(known, "pairs"), **frames)


def _read(named: dict[str, str], name: str) -> set[str]:
    """The part and all parts that it reads, directly or through others; a staged one reads no other."""
    own, more = set(), [name]
    while more:
        x = more.pop()
        own.add(x)
        more += [] if named[x] == f"SELECT * FROM {{{x}}}" else [y for y in set(re.findall(r"\w+", named[x])) & named.keys() if y not in own]
    return own


def _with(known: dict[str, str], name: str) -> str:
    own = _read(known, name) - {name}
    before = ", ".join(f"{x} AS ({body})" for x, body in known.items() if x in own)
    return (f"WITH {before} " if before else "") + known[name]


def tokens(spark: SparkSession, sf_dir: str, name: str = "pairs") -> DataFrame:
    """corpus, post_id, pos, tok, gold, split of ``pairs`` or ``tokens`` (with ``multi``); ``pairs`` is staged once an application."""
    shared: list[DataFrame] = []
    both = kept(spark, ("gold", sf_dir), lambda: _pairs(spark, sf_dir, shared))
    unstaged(*shared)  # the result is written
    return both if name == "pairs" else spark.sql(dict(parts(statement(SPARK)))["tokens"].replace("FROM pairs", "FROM {pairs}"), pairs=both)
