"""Switching measures of a list of tags, as column expressions and as SQL functions.

The expressions are higher-order functions on arrays: no exchange, no Python.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from .labels import LANGUAGE_WORDS, LANGUAGES


def is_tag(x: str):  # noqa: ANN201
    """A test of an array's element against one tag."""
    return lambda t: t == x


def language_tags(tags: Column, langs: tuple[str, ...] = LANGUAGES) -> Column:
    return F.filter(tags, lambda t: t.isin(*langs))


def changes(tags: Column) -> Column:
    """Neighbouring pairs that differ."""
    n = F.size(tags)
    return F.when(n > 1, F.size(F.filter(F.sequence(F.lit(2), n), lambda i: F.element_at(tags, i) != F.element_at(tags, i - 1)))).otherwise(0)


def adjacent_changes(tags: Column, langs: tuple[str, ...] = LANGUAGES) -> Column:
    """Neighbouring pairs of two language words that differ."""
    n = F.size(tags)

    def differs(i: Column) -> Column:
        a, b = F.element_at(tags, i), F.element_at(tags, i - 1)
        return a.isin(*langs) & b.isin(*langs) & (a != b)

    return F.when(n > 1, F.size(F.filter(F.sequence(F.lit(2), n), differs))).otherwise(0)


def pairs(tags: Column) -> Column:
    return F.greatest(F.size(tags) - 1, F.lit(0))


def largest_language(tags: Column, langs: tuple[str, ...] = LANGUAGE_WORDS) -> Column:
    """Words of the most frequent language of the list."""
    return F.array_max(F.array(*[F.size(F.filter(tags, is_tag(x))) for x in langs]))


def cmi(tags: Column, langs: tuple[str, ...] = LANGUAGE_WORDS) -> Column:
    """Code-mixing index of an utterance, 0..100."""
    words = F.size(language_tags(tags, langs))
    return F.when(words > 0, F.lit(100.0) * (words - largest_language(tags, langs)) / words).otherwise(0.0)


def register(spark: SparkSession) -> None:
    """SQL functions ``switch_rate(tags)``, ``cmi(tags)`` and ``m_index_of(counts)``; the analyser inlines their bodies."""
    langs = ", ".join(f"'{x}'" for x in LANGUAGES)
    words = ", ".join(f"'{x}'" for x in LANGUAGE_WORDS)
    most = ", ".join(f"size(filter(tags, t -> t = '{x}'))" for x in LANGUAGE_WORDS)
    for body in (
        f"cmi(tags ARRAY<STRING>) RETURNS DOUBLE RETURN CASE WHEN size(filter(tags, t -> t IN ({words}))) > 0 THEN 100.0D * (size(filter(tags, t -> t IN ({words}))) - array_max(array({most}))) / size(filter(tags, t -> t IN ({words}))) ELSE 0.0D END",
        f"switch_rate(tags ARRAY<STRING>) RETURNS DOUBLE RETURN aggregate(filter(tags, t -> t IN ({langs})), named_struct('last', CAST(NULL AS STRING), 'n', 0, 'c', 0), (a, t) -> named_struct('last', t, 'n', a.n + 1, 'c', a.c + IF(a.last IS NOT NULL AND a.last <> t, 1, 0)), a -> CASE WHEN a.n > 1 THEN CAST(a.c AS DOUBLE) / (a.n - 1) END)",
        "m_index_of(counts ARRAY<BIGINT>) RETURNS DOUBLE RETURN CASE WHEN aggregate(counts, 0L, (a, c) -> a + c) = 0 THEN NULL WHEN size(counts) < 2 THEN 0.0D ELSE (1.0D - aggregate(counts, 0.0D, (a, c) -> a + CAST(c AS DOUBLE) * c) / pow(aggregate(counts, 0L, (a, c) -> a + c), 2)) / ((size(counts) - 1) * (aggregate(counts, 0.0D, (a, c) -> a + CAST(c AS DOUBLE) * c) / pow(aggregate(counts, 0L, (a, c) -> a + c), 2))) END",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {body}")
