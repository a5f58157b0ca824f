"""Filters that make a corpus of posts: script, duplicates, promotion, urls, length.

Cheap tests come as flags of one projection; duplicates and repeated lines are
found on digests, never on whole texts. Posts have ``post_id`` and ``text``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from switchlab.functions.text import latin_share

# fixed values: what marks a promotional or licence line
PROMOTION = "(?i)licensed under|released under the|all rights reserved|creative commons|apache license|buy now|click here|subscribe"
URL = "https?://|www[.]"


def has_words(text: Column, least: int = 3) -> Column:
    return F.size(F.regexp_extract_all(text, F.lit("[^ \t\n\r]+"), F.lit(0))) >= least


def in_script(text: Column, max_share: float = 0.0) -> Column:
    """At most ``max_share`` of the letters are not Latin."""
    letters, foreign = latin_share(text)
    return foreign <= letters * max_share


def digest(text: Column) -> Column:
    return F.md5(F.trim(F.lower(F.regexp_replace(text, "[ \t\n\r]+", " "))))


def drop_native_script(posts: DataFrame, max_share: float = 0.0) -> DataFrame:
    return posts.filter(in_script(F.col("text"), max_share))


def drop_urls(posts: DataFrame) -> DataFrame:
    return posts.filter(~F.col("text").rlike(URL))


def drop_short(posts: DataFrame, min_words: int = 3) -> DataFrame:
    return posts.filter(has_words(F.col("text"), min_words))


def drop_duplicates(posts: DataFrame) -> DataFrame:
    """The post of smallest id of each normalised text; only digests and ids are exchanged before the semi-join."""
    first = posts.groupBy(digest(F.col("text")).alias("d")).agg(F.min("post_id").alias("first"))
    return posts.join(first, posts.post_id == first["first"], "left_semi")


def repeated_texts(posts: DataFrame, min_docs: int = 3) -> DataFrame:
    """Digests of texts that ``min_docs`` documents or more have."""
    return posts.groupBy(digest(F.col("text")).alias("d")).agg(F.countDistinct("doc_id").alias("n")).filter(F.col("n") >= min_docs).select("d")


def drop_promotional(posts: DataFrame, min_docs: int = 3) -> DataFrame:
    """No promotional pattern, and a text that fewer than ``min_docs`` documents have."""
    often = repeated_texts(posts, min_docs)
    return posts.filter(~F.col("text").rlike(PROMOTION)).join(often, digest(F.col("text")) == often.d, "left_anti")


def flags(posts: DataFrame, min_words: int = 3, max_share: float = 0.0, min_docs: int = 3) -> DataFrame:
    """``posts`` with a flag per filter, true where the post passes.

    The two that compare posts take partial sums by digest; only digests that more
    than one post has come back, by a join that is split where one text is hot.
    """
    t = F.col("text")
    repeated = posts.groupBy(digest(t).alias("d")).agg(F.count("*").alias("n"), F.countDistinct("doc_id").alias("docs"), F.min("post_id").alias("first")).filter("n > 1").drop("n")
    flagged = posts.withColumn("own", digest(t)).join(repeated, F.col("own") == F.col("d"), "left")
    single = F.col("d").isNull()
    return flagged.select(
        *[posts[c] for c in posts.columns],
        has_words(t, min_words).alias("long_enough"), (~t.rlike(URL)).alias("no_url"), in_script(t, max_share).alias("script"),
        (~t.rlike(PROMOTION) & (F.when(single, F.col("doc_id").isNotNull().cast("int")).otherwise(F.col("docs")) < min_docs)).alias("no_promotion"),
        (single | (F.col("post_id") == F.col("first"))).alias("not_duplicate"),
    )


STEPS = ("long_enough", "no_url", "script", "no_promotion", "not_duplicate")


def pipeline(posts: DataFrame) -> DataFrame:
    """Posts that pass every filter."""
    flagged = flags(posts)
    for s in STEPS:
        flagged = flagged.filter(s)
    return flagged.select(*posts.columns)


def attrition(posts: DataFrame) -> DataFrame:
    """step, kept, dropped: posts left after each filter in turn, in one pass over the flags."""
    flagged, passed, cols = flags(posts), F.lit(True), []
    for s in STEPS:
        before, passed = passed, passed & F.col(s)
        cols += [F.count_if(passed).alias(f"{s}_kept"), F.count_if(before & ~F.col(s)).alias(f"{s}_dropped")]
    out = flagged.agg(*cols)
    return out.select(F.inline(F.array(*[F.struct(F.lit(s).alias("step"), F.col(f"{s}_kept").alias("kept"), F.col(f"{s}_dropped").alias("dropped")) for s in STEPS])))
