"""Switching metrics: M-Index, I-Index, CMI and their report.

All measures of a group come from one row per post (counts, changes, pairs), so
tokens are exchanged once by post and only sums travel after that. Definitions
where more than one reading is possible are parameters.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from switchlab.functions import switching as S
from switchlab.functions.labels import LANGUAGE_WORDS, LANGUAGES

POST = ("corpus", "post_id")


def tag_lists(tokens: DataFrame, keys: Sequence[str] = POST, order: Sequence[str] = ("pos",), tag: str = "gold") -> DataFrame:
    """One row per sequence with its tags in order."""
    rows = F.array_sort(F.collect_list(F.struct(*[F.col(c).alias(f"o{i}") for i, c in enumerate(order)], F.col(tag).alias("t"))))
    return tokens.groupBy(*keys).agg(F.transform(rows, lambda x: x["t"]).alias("tags"))


def m_index_from(counts: Column | Sequence[Column], k: Column) -> Column:
    """(1 - s) / ((k - 1) s) with s the sum of squared shares; 0 for one language, null without words."""
    cols = list(counts)
    total = sum(cols[1:], cols[0])
    s = sum(((c / total) * (c / total) for c in cols[1:]), (cols[0] / total) * (cols[0] / total))
    return F.when(total == 0, None).when(k <= 1, 0.0).otherwise((1 - s) / ((k - 1) * s))


def m_index(tokens: DataFrame, group: Sequence[str] = ("corpus",), langs: Sequence[str] = LANGUAGES, k: int | None = None, tag: str = "gold") -> DataFrame:
    """group, k, words, m_index. ``k`` is the number of languages present unless given."""
    by = tokens.filter(F.col(tag).isin(*langs)).groupBy(*group, tag).agg(F.count("*").alias("n"))
    n = F.col("n").cast("double")
    out = by.groupBy(*group).agg(F.count("*").alias("present"), F.sum("n").alias("words"), F.sum(n * n).alias("sq"))
    number = F.lit(k).cast("long") if k else F.col("present")
    s = F.col("sq") / (F.col("words").cast("double") * F.col("words"))
    value = F.when(number <= 1, 0.0).otherwise((1 - s) / ((number - 1) * s))
    return out.select(*group, number.alias("k"), "words", value.alias("m_index"))


MODES = ("language_only", "adjacent", "all_tags")


def switch_counts(posts: DataFrame, mode: str = "language_only", langs: tuple[str, ...] = LANGUAGES) -> DataFrame:
    """``posts`` (with ``tags``) with ``switches`` and ``pairs``."""
    tags = F.col("tags")
    if mode == "language_only":
        own = S.language_tags(tags, langs)
        return posts.withColumn("own", own).withColumn("switches", S.changes(F.col("own"))).withColumn("pairs", S.pairs(F.col("own"))).drop("own")
    if mode == "adjacent":
        return posts.withColumn("switches", S.adjacent_changes(tags, langs)).withColumn("pairs", S.pairs(tags))
    if mode == "all_tags":
        return posts.withColumn("switches", S.changes(tags)).withColumn("pairs", S.pairs(tags))
    raise ValueError(f"mode is one of {MODES}")


def ratio(a: Column, b: Column) -> Column:
    return F.when(b > 0, a / b)


def i_index(tokens: DataFrame, group: Sequence[str] = ("corpus",), mode: str = "language_only", scope: str = "post", langs: tuple[str, ...] = LANGUAGES) -> DataFrame:
    """group, switches, pairs, i_index. ``scope='corpus'`` joins the posts of a group in order of id."""
    posts = tag_lists(tokens, tuple(dict.fromkeys((*group, "post_id"))))
    counted = switch_counts(posts, mode, langs)
    if scope == "post":
        sums = counted.groupBy(*group).agg(F.sum("switches").alias("switches"), F.sum("pairs").alias("pairs"))
    elif scope == "corpus":
        sums = _stitched(counted, group, mode, langs)
    else:
        raise ValueError("scope is post or corpus")
    return sums.select(*group, "switches", "pairs", ratio(F.col("switches"), F.col("pairs")).alias("i_index"))


def _stitched(counted: DataFrame, group: Sequence[str], mode: str, langs: tuple[str, ...]) -> DataFrame:
    """Adds the pairs between the posts: neighbours inside a range partition by a window of that
    partition, neighbours across partitions by a window over one row a partition and group."""
    tags = S.language_tags(F.col("tags"), langs) if mode == "language_only" else F.col("tags")
    ends = counted.withColumn("own", tags).filter(F.size("own") > 0).select(*group, "post_id", "switches", "pairs", F.element_at("own", 1).alias("first"), F.element_at("own", -1).alias("last"))
    ranged = ends.repartitionByRange(*group, "post_id").withColumn("part", F.spark_partition_id())
    near = Window.partitionBy("part", *group).orderBy("post_id")
    crosses = lambda a, b: (a != b) & (a.isin(*langs) & b.isin(*langs) if mode == "adjacent" else F.lit(True))
    inside = ranged.withColumn("before", F.lag("last").over(near))
    inside = inside.groupBy("part", *group).agg(
        (F.sum("switches") + F.sum(F.when(F.col("before").isNotNull() & crosses(F.col("before"), F.col("first")), 1).otherwise(0))).alias("switches"),
        (F.sum("pairs") + F.count("before")).alias("pairs"),
        F.min_by("first", "post_id").alias("first"), F.max_by("last", "post_id").alias("last"),
    )
    along = Window.partitionBy(*group).orderBy("part")
    joined = inside.withColumn("before", F.lag("last").over(along))
    return joined.groupBy(*group).agg(
        (F.sum("switches") + F.sum(F.when(F.col("before").isNotNull() & crosses(F.col("before"), F.col("first")), 1).otherwise(0))).alias("switches"),
        (F.sum("pairs") + F.count("before")).alias("pairs"),
    )


def cmi(tokens: DataFrame, keys: Sequence[str] = POST, langs: tuple[str, ...] = LANGUAGE_WORDS, tag: str = "gold") -> DataFrame:
    """keys, n, u, max_w, cmi of each utterance, by conditional sums over the long form."""
    count = lambda cond: F.sum(F.when(cond, 1).otherwise(0))
    per = [count(F.col(tag) == x).alias(f"c{i}") for i, x in enumerate(langs)]
    base = tokens.groupBy(*keys).agg(F.count("*").alias("n"), count(~F.col(tag).isin(*langs)).alias("u"), *per)
    most = F.greatest(*[F.col(f"c{i}") for i in range(len(langs))]) if len(langs) > 1 else F.col("c0")
    words = F.col("n") - F.col("u")
    value = F.when(words > 0, F.lit(100.0) * (words - most) / words).otherwise(0.0)
    return base.select(*keys, "n", "u", most.alias("max_w"), value.alias("cmi"))


def cmi_nested(posts: DataFrame, langs: tuple[str, ...] = LANGUAGE_WORDS) -> DataFrame:
    """The same from rows with ``tags``: no exchange."""
    tags = F.col("tags")
    rest = [c for c in posts.columns if c != "tags"]
    n = F.size(tags).cast("long")
    return posts.select(*rest, n.alias("n"), (n - F.size(S.language_tags(tags, langs))).alias("u"), S.largest_language(tags, langs).cast("long").alias("max_w"), S.cmi(tags, langs).alias("cmi"))


def cmi_summary(tokens: DataFrame, group: Sequence[str] = ("corpus",)) -> DataFrame:
    """group, posts, cs_posts, cmi_all, cmi_mixed."""
    per = cmi(tokens, tuple(dict.fromkeys((*group, "post_id"))))
    mixed = F.when(F.col("cmi") > 0, F.col("cmi"))
    return per.groupBy(*group).agg(F.count("*").alias("posts"), F.count(mixed).alias("cs_posts"), F.avg("cmi").alias("cmi_all"), F.avg(mixed).alias("cmi_mixed"))


def post_summary(posts: DataFrame, langs: tuple[str, ...] = LANGUAGES) -> DataFrame:
    """``tags`` replaced by what the report sums: counts per language, switches, pairs, cmi. Narrow."""
    counted = switch_counts(posts, "language_only", langs)
    counts = [F.size(F.filter("tags", S.is_tag(x))).cast("long").alias(f"n_{x}") for x in langs]
    rest = [c for c in posts.columns if c != "tags"]
    return counted.select(*rest, *counts, F.col("switches"), F.col("pairs"), S.cmi(F.col("tags")).alias("cmi"))


def _finish(grouped, group: Sequence[str], langs: tuple[str, ...]) -> DataFrame:  # noqa: ANN001
    mixed = F.when(F.col("cmi") > 0, F.col("cmi"))
    sums = grouped.agg(*[F.sum(f"n_{x}").cast("double").alias(f"n_{x}") for x in langs], F.sum("switches").alias("switches"), F.sum("pairs").alias("pairs"), F.avg("cmi").alias("cmi_all"), F.avg(mixed).alias("cmi_mixed"))
    counts = [F.col(f"n_{x}") for x in langs]
    k = sum((F.when(c > 0, 1).otherwise(0) for c in counts[1:]), F.when(counts[0] > 0, 1).otherwise(0))
    return sums.select(*group, m_index_from(counts, k).alias("m_index"), ratio(F.col("switches"), F.col("pairs")).alias("i_index"), "cmi_all", "cmi_mixed")


def report(tokens: DataFrame, group: Sequence[str] = ("corpus",)) -> DataFrame:
    """group, m_index, i_index, cmi_all, cmi_mixed: one exchange by post, then sums."""
    posts = tag_lists(tokens, tuple(dict.fromkeys((*group, "post_id"))))
    return _finish(post_summary(posts).groupBy(*group), group, LANGUAGES)


def rollup(tokens: DataFrame, group: Sequence[str] = ("corpus", "split")) -> DataFrame:
    """The report at every level of ``group``."""
    posts = tag_lists(tokens, tuple(dict.fromkeys((*group, "post_id"))))
    return _finish(post_summary(posts).rollup(*group), group, LANGUAGES)


def sequence_report(df: DataFrame, group: Sequence[str], order: Sequence[str], tag: str, values: Sequence[str]) -> DataFrame:
    """The metrics on any categorical sequence: one row over all groups with n, switches, i_index, m_index, mean_cmi."""
    seqs = tag_lists(df, group, order, tag)
    tags, langs = F.col("tags"), tuple(values)
    per = seqs.select(F.size(tags).alias("n"), S.changes(tags).alias("switches"), S.pairs(tags).alias("pairs"), *[F.size(F.filter(tags, S.is_tag(x))).alias(f"n{i}") for i, x in enumerate(langs)], S.cmi(tags, langs).alias("cmi"))
    sums = per.agg(F.sum("n").alias("n"), F.sum("switches").alias("switches"), F.sum("pairs").alias("pairs"), *[F.sum(f"n{i}").cast("double").alias(f"n{i}") for i in range(len(langs))], F.avg("cmi").alias("mean_cmi"))
    counts = [F.col(f"n{i}") for i in range(len(langs))]
    k = sum((F.when(c > 0, 1).otherwise(0) for c in counts[1:]), F.when(counts[0] > 0, 1).otherwise(0))
    return sums.select("n", "switches", ratio(F.col("switches"), F.col("pairs")).alias("i_index"), m_index_from(counts, k).alias("m_index"), "mean_cmi")
