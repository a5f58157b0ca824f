"""Posts from the given tables: sentences, conversation turns, visible page text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.functions.text import hash_bucket, token_list

SENTENCE_END = "[.!?\n]+"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def posts_from_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """corpus (the language), doc_id, pos, text: one row a sentence with a word."""
    docs = read(spark, sf_dir, "documents").select(F.col("lang").alias("corpus"), "doc_id", "text")
    cut = docs.select("corpus", "doc_id", F.posexplode(F.split("text", SENTENCE_END)).alias("pos", "text"))
    return cut.withColumn("text", F.trim("text")).filter(F.col("text") != "")


def posts_from_conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """thread, turn, role, text: a post and its comments share a thread."""
    return read(spark, sf_dir, "conversations").select(F.col("conv_id").alias("thread"), "turn", "role", "text")


def posts_from_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, url, text: the visible text, tags out."""
    raw = F.regexp_replace("html", "(?s)<(?:script|style)[^>]*>.*?</(?:script|style)>|<!--.*?-->", " ")
    text = F.trim(F.regexp_replace(F.regexp_replace(raw, "<[^>]*>", " "), "[ \t\n\r]+", " "))
    return read(spark, sf_dir, "pages").select("page_id", "url", text.alias("text"))


def sample_posts(posts: DataFrame, key: str, rate: float, salt: str = "sample") -> DataFrame:
    """A repeatable random share of posts."""
    return posts.filter(hash_bucket(F.col(key), salt) < int(rate * 10000))


def tokens(posts: DataFrame, *keys: str, text: str = "text") -> DataFrame:
    """The key columns, pos and tok: one row a token."""
    return posts.select(*keys, F.posexplode(token_list(F.col(text))).alias("pos", "tok"))


def nest(toks: DataFrame, keys: tuple[str, ...] = ("corpus", "post_id")) -> DataFrame:
    """One row per post: ``seq`` in order of position. One exchange by post."""
    rest = [c for c in toks.columns if c not in keys]
    seq = F.array_sort(F.collect_list(F.struct("pos", *[c for c in rest if c != "pos"])))
    return toks.groupBy(*keys).agg(seq.alias("seq"))


def unnest(posts: DataFrame) -> DataFrame:
    return posts.select(*[c for c in posts.columns if c != "seq"], F.explode("seq").alias("t")).select(*[c for c in posts.columns if c != "seq"], "t.*")
