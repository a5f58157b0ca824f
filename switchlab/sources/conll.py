"""Two-column files of tokens and labels, a blank line after each post."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def export_lines(tokens: DataFrame) -> DataFrame:
    """corpus, post_id, body: a post's lines ``token<TAB>label``."""
    rows = F.array_sort(F.collect_list(F.struct("pos", F.concat_ws("\t", "tok", "gold").alias("line"))))
    return tokens.groupBy("corpus", "post_id").agg(F.array_join(F.transform(rows, lambda x: x["line"]), "\n").alias("body"))


def write(tokens: DataFrame, path: str) -> None:
    """One text record a post; records end in an empty line."""
    export_lines(tokens).select(F.concat("body", F.lit("\n")).alias("value")).write.text(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    """post (a number within the read), pos, tok, gold; records are cut at empty lines by the reader."""
    raw = spark.read.option("lineSep", "\n\n").text(path).withColumn("value", F.trim(F.col("value"), F.lit("\n"))).filter("value <> ''")
    posts = raw.withColumn("post", F.monotonically_increasing_id())
    each = posts.select("post", F.posexplode(F.split("value", "\n")).alias("pos", "line"))
    return each.select("post", "pos", F.split_part("line", F.lit("\t"), F.lit(1)).alias("tok"), F.split_part("line", F.lit("\t"), F.lit(2)).alias("gold"))
