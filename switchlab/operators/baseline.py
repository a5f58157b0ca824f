"""Lexicon baseline and the majority floor."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from switchlab.functions.labels import LANGUAGES
from switchlab.functions.text import rule_label

from .annotate import lexicon_frequencies


def default_language(train: DataFrame) -> DataFrame:
    """corpus, fallback: the most frequent language of the training part."""
    n = train.filter((F.col("split") == "train") & F.col("gold").isin(*LANGUAGES)).groupBy("corpus", "gold").agg(F.count("*").alias("n"))
    return n.groupBy("corpus").agg(F.min(F.struct((-F.col("n")).alias("m"), F.col("gold"))).alias("x")).select("corpus", F.col("x.gold").alias("fallback"))


def lexicon_predict(tokens: DataFrame, lexicon: DataFrame) -> DataFrame:
    """corpus, post_id, pos, gold, pred, split: rule, else the list of higher relative frequency (ties to the first language), else the fallback."""
    known = lexicon_frequencies(tokens, lexicon)
    zero = lambda c: F.coalesce(c, F.lit(0.0))
    a, es, de = zero(F.col("general_en")), zero(F.col("general_es")), zero(F.col("general_de"))
    b = F.when(F.col("corpus") == "spa_eng", es).when(F.col("corpus") == "hin_eng", de).otherwise(es)
    c = F.when(F.col("corpus") == "multi", de).otherwise(0.0)
    pick = F.when((a > 0) & (a >= b) & (a >= c), "lang1").when((b > 0) & (b >= c), "lang2").when(c > 0, "lang3")
    out = known.join(F.broadcast(default_language(tokens)), "corpus", "left")  # one row a corpus
    return out.select("corpus", "post_id", "pos", "gold", F.coalesce(rule_label(F.col("tok")), pick, "fallback").alias("pred"), "split")


def majority(tokens: DataFrame) -> DataFrame:
    """Every token gets the most frequent training label of its corpus."""
    n = tokens.filter("split = 'train'").groupBy("corpus", "gold").agg(F.count("*").alias("n"))
    top = n.groupBy("corpus").agg(F.min(F.struct((-F.col("n")).alias("m"), F.col("gold"))).alias("x")).select("corpus", F.col("x.gold").alias("pred"))
    return tokens.join(F.broadcast(top), "corpus").select("corpus", "post_id", "pos", "gold", "pred", "split")
