"""Semi-automatic annotation: rules, lexicons, label maps, corrections, agreement, growing a corpus."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from switchlab.functions import text as T
from switchlab.functions.labels import LANGUAGES
from switchlab.sources.lexicon import by_form

PAIR_LIST = {"spa_eng": "general_es", "hin_eng": "general_de"}


def rule_labels(tokens: DataFrame) -> DataFrame:
    return tokens.withColumn("rule_label", T.rule_label(F.col("tok")))


def lexicon_frequencies(tokens: DataFrame, lexicon: DataFrame, max_broadcast: int = 2_000_000) -> DataFrame:
    """``tokens`` with the relative frequencies of their form in each list; the list is broadcast behind a count."""
    forms = by_form(lexicon).withColumnRenamed("form", "lex_form")
    side = F.broadcast(forms) if forms.count() <= max_broadcast else forms
    return tokens.join(side, T.word_form(F.col("tok")) == F.col("lex_form"), "left").drop("lex_form")


def _second() -> F.Column:
    """Frequency in the list of the corpus's second language."""
    return F.when(F.col("corpus") == "hin_eng", F.col("general_de")).otherwise(F.col("general_es"))


def lexicon_labels(tokens: DataFrame, lexicon: DataFrame) -> DataFrame:
    """``lex_label``: lang1 or lang2 where one list has the form, the more frequent where both do, else null."""
    with_freq = lexicon_frequencies(tokens, lexicon)
    a, b = F.coalesce("general_en", F.lit(0.0)), F.coalesce(_second(), F.lit(0.0))
    label = F.when((a > 0) & (a >= b), "lang1").when(b > 0, "lang2")
    return with_freq.withColumn("lex_label", label).drop("general_en", "general_es", "general_de")


# fixed values: label names of two foreign schemes
FOREIGN_LABELS = {
    "chat": {"en": "lang1", "hi": "lang2", "es": "lang2", "univ": "other", "acro": "ne", "mixed": "mixed", "undef": "unk"},
    "query": {"E": "lang1", "H": "lang2", "S": "lang2", "NE": "ne", "O": "other", "MIX": "mixed"},
}


def label_map(spark) -> DataFrame:  # noqa: ANN001
    rows = [(s, a, b) for s, m in FOREIGN_LABELS.items() for a, b in m.items()]
    return spark.createDataFrame(rows, "source string, src_label string, label string")


def map_labels(tokens: DataFrame, mapping: DataFrame) -> DataFrame:
    """``tokens`` (source, src_label) with ``label``; what the map lacks becomes ``unk``. The map is a small fixed table."""
    m = mapping.select(F.col("source").alias("s"), F.col("src_label").alias("l"), "label")
    return tokens.join(F.broadcast(m), (F.col("source") == F.col("s")) & (F.col("src_label") == F.col("l")), "left").drop("s", "l").withColumn("label", F.coalesce("label", F.lit("unk")))


def latest_corrections(corrections: DataFrame, as_of: str | None = None) -> DataFrame:
    """The newest version of each token's correction, optionally up to a time."""
    live = corrections.filter(F.col("ts") <= F.lit(as_of).cast("timestamp")) if as_of else corrections
    return live.groupBy("corpus", "post_id", "pos").agg(F.max_by("label", "version").alias("fixed"))


def apply_corrections(tokens: DataFrame, corrections: DataFrame, column: str = "label", as_of: str | None = None) -> DataFrame:
    fixed = latest_corrections(corrections, as_of)
    return tokens.join(fixed, ["corpus", "post_id", "pos"], "left").withColumn(column, F.coalesce("fixed", column)).drop("fixed")


def semi_automatic(tokens: DataFrame, lexicon: DataFrame, corrections: DataFrame) -> DataFrame:
    """Rules, then lexicons, then corrections; what is left is ``unk``."""
    both = lexicon_labels(rule_labels(tokens), lexicon)
    first = both.withColumn("label", F.coalesce("rule_label", "lex_label", F.lit("unk"))).drop("rule_label", "lex_label")
    return apply_corrections(first, corrections)


def agreement(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """n, observed, expected, kappa of two label columns, from their contingency table."""
    table = pairs.filter(F.col(a).isNotNull() & F.col(b).isNotNull()).groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.count("*").alias("n"))
    left = table.groupBy(F.col("a").alias("x")).agg(F.sum("n").alias("na"))
    right = table.groupBy(F.col("b").alias("x")).agg(F.sum("n").alias("nb"))
    chance = left.join(right, "x").agg(F.coalesce(F.sum(F.col("na").cast("double") * F.col("nb")), F.lit(0.0)).alias("e"))
    seen = table.agg(F.sum("n").alias("n"), F.sum(F.when(F.col("a") == F.col("b"), F.col("n")).otherwise(0)).alias("same"))
    out = seen.crossJoin(chance)  # one row beside one row
    observed, expected = F.col("same") / F.col("n"), F.col("e") / (F.col("n").cast("double") * F.col("n"))
    return out.select("n", observed.alias("observed"), expected.alias("expected"), F.when(expected < 1, (observed - expected) / (1 - expected)).alias("kappa"))


def switched_posts(tokens: DataFrame, column: str = "pred") -> DataFrame:
    """corpus, post_id of posts with two predicted languages or more."""
    lang = F.when(F.col(column).isin(*LANGUAGES), F.col(column))
    return tokens.groupBy("corpus", "post_id").agg(F.countDistinct(lang).alias("k")).filter("k >= 2").select("corpus", "post_id")


def select_switched(tokens: DataFrame, column: str = "pred") -> DataFrame:
    return tokens.join(switched_posts(tokens, column), ["corpus", "post_id"], "left_semi")


def grow(corpus: DataFrame, predicted: DataFrame, corrections: DataFrame) -> DataFrame:
    """``corpus`` and the predicted switched posts after correction."""
    chosen = apply_corrections(select_switched(predicted).withColumn("label", F.col("pred")), corrections)
    return corpus.select("corpus", "post_id", "pos", "tok", "gold").unionByName(chosen.select("corpus", "post_id", "pos", "tok", F.col("label").alias("gold")))


def ranked(df: DataFrame, by: list[str], order: list[F.Column], k: int) -> DataFrame:
    """The first ``k`` rows of each group."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).filter(F.col("rank") <= k)
