"""Word lists from documents that feed no post, and small tagging tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from switchlab.functions.text import hash_bucket, token_list, word_form

from .posts import read

HELD_OUT = 3000  # documents of a lower bucket feed lexicons only


def transliterate(form: Column) -> Column:
    """ASCII spelling of umlauts: the one that drops the dots."""
    return F.replace(F.translate(form, "äöüÄÖÜ", "aouAOU"), F.lit("ß"), F.lit("s"))


def lexicon(spark: SparkSession, sf_dir: str, min_count: int = 2) -> DataFrame:
    """name, form, target, n: ``general_en``, ``general_es`` and, in ASCII with the original as target, ``general_de``."""
    docs = read(spark, sf_dir, "documents").filter(F.col("lang").isin("en", "es", "de") & (hash_bucket(F.col("doc_id"), "lex") < HELD_OUT))
    toks = docs.select("lang", F.explode(token_list(F.col("text"))).alias("tok")).filter(F.col("tok").rlike("^[\\p{L}]"))
    n = toks.groupBy("lang", word_form(F.col("tok")).alias("target")).agg(F.count("*").alias("n"))
    form = F.when(F.col("lang") == "de", transliterate(F.col("target"))).otherwise(F.col("target"))
    sums = n.groupBy("lang", form.alias("form")).agg(F.min("target").alias("target"), F.sum("n").alias("n")).filter(F.col("n") >= min_count)
    return sums.select(F.concat(F.lit("general_"), F.col("lang")).alias("name"), "form", "target", "n")


def by_form(lex: DataFrame) -> DataFrame:
    """One row a form with its relative frequency in each list."""
    rel = lex.select("form", "name", (F.col("n") / F.sum("n").over(_all("name"))).alias("f"))
    of = lambda x: F.max(F.when(F.col("name") == x, F.col("f"))).alias(x)
    return rel.groupBy("form").agg(of("general_en"), of("general_es"), of("general_de"))


def _all(*by: str):  # noqa: ANN202
    from pyspark.sql import Window

    return Window.partitionBy(*by)


# fixed values: suffixes, longest first, and their tags; the default is a noun
SUFFIXES = {
    "en": (("tion", "NN"), ("ble", "JJ"), ("ing", "VB"), ("ed", "VB"), ("ly", "RB"), ("er", "NN")),
    "es": (("mente", "RB"), ("ción", "NC"), ("dad", "NC"), ("ado", "V"), ("ido", "V"), ("ar", "V")),
    "de": (("heit", "NN"), ("keit", "NN"), ("lich", "ADJ"), ("ung", "NN"), ("en", "VV")),
}
FUNCTION_WORDS = {"en": ("the", "a", "of", "and", "in", "to", "for", "with", "on", "by"), "es": ("el", "la", "de", "y", "en", "que", "un", "una", "por", "con"), "de": ("der", "die", "das", "und", "in", "zu", "mit", "von", "den", "im")}
UNIVERSAL = {"NN": "NOUN", "NC": "NOUN", "JJ": "ADJ", "ADJ": "ADJ", "VB": "VERB", "V": "VERB", "VV": "VERB", "RB": "ADV", "FW": "FUNC", "PUNCT": "PUNCT"}


def pos_tag(tok: Column, lang: str) -> Column:
    """Tag of a token by a language's suffix rules, the longest suffix first."""
    form = word_form(tok)
    tag = F.when(~tok.rlike("[\\p{L}]"), "PUNCT").when(form.isin(*FUNCTION_WORDS[lang]), "FW")
    for suffix, name in SUFFIXES[lang]:
        tag = tag.when(form.endswith(suffix), name)
    return tag.otherwise({"es": "NC"}.get(lang, "NN"))


def universal(tag: Column) -> Column:
    out = F.when(F.lit(False), "")
    for own, name in UNIVERSAL.items():
        out = out.when(tag == own, name)
    return out
