"""Feature templates of the sequence labeller, as column functions on a token.

Sets are cumulative: 1 word and character n-grams, 2 word form, 3 affixes,
4 lexicons, 5 part-of-speech tags, 6 universal tags on top of 4. Context comes
from array indexing in the nested form: no exchange and no sort.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from switchlab.functions.text import all_char_ngrams
from switchlab.sources.lexicon import pos_tag, universal

SHAPES = ("is_digit", "is_special", "all_caps", "title_case", "at_start", "has_accent", "has_apostrophe")
LISTS = ("general_en", "general_es", "general_de")


@dataclass(frozen=True)
class FeatureSpec:
    level: int = 3  # feature set 1..6
    context: int = 2
    context_templates: str = "words"  # or all
    accent: bool = False
    max_gram: int = 5
    min_count: int = 5
    affix: int = 4
    tagger: tuple[str, str] = ("en", "es")


def word(tok: Column) -> Column:
    return F.concat(F.lit("w="), F.lower(tok))


def char_grams(tok: Column, lo: int = 1, hi: int = 5) -> Column:
    return F.transform(all_char_ngrams(F.lower(tok), lo, hi), lambda g: F.concat(F.lit("g="), g))


def shape(tok: Column, accent: bool = True) -> dict[str, Column]:
    """The seven word-form flags."""
    return {
        "is_digit": tok.rlike("^[0-9]+$"),
        "is_special": tok.rlike("^[^\\p{L}0-9]+$"),
        "all_caps": tok.rlike("\\p{Lu}") & ~tok.rlike("\\p{Ll}"),
        "title_case": tok.rlike("^\\p{Lu}\\p{Ll}+$"),
        "at_start": tok.startswith("@"),
        "has_accent": tok.rlike("[À-ÖØ-öø-ÿ]") if accent else F.lit(False),
        "has_apostrophe": tok.rlike("['’]"),
    }


def affixes(tok: Column, most: int = 4) -> Column:
    """Prefixes and suffixes of 1 to ``most`` characters that are shorter than the token."""
    t = F.lower(tok)
    n = F.least(F.length(t) - 1, F.lit(most))
    own = lambda mark, cut: F.when(n > 0, F.transform(F.sequence(F.lit(1), n), lambda i: F.concat(F.lit(mark), cut(i)))).otherwise(F.array().cast("array<string>"))
    return F.concat(own("p=", lambda i: F.substring(t, F.lit(1), i)), own("s=", lambda i: F.substring(t, F.length(t) - i + 1, i)))


def lexicon_hits(freq: dict[str, Column]) -> Column:
    return F.filter(F.array(*[F.when(c > 0, F.lit("x=" + name)) for name, c in freq.items()]), lambda x: x.isNotNull())


def pos_features(tok: Column, tagger: tuple[str, str], coarse: bool = False) -> Column:
    tags = [(lang, pos_tag(tok, lang)) for lang in tagger]
    return F.array(*[F.concat(F.lit(("u" if coarse else "t") + lang + "="), universal(t) if coarse else t) for lang, t in tags])


def own_features(tok: Column, spec: FeatureSpec, freq: dict[str, Column] | None = None) -> Column:
    """All features of a token by itself at the level of ``spec``."""
    out = [F.array(word(tok)), char_grams(tok, 1, spec.max_gram)]
    if spec.level >= 2:
        out.append(F.filter(F.array(*[F.when(c, F.lit("f=" + k)) for k, c in shape(tok, spec.accent).items()]), lambda x: x.isNotNull()))
    if spec.level >= 3:
        out.append(affixes(tok, spec.affix))
    if spec.level >= 4 and freq:
        out.append(lexicon_hits(freq))
    if spec.level == 5:
        out.append(pos_features(tok, spec.tagger))
    if spec.level == 6:
        out.append(pos_features(tok, spec.tagger, True))
    return F.array_distinct(F.concat(*out))


def context(seq: Column, i: Column, c: int, field: str = "tok") -> Column:
    """Words at distance up to ``c`` of place ``i`` (from 0) of a nested post, with edge markers."""
    out = []
    for d in [*range(-c, 0), *range(1, c + 1)]:
        at = i + d
        value = F.when((at >= 0) & (at < F.size(seq)), F.lower(F.get(seq, at)[field])).otherwise(F.lit("<s>" if d < 0 else "</s>"))
        out.append(F.concat(F.lit(f"c{d:+d}="), value))
    return F.array(*out) if out else F.array().cast("array<string>")


def _marked(mark: str):  # noqa: ANN202
    return lambda x: F.concat(F.lit(mark), x)


def extract(posts: DataFrame, spec: FeatureSpec, freq_fields: tuple[str, ...] = ()) -> DataFrame:
    """Nested posts (``seq`` of structs with tok, gold and optional frequencies) with ``feats``, an array per token. Narrow."""
    seq = F.col("seq")
    first = posts.withColumn("own", F.transform(seq, lambda t: own_features(t["tok"], spec, {f: t[f] for f in freq_fields})))

    def full(t: Column, i: Column) -> Column:
        near = context(seq, i, spec.context)
        if spec.context_templates == "all":
            others = [F.when((i + d >= 0) & (i + d < F.size(seq)), F.transform(F.get(F.col("own"), i + d), _marked(f"c{d:+d}:"))).otherwise(F.array().cast("array<string>")) for d in [*range(-spec.context, 0), *range(1, spec.context + 1)]]
            near = F.concat(near, *others) if others else near
        return F.array_distinct(F.concat(t, near))

    return first.withColumn("feats", F.transform("own", full)).drop("own")


def gram_dictionary(tokens: DataFrame, lo: int = 1, hi: int = 5, min_count: int = 5) -> DataFrame:
    """gram, n of training n-grams at ``min_count`` or more; forms are counted first."""
    forms = tokens.filter("split = 'train'").groupBy(F.lower("tok").alias("form")).agg(F.count("*").alias("m"))
    each = forms.select("m", F.explode(all_char_ngrams(F.col("form"), lo, hi)).alias("gram"))
    return each.groupBy("gram").agg(F.sum("m").alias("n")).filter(F.col("n") >= min_count)


def dictionary(featured: DataFrame, min_count: int) -> DataFrame:
    """feature, id, n over ``feats``: n-grams from ``min_count`` on, all else. Ids are dense, from
    sorted range partitions and their offsets, never a window over all rows."""
    each = featured.select(F.explode(F.flatten("feats")).alias("feature")).groupBy("feature").agg(F.count("*").alias("n"))
    kept = each.filter((F.col("n") >= min_count) | ~F.col("feature").rlike("^(?:c[+-][0-9]:)?g="))
    ranged = kept.repartitionByRange("feature").withColumn("part", F.spark_partition_id()).cache()
    sizes = {r["part"]: r["count"] for r in ranged.groupBy("part").count().collect()}
    base, total = [], 0
    for p in sorted(sizes):
        base.append((p, total))
        total += sizes[p]
    offsets = featured.sparkSession.createDataFrame(base, "part int, base long")
    w = Window.partitionBy("part").orderBy("feature")
    return ranged.join(F.broadcast(offsets), "part").select("feature", (F.row_number().over(w) - 1 + F.col("base")).cast("int").alias("id"), "n")
