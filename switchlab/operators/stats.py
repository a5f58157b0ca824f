"""Corpus statistics: labels, sizes, post classes, vocabulary and n-gram overlap, switching behaviour.

Vocabularies are aggregated before n-grams are made, and every region of an
overlap comes from one label mask per form, so a distinct form is counted once.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from switchlab.functions.labels import LANGUAGE_WORDS, LANGUAGES
from switchlab.functions.text import char_ngrams, word_form

POST = ("corpus", "post_id")


def share(n: Column, *by: str) -> Column:
    """Share of a total, by a window over an already small aggregate."""
    return n / F.sum(n).over(Window.partitionBy(*by))


def label_distribution(tokens: DataFrame) -> DataFrame:
    n = tokens.groupBy("corpus", F.col("gold").alias("label")).agg(F.count("*").alias("n"))
    return n.withColumn("pct", 100 * share(F.col("n"), "corpus"))


def corpus_size(tokens: DataFrame, exact: bool = True) -> DataFrame:
    """corpus, posts, tokens, unique_tokens, token_ratio (percent); sketches where not ``exact``."""
    distinct = F.countDistinct if exact else F.approx_count_distinct
    out = tokens.groupBy("corpus").agg(distinct("post_id").alias("posts"), F.count("*").alias("tokens"), distinct("tok").alias("unique_tokens"))
    return out.withColumn("token_ratio", 100 * F.col("unique_tokens") / F.col("tokens"))


def post_classes(tokens: DataFrame) -> DataFrame:
    """switched, <language>_only or other for each post."""
    has = [F.max(F.when(F.col("gold") == x, 1).otherwise(0)).alias(x) for x in LANGUAGE_WORDS]
    per = tokens.groupBy(*POST).agg(*has)
    number = sum((F.col(x) for x in LANGUAGE_WORDS[1:]), F.col(LANGUAGE_WORDS[0]))
    kind = F.when(number >= 2, "switched")
    for x in LANGUAGES:
        kind = kind.when(F.col(x) == 1, f"{x}_only")
    return per.select(*POST, kind.otherwise("other").alias("post_class"))


def post_distribution(tokens: DataFrame) -> DataFrame:
    n = post_classes(tokens).groupBy("corpus", "post_class").agg(F.count("*").alias("posts"))
    return n.withColumn("pct", 100 * share(F.col("posts"), "corpus"))


def vocabulary(tokens: DataFrame, labels: Sequence[str]) -> DataFrame:
    """corpus, label, form, n: lower-cased forms with a letter."""
    form = word_form(F.col("tok"))
    return tokens.filter(F.col("gold").isin(*labels) & form.rlike("[\\p{L}]")).groupBy("corpus", F.col("gold").alias("label"), form.alias("form")).agg(F.count("*").alias("n"))


def label_masks(vocab: DataFrame, labels: Sequence[str]) -> DataFrame:
    """corpus, form, mask: bit i is set where the form has label i."""
    bit = F.lit(0)
    for i, x in enumerate(labels):
        bit = F.when(F.col("label") == x, 1 << i).otherwise(bit)
    return vocab.groupBy("corpus", "form").agg(F.bit_or(bit).alias("mask"))


OVERLAP_LABELS = ("lang1", "lang2", "ne")


def venn_regions(tokens: DataFrame, labels: Sequence[str] = OVERLAP_LABELS) -> DataFrame:
    return label_masks(vocabulary(tokens, labels), labels).groupBy("corpus", F.col("mask").cast("int").alias("mask")).agg(F.count("*").alias("forms"))


def vocab_overlap(tokens: DataFrame, labels: Sequence[str] = OVERLAP_LABELS) -> DataFrame:
    """Sizes and shared forms of each pair of labels, as shares of the left, the right, the union and the smaller."""
    regions = venn_regions(tokens, labels)
    has = lambda i: F.col("mask").bitwiseAND(1 << i) > 0
    total = lambda cond: F.sum(F.when(cond, F.col("forms")).otherwise(0))
    cols, rows = [], []
    for i in range(len(labels)):
        cols.append(total(has(i)).alias(f"s{i}"))
    for i in range(len(labels)):
        for j in range(i + 1, len(labels)):
            cols.append(total(has(i) & has(j)).alias(f"b{i}{j}"))
            rows.append(F.struct(F.lit(labels[i]).alias("label_a"), F.lit(labels[j]).alias("label_b"), F.col(f"s{i}").alias("size_a"), F.col(f"s{j}").alias("size_b"), F.col(f"b{i}{j}").alias("shared")))
    out = regions.groupBy("corpus").agg(*cols).select("corpus", F.inline(F.array(*rows)))
    a, b, s = F.col("size_a"), F.col("size_b"), F.col("shared")
    part = lambda x: F.when(x > 0, s / x)
    return out.select("*", part(a).alias("overlap_left"), part(b).alias("overlap_right"), part(a + b - s).alias("overlap_union"), part(F.least(a, b)).alias("overlap_min"))


def overlap_words(tokens: DataFrame, a: str = "lang1", b: str = "lang2", top: int = 20) -> DataFrame:
    """The ``top`` forms of each corpus that both labels have, with counts."""
    v = vocabulary(tokens, (a, b))
    both = v.groupBy("corpus", "form").agg(F.sum(F.when(F.col("label") == a, F.col("n")).otherwise(0)).alias("n_a"), F.sum(F.when(F.col("label") == b, F.col("n")).otherwise(0)).alias("n_b")).filter((F.col("n_a") > 0) & (F.col("n_b") > 0))
    w = Window.partitionBy("corpus").orderBy(F.desc(F.col("n_a") + F.col("n_b")), "form")
    return both.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= top)


NGRAMS = (2, 3, 4, 5, 6)


def gram_table(vocab: DataFrame, ns: Sequence[int] = NGRAMS) -> DataFrame:
    """corpus, label, n, gram, types, occurrences: from forms, so repeated tokens don't multiply the work."""
    sized = vocab.select("corpus", "label", F.col("n").alias("freq"), "form", F.explode(F.array(*[F.lit(n) for n in ns])).alias("n"))
    each = sized.select("corpus", "label", "freq", "n", F.explode(char_ngrams(F.col("form"), F.col("n"))).alias("gram"))
    return each.groupBy("corpus", "label", "n", "gram").agg(F.count("*").alias("types"), F.sum("freq").alias("occurrences"))


def _two(grams: DataFrame, value: str) -> DataFrame:
    of = lambda x: F.sum(F.when(F.col("label") == x, F.col(value)).otherwise(0))
    return grams.groupBy("corpus", "n", "gram").agg(of("lang1").alias("c1"), of("lang2").alias("c2"))


def ngram_overlap(tokens: DataFrame, ns: Sequence[int] = NGRAMS, denom: str = "union") -> DataFrame:
    """corpus, n, grams_1, grams_2, shared, overlap of the two languages' n-gram types."""
    two = _two(gram_table(vocabulary(tokens, ("lang1", "lang2")), ns), "types")
    count = lambda cond: F.sum(F.when(cond, 1).otherwise(0))
    out = two.groupBy("corpus", "n").agg(count(F.col("c1") > 0).alias("grams_1"), count(F.col("c2") > 0).alias("grams_2"), count((F.col("c1") > 0) & (F.col("c2") > 0)).alias("shared"))
    a, b, s = F.col("grams_1"), F.col("grams_2"), F.col("shared")
    by = {"union": a + b - s, "left": a, "right": b, "min": F.least(a, b)}[denom]
    return out.withColumn("overlap", F.when(by > 0, s / by))


def ngram_ambiguity(tokens: DataFrame, ns: Sequence[int] = NGRAMS, weight: str = "token") -> DataFrame:
    """corpus, n, gram, c1, c2, p_lang1 of n-grams that both languages have."""
    two = _two(gram_table(vocabulary(tokens, ("lang1", "lang2")), ns), {"token": "occurrences", "type": "types"}[weight])
    return two.filter((F.col("c1") > 0) & (F.col("c2") > 0)).withColumn("p_lang1", F.col("c1") / (F.col("c1") + F.col("c2")))


def ambiguous_band(tokens: DataFrame, lo: float = 0.4, hi: float = 0.6, ns: Sequence[int] = NGRAMS, weight: str = "token") -> DataFrame:
    """corpus, n, shared, in_band, fraction; n = 0 has the mean of the fractions over n."""
    amb = ngram_ambiguity(tokens, ns, weight)
    per = amb.groupBy("corpus", "n").agg(F.count("*").alias("shared"), F.sum(F.when(F.col("p_lang1").between(lo, hi), 1).otherwise(0)).alias("in_band")).withColumn("fraction", F.col("in_band") / F.col("shared"))
    mean = per.groupBy("corpus").agg(F.lit(0).alias("n"), F.sum("shared").alias("shared"), F.sum("in_band").alias("in_band"), F.avg("fraction").alias("fraction"))
    return per.unionByName(mean)


def language_steps(tokens: DataFrame, langs: Sequence[str] = LANGUAGES) -> DataFrame:
    """Language words with the language and place of the one before in the post."""
    w = Window.partitionBy(*POST).orderBy("pos")
    return tokens.filter(F.col("gold").isin(*langs)).select(*POST, "pos", "tok", "gold", F.lag("gold").over(w).alias("before"), F.lag("pos").over(w).alias("before_pos"))


def switch_kinds(tokens: DataFrame) -> DataFrame:
    """Switches directly between language words, and across other tokens."""
    sw = language_steps(tokens).filter(F.col("before").isNotNull() & (F.col("before") != F.col("gold")))
    direct = F.col("pos") - F.col("before_pos") == 1
    out = sw.groupBy("corpus").agg(F.sum(F.when(direct, 1).otherwise(0)).alias("direct"), F.sum(F.when(~direct, 1).otherwise(0)).alias("across"))
    return out.withColumn("direct_share", F.col("direct") / (F.col("direct") + F.col("across")))


def dominant_language(tokens: DataFrame) -> DataFrame:
    """corpus, post_id, language, words, share: the most frequent language of each post, ties by name."""
    n = tokens.filter(F.col("gold").isin(*LANGUAGES)).groupBy(*POST, "gold").agg(F.count("*").alias("n"))
    top = n.groupBy(*POST).agg(F.min(F.struct(-F.col("n"), F.col("gold"))).alias("x"), F.sum("n").alias("words"))
    return top.select(*POST, F.col("x.gold").alias("language"), (-F.col("x.col1")).alias("words"), ((-F.col("x.col1")) / F.col("words")).alias("share"))


def insertion_runs(tokens: DataFrame) -> DataFrame:
    """Maximal runs of words outside the matrix language: corpus, post_id, run, words (a list), language of the matrix.

    The matrix language is the most frequent one, a tie goes to that of the first language word.
    """
    words = tokens.filter(F.col("gold").isin(*LANGUAGES))
    per = words.groupBy(*POST, "gold").agg(F.count("*").alias("n"), F.min("pos").alias("at"))
    matrix = per.groupBy(*POST).agg(F.min(F.struct(-F.col("n"), F.col("at"), F.col("gold"))).alias("x")).select(*POST, F.col("x.gold").alias("matrix"))
    w = Window.partitionBy(*POST).orderBy("pos")
    inside = words.join(matrix, list(POST)).withColumn("own", (F.col("gold") == F.col("matrix")).cast("int")).withColumn("run", F.sum("own").over(w))
    out = inside.filter("own = 0").groupBy(*POST, "run", "matrix")
    return out.agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", F.lower("tok").alias("t")))), lambda x: x["t"]).alias("words"))


def insertions(tokens: DataFrame) -> DataFrame:
    """corpus, post_id, insertions of posts with at least one."""
    return insertion_runs(tokens).groupBy(*POST).agg(F.count("*").alias("insertions"))


def insertion_histogram(tokens: DataFrame) -> DataFrame:
    return insertions(tokens).groupBy("corpus", "insertions").agg(F.count("*").alias("posts"))


def top_inserted(tokens: DataFrame, k: int = 10) -> DataFrame:
    each = insertion_runs(tokens).select("corpus", F.explode("words").alias("word")).groupBy("corpus", "word").agg(F.count("*").alias("n"))
    w = Window.partitionBy("corpus").orderBy(F.desc("n"), "word")
    return each.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def entity_overlap(tokens: DataFrame, label: str = "ne", by: str = "type") -> DataFrame:
    """Share of the test part's entity forms (or tokens) that the training part has."""
    own = tokens.filter(F.col("gold") == label).select("corpus", "split", F.lower("tok").alias("form"))
    seen = own.filter("split = 'train'").select("corpus", "form").distinct().withColumn("seen", F.lit(1))
    test = own.filter("split = 'test'").select("corpus", "form")
    test = test.distinct() if by == "type" else test
    out = test.join(seen, ["corpus", "form"], "left").groupBy("corpus").agg(F.count("*").alias("test_forms"), F.count("seen").alias("seen_forms"))
    return out.withColumn("share", F.col("seen_forms") / F.col("test_forms"))


def skeleton(form: Column) -> Column:
    """Consonants with repeats as one: spellings that differ in vowels share it."""
    return F.regexp_replace(F.regexp_replace(form, "[aeiouyáéíóúàèêâîôûäöüh]", ""), "(.)\\1+", "$1")


def spelling_variants(tokens: DataFrame, label: str = "lang2", max_dist: int = 2, min_len: int = 4) -> DataFrame:
    """Pairs of forms of one language with the same consonants, at most ``max_dist`` edits apart."""
    v = vocabulary(tokens, (label,)).filter(F.length("form") >= min_len).select("corpus", "form", "n", skeleton(F.col("form")).alias("key")).filter(F.length("key") >= 3)
    b = v.select(F.col("corpus").alias("c2"), F.col("form").alias("form_b"), F.col("n").alias("n_b"), F.col("key").alias("k2"))
    near = v.join(b, (F.col("corpus") == F.col("c2")) & (F.col("key") == F.col("k2")) & (F.col("form") < F.col("form_b")))
    return near.withColumn("dist", F.levenshtein("form", "form_b")).filter(F.col("dist") <= max_dist).select("corpus", F.col("form").alias("form_a"), "form_b", F.col("n").alias("n_a"), "n_b", "dist")


def homographs(tokens: DataFrame, top: int = 50) -> DataFrame:
    return overlap_words(tokens, "lang1", "lang2", top)


def switch_levels(tokens: DataFrame) -> DataFrame:
    """Posts that switch inside a word, inside a sentence, or between sentences only: corpus, level, posts, share."""
    w = Window.partitionBy(*POST).orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    cut = tokens.withColumn("sentence", F.coalesce(F.sum(F.when(F.col("tok").isin(".", "!", "?"), 1).otherwise(0)).over(w), F.lit(0)))
    lang = F.when(F.col("gold").isin(*LANGUAGES), F.col("gold"))
    sent = cut.groupBy(*POST, "sentence").agg(F.countDistinct(lang).alias("k"), F.min(lang).alias("lo"), F.max(lang).alias("hi"), F.max((F.col("gold") == "mixed").cast("int")).alias("mixed"))
    post = sent.groupBy(*POST).agg(F.max("k").alias("k"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.max("mixed").alias("mixed"))
    level = F.when(F.col("mixed") == 1, "word").when(F.col("k") >= 2, "sentence").when(F.col("lo") != F.col("hi"), "post").otherwise("none")
    n = post.groupBy("corpus", level.alias("level")).agg(F.count("*").alias("posts"))
    return n.withColumn("share", share(F.col("posts"), "corpus"))


def independent_share(tokens: DataFrame) -> DataFrame:
    """corpus, tokens, independent, share of tokens that belong to no language."""
    out = tokens.groupBy("corpus").agg(F.count("*").alias("tokens"), F.sum(F.when(F.col("gold").isin(*LANGUAGE_WORDS), 0).otherwise(1)).alias("independent"))
    return out.withColumn("share", F.col("independent") / F.col("tokens"))
