"""Operators a user of the methods needs around them: joins, windows, sets, nested data, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from switchlab.functions.labels import LANGUAGES
from switchlab.sources.posts import nest, unnest

from . import metrics, stats

POST = ["corpus", "post_id"]


def filter_language_words(tokens: DataFrame) -> DataFrame:
    return tokens.filter(F.col("gold").isin(*LANGUAGES))


def seen_in_training(tokens: DataFrame, seen: bool) -> DataFrame:
    """Test tokens whose form the training part has (semi-join) or lacks (anti-join)."""
    train = tokens.filter("split = 'train'").select("corpus", F.lower("tok").alias("form")).distinct()
    test = tokens.filter("split = 'test'").withColumn("form", F.lower("tok"))
    return test.join(train, ["corpus", "form"], "left_semi" if seen else "left_anti").select("corpus", "post_id", "pos", "tok")


# fixed values: length classes of posts, first and last token count
LENGTHS = (("short", 1, 7), ("medium", 8, 15), ("long", 16, 1_000_000))


def length_classes(tokens: DataFrame) -> DataFrame:
    """A range join of post lengths to classes; the class table has three rows."""
    spark = tokens.sparkSession
    n = tokens.groupBy(*POST).agg(F.count("*").alias("n"))
    c = spark.createDataFrame(list(LENGTHS), "class string, lo long, hi long")
    return n.join(F.broadcast(c), F.col("n").between(F.col("lo"), F.col("hi"))).groupBy("corpus", "class").agg(F.count("*").alias("posts"), F.sum("n").alias("tokens"))


def label_pairs(tokens: DataFrame) -> DataFrame:
    """All ordered pairs of labels with how often they are neighbours, zero included (labels are a closed set)."""
    labels = tokens.select(F.col("gold").alias("a")).distinct()
    grid = labels.join(F.broadcast(labels.withColumnRenamed("a", "b")), F.lit(True))
    w = Window.partitionBy(*POST).orderBy("pos")
    n = tokens.select(F.lag("gold").over(w).alias("a"), F.col("gold").alias("b")).filter("a is not null").groupBy("a", "b").agg(F.count("*").alias("n"))
    return grid.join(n, ["a", "b"], "left").na.fill(0, ["n"])


def label_cube(tokens: DataFrame) -> DataFrame:
    return tokens.cube("corpus", "split", "gold").agg(F.count("*").alias("n"))


def label_grouping_sets(tokens: DataFrame) -> DataFrame:
    return tokens.groupingSets([["corpus", "gold"], ["split"], []], "corpus", "split", "gold").agg(F.count("*").alias("n"))


def length_percentiles(tokens: DataFrame) -> DataFrame:
    n = tokens.groupBy(*POST).agg(F.count("*").alias("n"))
    return n.groupBy("corpus").agg(*[F.percentile("n", F.lit(p)).alias(f"p{int(100 * p)}") for p in (0.25, 0.5, 0.9)])


def approx_vocab(tokens: DataFrame, rsd: float = 0.02) -> DataFrame:
    return tokens.groupBy("corpus", F.col("gold").alias("label")).agg(F.approx_count_distinct("tok", rsd).alias("forms"))


def running_switches(tokens: DataFrame) -> DataFrame:
    """Language words with the number of switches so far in the post."""
    w = Window.partitionBy(*POST).orderBy("pos")
    step = stats.language_steps(tokens).withColumn("sw", F.coalesce((F.col("gold") != F.col("before")).cast("int"), F.lit(0)))
    return step.select(*POST, "pos", F.sum("sw").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("switches"))


def rank_words(tokens: DataFrame, k: int = 15) -> DataFrame:
    """Most frequent forms of each language by dense rank."""
    v = stats.vocabulary(tokens, LANGUAGES)
    w = Window.partitionBy("corpus", "label").orderBy(F.desc("n"))
    return v.withColumn("rank", F.dense_rank().over(w)).filter(F.col("rank") <= k)


def topk_words(tokens: DataFrame, k: int = 25) -> DataFrame:
    return tokens.groupBy(F.lower("tok").alias("word")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "word").limit(k)


def top_cmi_posts(tokens: DataFrame, k: int = 10) -> DataFrame:
    per = metrics.cmi(tokens)
    w = Window.partitionBy("corpus").orderBy(F.desc(F.round("cmi", 6)), F.desc("n"), "post_id")
    return per.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def vocab_sets(tokens: DataFrame, op: str) -> DataFrame:
    """Forms of the two languages: intersect, except or union."""
    v = stats.vocabulary(tokens, ("lang1", "lang2"))
    a, b = (v.filter(F.col("label") == x).select("corpus", "form") for x in ("lang1", "lang2"))
    return {"intersect": a.intersect, "except": a.exceptAll, "union": lambda x: a.union(x).distinct()}[op](b)


def nested_roundtrip(tokens: DataFrame) -> DataFrame:
    return unnest(nest(tokens.select("corpus", "post_id", "pos", "tok", "gold")))


def event_props(events: DataFrame) -> DataFrame:
    """Events by a field of their json properties."""
    return events.groupBy(F.get_json_object("props", "$.page").alias("page"), "event_type").agg(F.count("*").alias("n"))


def metrics_by_day(tagged: DataFrame) -> DataFrame:
    """ts, tag rows to one M-Index a day."""
    day = F.date_trunc("day", "ts")
    n = tagged.groupBy(day.alias("day"), "tag").agg(F.count("*").alias("n"))
    x = F.col("n").cast("double")
    out = n.groupBy("day").agg(F.count("*").alias("k"), F.sum("n").alias("words"), F.sum(x * x).alias("sq"))
    s = F.col("sq") / (F.col("words").cast("double") * F.col("words"))
    return out.select("day", "words", F.when(F.col("k") <= 1, 0.0).otherwise((1 - s) / ((F.col("k") - 1) * s)).alias("m_index"))


def udaf_switch_rate(tokens: DataFrame) -> DataFrame:
    """Switches of each post by a grouped Arrow aggregate (the built-in expression is faster; this shows the extension point)."""
    import pyarrow as pa

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("pos")
        tags = [g for g in t.column("gold").to_pylist() if g in LANGUAGES]
        sw = sum(a != b for a, b in zip(tags, tags[1:], strict=False))
        return pa.table({"corpus": [t.column("corpus")[0].as_py()], "post_id": pa.array([t.column("post_id")[0].as_py()], pa.int64()), "switches": pa.array([sw], pa.int64()), "pairs": pa.array([max(0, len(tags) - 1)], pa.int64())})

    return tokens.select("corpus", "post_id", "pos", "gold").groupBy(*POST).applyInArrow(run, "corpus string, post_id long, switches long, pairs long")


def register_udtfs(spark: SparkSession) -> None:
    """SQL table function ``ngrams_of(text, lo, hi)``."""
    from pyspark.sql.functions import udtf

    class NGrams:
        def eval(self, text: str, lo: int, hi: int):  # noqa: ANN202
            for n in range(lo, hi + 1):
                for i in range(len(text or "") - n + 1):
                    yield n, text[i : i + n]

    spark.udtf.register("ngrams_of", udtf(NGrams, returnType=T.StructType([T.StructField("n", T.IntegerType()), T.StructField("gram", T.StringType())])))


def udtf_ngrams(spark: SparkSession, tokens: DataFrame) -> DataFrame:
    register_udtfs(spark)
    forms = tokens.filter("gold = 'lang2'").select("corpus", F.lower("tok").alias("form")).distinct()
    return spark.sql("SELECT f.corpus, g.n, g.gram, count(*) AS forms FROM {forms} f, LATERAL ngrams_of(f.form, 2, 3) g GROUP BY f.corpus, g.n, g.gram", forms=forms)
