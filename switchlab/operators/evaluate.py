"""Token-level scores of predictions: everything is derived from a small confusion table."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .stats import insertions, post_classes


def confusion(pred: DataFrame, by: Sequence[str] = ("corpus",), split: str | None = "test") -> DataFrame:
    rows = pred.filter(F.col("split") == split) if split else pred
    return rows.groupBy(*by, "gold", "pred").agg(F.count("*").alias("n"))


def confusion_pivot(pred: DataFrame, labels: Sequence[str]) -> DataFrame:
    return confusion(pred).groupBy("corpus", "gold").pivot("pred", list(labels)).agg(F.sum("n")).na.fill(0)


def per_label(pred: DataFrame, by: Sequence[str] = ("corpus",), split: str | None = "test") -> DataFrame:
    """by, label, precision, recall, f1, support; 0 where undefined; a label that is only predicted has support 0."""
    c = confusion(pred, by, split)
    hit = F.when(F.col("gold") == F.col("pred"), F.col("n")).otherwise(0)
    gold = c.groupBy(*by, F.col("gold").alias("label")).agg(F.sum("n").alias("support"), F.sum(hit).alias("tp"))
    made = c.groupBy(*by, F.col("pred").alias("label")).agg(F.sum("n").alias("predicted"))
    j = gold.join(made, [*by, "label"], "full").na.fill(0, ["support", "tp", "predicted"])
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    tp, s, p = F.col("tp"), F.col("support"), F.col("predicted")
    return j.select(*by, "label", ratio(tp, p).alias("precision"), ratio(tp, s).alias("recall"), ratio(2 * tp, s + p).alias("f1"), "support")


def weighted_f1(pred: DataFrame, by: Sequence[str] = ("corpus",), split: str | None = "test") -> DataFrame:
    scores = per_label(pred, by, split)
    return scores.groupBy(*by).agg((F.sum(F.col("f1") * F.col("support")) / F.sum("support")).alias("f1_weighted"))


def summary(pred: DataFrame, by: Sequence[str] = ("corpus",), split: str | None = "test") -> DataFrame:
    """by, tokens, accuracy, macro_f1 (labels with support), f1_weighted."""
    scores = per_label(pred, by, split)
    own = F.when(F.col("support") > 0, F.col("f1"))
    return scores.groupBy(*by).agg(F.sum("support").alias("tokens"), (F.sum(F.col("recall") * F.col("support")) / F.sum("support")).alias("accuracy"), F.avg(own).alias("macro_f1"), (F.sum(F.col("f1") * F.col("support")) / F.sum("support")).alias("f1_weighted"))


def gains(scores: DataFrame, baseline: str) -> DataFrame:
    """corpus, system, f1_weighted, gain in points over the baseline system."""
    base = F.max(F.when(F.col("system") == baseline, F.col("f1_weighted"))).over(Window.partitionBy("corpus"))
    return scores.withColumn("gain", 100 * (F.col("f1_weighted") - base))


def majority_labels(pred: DataFrame, labels: Sequence[str] = ("lang1", "lang2", "ne")) -> DataFrame:
    """corpus and the F1 of each of ``labels``."""
    own = per_label(pred).filter(F.col("label").isin(*labels))
    return own.groupBy("corpus").agg(*[F.max(F.when(F.col("label") == x, F.col("f1"))).alias(x) for x in labels])


def by_seen(pred: DataFrame, tokens: DataFrame) -> DataFrame:
    """Per-label scores apart for forms that the training part has or lacks."""
    train = tokens.filter("split = 'train'").select("corpus", F.lower("tok").alias("form")).distinct().withColumn("known", F.lit(True))
    form = tokens.select("corpus", "post_id", "pos", F.lower("tok").alias("form"))
    j = pred.join(form, ["corpus", "post_id", "pos"]).join(train, ["corpus", "form"], "left").withColumn("seen", F.coalesce("known", F.lit(False)))
    return per_label(j, ("corpus", "seen"))


def by_insertions(pred: DataFrame, tokens: DataFrame) -> DataFrame:
    """Weighted F1 by number of insertions in the post (3 stands for 3 and more)."""
    n = insertions(tokens)
    j = pred.join(n, ["corpus", "post_id"], "left").withColumn("insertions", F.least(F.coalesce("insertions", F.lit(0)), F.lit(3)).cast("long"))
    return weighted_f1(j, ("corpus", "insertions"))


def by_post_class(pred: DataFrame, tokens: DataFrame) -> DataFrame:
    return weighted_f1(pred.join(post_classes(tokens), ["corpus", "post_id"]), ("corpus", "post_class"))


def top_confusions(pred: DataFrame, k: int = 5) -> DataFrame:
    wrong = confusion(pred).filter(F.col("gold") != F.col("pred"))
    w = Window.partitionBy("corpus").orderBy(F.desc("n"), "gold", "pred")
    return wrong.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
