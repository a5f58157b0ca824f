"""The closed set of token labels and what counts as a language word."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LABELS = ("lang1", "lang2", "lang3", "ne", "other", "mixed", "ambiguous", "fw", "unk")
LANGUAGES = ("lang1", "lang2", "lang3")
LANGUAGE_WORDS = (*LANGUAGES, "fw")  # what CMI counts
INDEX = {label: i for i, label in enumerate(LABELS)}


def assert_domain(df: DataFrame, column: str = "gold") -> DataFrame:
    """``df`` with a check in the plan that ``column`` holds known labels only."""
    bad = F.raise_error(F.concat(F.lit("unknown label: "), F.coalesce(F.col(column), F.lit("null"))))
    return df.withColumn(column, F.when(F.col(column).isin(*LABELS), F.col(column)).otherwise(bad.cast("string")))
