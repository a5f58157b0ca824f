"""A training corpus from ``documents`` in five stages.

``run(spark, sf_dir)`` applies STAGES in order; each result is written as Parquet
in the shared folder and read again as the next stage's input. All but the last
return the columns of ``documents``. A stage may be called on any frame, lazy or
not: what its result still has to read (keys of dropped rows, packed passages)
stays in the shared folder until the driver ends, all else it removes itself.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from switchlab.llm import factor_machine, packing, quality_rules, simhash, suffix_dedup
from switchlab.llm.common import drop, stage, table
from switchlab.llm.queries import vocabulary

#: Passages this long in bytes count as repeated; shorter shared phrases stay.
REPEAT = suffix_dedup.SubstringPlan(length=100, gram=48)


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the quality rules, without the lines that are frequent on their host."""
    return quality_rules.keep_good(docs)


def classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the factorisation machine scores as good, learnt from the labels of these documents."""
    return factor_machine.keep_good(docs, table(spark, sf_dir, "labels"))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return simhash.near_copies(docs)


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages that a document of smaller id has; documents with nothing left go, n_chars follows."""
    return suffix_dedup.without_repeats(docs, REPEAT)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in sequences of ids."""
    return packing.pack(docs, vocabulary("word_bpe_49k.json"))


STAGES = [("quality rules", rules), ("quality classifier", classifier), ("near copies", near_copies), ("repeated passages", repeats), ("packing", pack)]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, one in STAGES[:-1]:
        before, docs = docs, stage(one(spark, docs, sf_dir), name.replace(" ", "-"))
        drop(before)  # its successor is written
    return STAGES[-1][1](spark, docs, sf_dir)
