"""Quality rules (operator 9): document statistics and cross-document line frequency.

A normalised line (A-Z lower-cased, white space runs as one space) that occurs in
more than ``max(min_docs, share * documents of the host)`` documents of one host
is boilerplate there. Such lines are removed. A document is depleted, and goes,
when fewer than ``min_words`` words or less than ``min_left`` of its words are
left without them. ``judge`` gives statistics of the input text and the verdict,
``keep_good`` the documents that stay, without the removed lines.

Plan: a first Arrow pass gives the line hashes of each document; documents are
counted per (host, line) by partial sums, so a host with a third of all rows is
summed where it is read. A second Arrow pass over the same table judges and cuts
each text in place: no text is copied or exchanged, and nothing is joined. The
lines above the limits reach it as a broadcast behind a count of
``broadcast_rows``; beyond that each row gets its host's list by a left join that
is split where a host is skewed (a host has few such lines: each is in a set
share of its documents).

Defined cases: a null text counts as empty (it fails the base rule); null hosts
form one host; repeated rows are judged row by row; an empty table gives no row;
other columns are ignored, or kept as they are, whatever their names.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import drop, fresh, lean, named, slices, stage

SYMBOLS = "#*$%&|<>"
BLANKS = " \t\n\v\f\r"


@dataclass(frozen=True)
class LineLimits:
    min_docs: int = 25
    share: float = 0.05
    min_words: int = 10
    min_left: float = 0.25
    broadcast_rows: int = 500_000


def repeated_words(words: list[bytes], width: int = 5) -> int:
    """Words inside windows of ``width`` words that occur twice or more in ``words``."""
    n = len(words) - width + 1
    if n < 2:
        return 0
    h = np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64)
    mixed = np.zeros(n, np.uint64)
    for i in range(width):
        mixed = mixed * np.uint64(0x9E3779B97F4A7C15) + h[i : i + n]
    if len(np.unique(mixed)) == n:  # all hashes differ, so all windows do
        return 0
    windows = list(zip(*(words[i : i + n] for i in range(width)), strict=True))
    seen = Counter(windows)
    covered = np.zeros(n + width, np.int32)
    at = np.fromiter((i for i, w in enumerate(windows) if seen[w] > 1), np.int64)
    np.add.at(covered, at, 1)
    np.add.at(covered, at + width, -1)
    return int((np.cumsum(covered)[: len(words)] > 0).sum())


def line_key(line: str) -> tuple[int, int]:
    """Signed 64-bit hash of the normalised line, and its words."""
    words = line.encode("utf-8", "replace").lower().split()
    return xxhash.xxh64_intdigest(b" ".join(words)) - (1 << 63), len(words)


def base_statistics(text: str | None) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of a whole text."""
    text = text or ""
    words = text.encode("utf-8", "replace").split()
    word_chars = len(text) - sum(map(text.count, BLANKS))
    lines = [x for x in text.split("\n") if x.strip(BLANKS)]
    return len(words), word_chars, sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines)), repeated_words(words)


STATS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"

_NUMBERS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
_VERDICT = pa.schema([("row", pa.int64()), ("doc_id", pa.int64()), *((c, pa.int64()) for c in _NUMBERS), ("words_left", pa.int64()), ("base_failed", pa.bool_()), ("kept", pa.bool_())])
VERDICT = f"row long, doc_id long, {STATS}, words_left long, base_failed boolean, kept boolean"


def line_counts(text: str | None) -> dict[int, int]:
    """Words of the lines of a text by line hash; repeats of a line add up."""
    own: dict[int, int] = {}
    for line in (text or "").split("\n"):
        k, n = line_key(line)
        if n:
            own[k] = own.get(k, 0) + n
    return own


def _lines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = pa.schema([("host", pa.int64()), ("lines", pa.list_(pa.int64()))])
    for batch in slices(batches):
        keys = [list(line_counts(text)) for text in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("host"), pa.array(keys, kinds.field("lines").type)], schema=kinds)


def host_of() -> F.Column:
    """A document's host as a 64-bit hash; null is a host of its own."""
    return F.xxhash64(F.col("source").isNull(), F.col("source").cast("string"))


def frequent_lines(docs: DataFrame, limits: LineLimits) -> DataFrame:
    """(host, line): the hashes of the lines above the limits, staged."""
    seen = docs.select(host_of().alias("host"), "text").mapInArrow(lean(_lines), "host long, lines array<long>")
    counts = seen.select("host", F.explode("lines").alias("line")).groupBy("host", "line").agg(F.count("*").alias("n")).filter(F.col("n") > limits.min_docs)
    hosts = docs.groupBy(host_of().alias("host")).agg(F.count("*").alias("host_docs"))
    return stage(counts.join(hosts, "host").filter(F.col("n") > F.col("host_docs") * limits.share).select("host", "line"), "often")


def verdict(text: str | None, often: frozenset[int] | set[int], limits: LineLimits) -> tuple[tuple[int, int, int, int, int], int, bool, bool]:
    """Statistics, words left without the lines ``often``, whether the base rule fails, whether the document stays."""
    stats = base_statistics(text)
    left = stats[0] - (sum(n for k, n in line_counts(text).items() if k in often) if often else 0)
    failed = stats[0] < 10 or 100 * stats[4] > 20 * stats[0]
    return stats, left, failed, not failed and left >= limits.min_words and left >= stats[0] * limits.min_left


def without_lines(text: str, often: frozenset[int] | set[int]) -> str:
    return "\n".join(x for x in text.split("\n") if line_key(x)[0] not in often)


def _over_texts(docs: DataFrame, limits: LineLimits, source: DataFrame, kinds: str | StructType, work: Callable[[pa.RecordBatch, list[set[int]]], pa.RecordBatch]) -> DataFrame:
    """``work(batch, lines to remove by row)`` over ``source`` (``docs`` with its ``text`` and the hash of its host in the last column)."""
    spark, often = docs.sparkSession, frequent_lines(docs, limits)
    host = source.columns[-1]
    none: set[int] = set()
    if often.limit(limits.broadcast_rows + 1).count() <= limits.broadcast_rows:
        got = often.toArrow()
        drop(often)
        by_host: dict[int, set[int]] = {}
        for h, line in zip(got.column("host").to_pylist(), got.column("line").to_pylist(), strict=True):
            by_host.setdefault(h, set()).add(line)
        shared = spark.sparkContext.broadcast(by_host)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in slices(batches):
                yield work(b, [shared.value.get(h, none) for h in b.column(b.num_columns - 1).to_pylist()])

        return source.mapInArrow(lean(run), kinds)
    h, lines = fresh(source.columns, "host_hash", "host_lines")
    lists = often.groupBy(F.col("host").alias(h)).agg(F.collect_list("line").alias(lines))  # a host has fewer than (lines a document) / share
    joined = source.join(lists, F.col(f"`{host}`") == F.col(h), "left").drop(h)

    def run_joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = [set(x or ()) for x in b.column(b.num_columns - 1).to_pylist()]
            yield work(b.select(range(b.num_columns - 1)), sets)

    return joined.mapInArrow(lean(run_joined), kinds)


def judge(docs: DataFrame, limits: LineLimits = LineLimits()) -> DataFrame:
    """One row per row of ``docs``: row (a number), doc_id, the statistics, words_left, base_failed, kept."""

    def work(b: pa.RecordBatch, often: list[set[int]]) -> pa.RecordBatch:
        got = [verdict(t, o, limits) for t, o in zip(b.column("text").to_pylist(), often, strict=True)]
        stats = [pa.array([g[0][i] for g in got], pa.int64()) for i in range(len(_NUMBERS))]
        rest = [pa.array([g[i] for g in got], kind) for i, kind in ((1, pa.int64()), (2, pa.bool_()), (3, pa.bool_()))]
        return pa.RecordBatch.from_arrays([b.column("row"), b.column("doc_id"), *stats, *rest], schema=_VERDICT)

    source = docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text", host_of().alias("host"))
    return _over_texts(docs, limits, source, VERDICT, work)


def keep_good(docs: DataFrame, limits: LineLimits = LineLimits()) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with all their columns: texts without the lines above the limits, n_chars of those set anew."""

    def work(b: pa.RecordBatch, often: list[set[int]]) -> pa.RecordBatch:
        texts = b.column("text").to_pylist()
        stays = pa.array([verdict(t, o, limits)[3] for t, o in zip(texts, often, strict=True)], pa.bool_())
        cut = [without_lines(t, o) if o and t else t for t, o in zip(texts, often, strict=True)]
        out = b.select(range(b.num_columns - 1))
        out = out.set_column(b.schema.get_field_index("text"), b.schema.field("text"), pa.array(cut, b.schema.field("text").type))
        at = b.schema.get_field_index("n_chars")
        if at >= 0:
            sizes = [n if c == t else len(c) for n, c, t in zip(b.column(at).to_pylist(), cut, texts, strict=True)]
            out = out.set_column(at, b.schema.field(at), pa.array(sizes, pa.int64()).cast(b.schema.field(at).type))
        return out.filter(stays)

    (host,) = fresh(docs.columns, "host")
    return _over_texts(docs, limits, docs.select(*named(docs.columns), host_of().alias(host)), docs.schema, work)
