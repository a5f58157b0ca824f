"""URL rules by a sort-merge range join (operator 1).

A host becomes its labels in reverse, each followed by a dot, so a rule's host
and all its subdomains are one interval of keys. Pages are range-partitioned and
sorted by (key, path, row); a sweep over both sorted sides keeps a stack of the
active, nested host rules, each with its path rules, and drops those whose
interval has ended. The longest rule (host and path characters; then the longer
host) that fits wins. The row in the sort key lets a host, or one url, with a
third of all rows spread over partitions.

Rules are shipped to the tasks in slices of at most ``slice_rules`` (a checked
bound); a larger set takes one sweep a slice over the staged pages and a maximum
per page. Only rows of (page_id, url) move, never the html.

Defined cases: a null url or one without ``://`` has an empty host and path; no
fitting rule gives a null rule and the ``default`` verdict; repeated rows are
judged row by row; an empty table or an empty rule set works.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import data_parts, stage


@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str  # allow or block

    @property
    def text(self) -> str:
        return self.host + self.path

    @property
    def key(self) -> str:
        return "".join(x + "." for x in reversed(self.host.split(".")))


def parse_rule(verdict: str, text: str) -> Rule:
    """``net/es/`` is host ``net`` and path ``/es/``."""
    host, slash, path = text.partition("/")
    return Rule(host.lower(), slash + path, verdict)


def canonical(url: F.Column) -> tuple[F.Column, F.Column, F.Column]:
    """Host, path and reversed-host key of a url, in built-in functions."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    text = F.coalesce(url, F.lit(""))
    host = F.translate(F.regexp_extract(text, "://([^/?#]*)", 1), upper, upper.lower())
    path = F.regexp_extract(text, "://[^/?#]*([^?#]*)", 1)
    return host, path, F.concat(F.array_join(F.reverse(F.split(host, "\\.", -1)), "."), F.lit("."))


class Sweep:
    """Walks rules in key order beside pages in key order."""

    def __init__(self, rules: list[Rule]):
        by_key: dict[str, dict[str, Rule]] = {}
        for r in rules:
            by_key.setdefault(r.key, {})[r.path] = r
        self.levels = [(k, ps, sorted({len(p) for p in ps}, reverse=True)) for k, ps in sorted(by_key.items())]
        self.next, self.stack, self.last, self.best = 0, [], None, None

    def find(self, key: str, path: str) -> Rule | None:
        if (key, path) == self.last:
            return self.best
        while self.next < len(self.levels) and self.levels[self.next][0] <= key:
            level = self.levels[self.next]
            self.next += 1
            while self.stack and not level[0].startswith(self.stack[-1][0]):
                self.stack.pop()
            self.stack.append(level)
        while self.stack and not key.startswith(self.stack[-1][0]):
            self.stack.pop()
        best: Rule | None = None
        for _, paths, lengths in self.stack:  # outermost host first, so an equal length goes to the longer host
            for n in lengths:
                r = paths.get(path[:n]) if n <= len(path) else None
                if r:
                    if best is None or len(r.text) >= len(best.text):
                        best = r
                    break
        self.last, self.best = (key, path), best
        return best


_OUT = pa.schema([("row", pa.int64()), ("page_id", pa.int64()), ("host", pa.string()), ("path", pa.string()), ("rule", pa.string()), ("verdict", pa.string())])


def _sweep(rules: list[Rule]) -> object:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sweep = Sweep(rules)
        for b in batches:
            got = [sweep.find(k, p) for k, p in zip(b.column("key").to_pylist(), b.column("path").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("row", "page_id", "host", "path")), pa.array([r and r.text for r in got], pa.string()), pa.array([r and r.verdict for r in got], pa.string())], schema=_OUT)

    return run


def judge(pages: DataFrame, rules: list[Rule], default: str = "allow", slice_rules: int = 500_000, rows_per_part: int = 2_000_000) -> DataFrame:
    """page_id, host, path, rule, verdict of every row of ``pages`` (page_id, url)."""
    host, path, key = canonical(F.col("url"))
    src = pages.select(F.monotonically_increasing_id().alias("row"), F.col("page_id").cast("long").alias("page_id"), host.alias("host"), path.alias("path"), key.alias("key"))
    n = data_parts(pages.sparkSession, pages.count(), rows_per_part)
    ordered = src.repartitionByRange(n, "key", "path", "row").sortWithinPartitions("key", "path", "row")
    ddl = "row long, page_id long, host string, path string, rule string, verdict string"
    ranked = sorted(rules, key=lambda r: r.key)
    slices = [ranked[k : k + slice_rules] for k in range(0, len(ranked), slice_rules)] or [[]]
    if len(slices) > 1:
        ordered = stage(ordered, "urls")
    swept = [ordered.mapInArrow(_sweep(s), ddl) for s in slices]
    out = swept[0]
    if len(swept) > 1:
        size = F.struct(F.coalesce(F.length("rule"), F.lit(-1)), F.coalesce(F.length(F.regexp_extract("rule", "^([^/]*)", 1)), F.lit(-1)))
        out = reduce(DataFrame.unionByName, swept).groupBy("row").agg(*[F.max_by(c, size).alias(c) for c in ("page_id", "host", "path", "rule", "verdict")])
    return out.select("page_id", "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))
