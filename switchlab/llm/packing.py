"""Packing (operator 10): bounded-space online packing into windows of ids.

Each partition keeps a fixed number of open windows. A document's ids are cut
into whole windows and a rest; the rest goes best-fit into the open window that
it fills most tightly. When none fits, the fullest window is topped up with the
first ids of the rest and emitted full, and the rest of the rest is placed
again, so emitted windows hold no padding. At the end, all partitions' open
windows are merged: their pieces are laid end to end by offsets (one total a
partition reaches the driver) and cut every ``size`` ids; the last tail is cut
into powers of two, which need no padding.

Pieces of open windows carry their ids to the merge: ``open_windows * size`` ids
a partition at most. Nothing else moves: the texts are read, encoded and packed
in one Arrow pass.

Defined cases: null texts are empty (the end id alone); rows with null ids are
packed under the null id; repeated rows are separate documents; an empty table
gives no row.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, stage
from .tokens import encoder


@dataclass(frozen=True)
class PackingPlan:
    size: int = 4096
    open_windows: int = 16
    end: int = 2


class Packer:
    """Online best-fit packing with a bounded number of open windows."""

    def __init__(self, plan: PackingPlan):
        self.plan = plan
        self.free: list[tuple[int, int]] = []  # (free places, window), sorted
        self.held: dict[int, list[tuple]] = {}
        self.windows = 0
        self.out: list[tuple] = []  # doc, start, ids, doc_tokens, window, offset

    def _emit(self, window: int) -> None:
        at = 0
        for doc, start, ids, total in self.held.pop(window):
            self.out.append((doc, start, ids, total, window, at))
            at += len(ids)

    def add(self, doc: int | None, ids: np.ndarray) -> None:
        size, total, start = self.plan.size, len(ids), 0
        while total - start >= size:
            self.out.append((doc, start, ids[start : start + size], total, self.windows, 0))
            self.windows += 1
            start += size
        while start < total:
            need = total - start
            at = bisect_left(self.free, (need, -1))
            if at == len(self.free):  # fits nowhere
                if len(self.free) < self.plan.open_windows:
                    window, room = self.windows, size
                    self.windows += 1
                    self.held[window] = []
                else:
                    room, window = self.free.pop(0)  # the fullest
            else:
                room, window = self.free.pop(at)
            take = min(need, room)
            self.held[window].append((doc, start, ids[start : start + take], total))
            start += take
            if take == room:
                self._emit(window)
            else:
                insort(self.free, (room - take, window))

    def done(self) -> list[tuple]:
        got, self.out = self.out, []
        return got

    def leftovers(self) -> list[tuple]:
        return [piece for _, w in self.free for piece in self.held[w]]


PIECE = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("part", pa.int32()), ("at", pa.int64()), ("ids", pa.binary())])
PIECE_DDL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, part int, at long, ids binary"


def checksum(ids: np.ndarray) -> int:
    return zlib.crc32(np.ascontiguousarray(ids, "<u4"))


def _pack(path: str, plan: PackingPlan) -> object:
    tail = np.array([plan.end], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, packer, enc = TaskContext.get().partitionId(), Packer(plan), encoder(path)

        def rows(pieces: list[tuple]) -> pa.RecordBatch:
            cols = [[d for d, *_ in pieces], [p[1] for p in pieces], [len(p[2]) for p in pieces], [checksum(p[2]) for p in pieces], [p[3] for p in pieces], [(part << 40) + p[4] for p in pieces], [p[5] for p in pieces], [part] * len(pieces), [None] * len(pieces), [None] * len(pieces)]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, PIECE.types, strict=True)], schema=PIECE)

        for b in batches:
            for k in range(0, b.num_rows, 256):
                piece = b.slice(k, 256)
                for doc, ids in zip(piece.column("doc_id").to_pylist(), enc.encode(piece.column("text").to_pylist()), strict=True):
                    packer.add(doc, np.frombuffer(ids + tail, "<u4"))
                if got := packer.done():
                    yield rows(got)
        left, at, out = packer.leftovers(), 0, []
        for doc, start, ids, total in left:
            out.append((doc, start, len(ids), None, total, None, None, part, at, ids.astype("<u4").tobytes()))
            at += len(ids)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), PIECE.types, strict=True)], schema=PIECE)

    return run


def tail_cuts(total: int, size: int) -> np.ndarray:
    """Ends of the sequences that hold ``total`` ids: whole windows, then the powers of two of the tail."""
    whole = np.arange(1, total // size + 1, dtype=np.int64) * size
    rest = total % size
    powers = [1 << i for i in range(rest.bit_length() - 1, -1, -1) if rest >> i & 1]
    return np.concatenate([whole, total - rest + np.cumsum(np.array(powers, np.int64))]).astype(np.int64)


def _merge(base: dict[int, int], total: int, first: int, plan: PackingPlan) -> object:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ends = tail_cuts(total % plan.size, plan.size) + total // plan.size * plan.size
        for b in batches:
            out = []
            for doc, start, n, tokens, part, at, raw in zip(*(b.column(c).to_pylist() for c in ("doc_id", "start", "length", "doc_tokens", "part", "at", "ids")), strict=True):
                ids, place, done = np.frombuffer(raw, "<u4"), base[part] + at, 0
                while done < n:
                    here = place + done
                    window = here // plan.size
                    if here < total // plan.size * plan.size:
                        begin, stop = window * plan.size, (window + 1) * plan.size
                    else:
                        k = int(np.searchsorted(ends, here, "right"))
                        begin, stop = int(ends[k - 1]) if k else total // plan.size * plan.size, int(ends[k])
                        window = total // plan.size + k
                    take = min(n - done, stop - here)
                    out.append((doc, start + done, take, checksum(ids[done : done + take]), tokens, first + window, here - begin, part, None, None))
                    done += take
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), PIECE.types, strict=True)], schema=PIECE)

    return run


def pack(docs: DataFrame, tokenizer: str, plan: PackingPlan = PackingPlan()) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    pieces = stage(src.mapInArrow(lean(_pack(tokenizer, plan)), PIECE_DDL), "pieces")
    left = pieces.filter(F.col("ids").isNotNull())
    sizes = {r["part"]: r["n"] for r in left.groupBy("part").agg(F.sum("length").alias("n")).collect()}  # one number a partition
    order = sorted(sizes)
    base, total = {}, 0
    for p in order:
        base[p] = total
        total += sizes[p]
    merged = left.mapInArrow(_merge(base, total, 1 << 62, plan), PIECE_DDL)
    names = PIECE.names[:7]
    return pieces.filter(F.col("ids").isNull()).select(*names).unionByName(merged.select(*names))
