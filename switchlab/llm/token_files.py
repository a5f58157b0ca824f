"""Token-id files (operator 7): Arrow stream files of fixed-size-list batches.

Documents go out in ascending doc_id order. The id stream of a file is cut into
sequences of equal length; a file holds record batches with a fixed-size-list
column ``ids`` (16 or 32 bits) and the number of real ids, so a reader maps the
file and finds a sequence without a copy: a list column's values are one buffer.
A mask is 1 up to that number and 0 after it, a view of one shared edge. A small file beside it tells where each record batch
begins, so that a reader of any store loads the batches that it needs, one at a
time. An index table (a row per document with file, place in the file and global
start) is written by Spark.

Plan: one range exchange by doc_id (with the row as a second key, so that
repeated ids can't land in one task), one pass that encodes a partition and
streams its file, a driver step over one total per partition, one pass that
reads the files back. A task writes under a name of its own and renames the
finished file to its partition's name, so a lost executor's task run again
leaves the same file.

Defined cases: null texts are empty (the end id alone); null ids come first;
repeated rows follow each other; an empty table gives no file and no row.
"""

from __future__ import annotations

import os
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import data_parts, lean, new_path, stage
from .tokens import encoder

WIDTH = 2048
BATCH = 256  # sequences in a record batch


def file_schema(width: int, wide: bool) -> pa.Schema:
    """16 bits an id where the vocabulary allows it, else 32; of the mask, its number of real ids."""
    return pa.schema([("ids", pa.list_(pa.uint32() if wide else pa.uint16(), width)), ("length", pa.int32())], metadata={"width": str(width)})


def _open(path: str, mode: str):  # noqa: ANN202
    """A file of the shared folder by Arrow's own file systems; the local one is mapped when read."""
    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(path)
    if mode == "wb":
        system.create_dir(os.path.dirname(inner), recursive=True)
        return system.open_output_stream(inner)
    return pa.memory_map(inner) if isinstance(system, fs.LocalFileSystem) else system.open_input_file(inner)


class SequenceWriter:
    """Ids in, equal-length sequences out; holds one record batch at most."""

    def __init__(self, sink, width: int = WIDTH, wide: bool = True):  # noqa: ANN001
        self.width, self.schema, self.held, self.size = width, file_schema(width, wide), [], 0
        self.kind = np.uint32 if wide else np.uint16
        self.sink, self.begins, self.rows = sink, [], 0
        self.out = pa.ipc.new_stream(sink, self.schema)

    def add(self, ids: bytes) -> None:
        self.held.append(ids)
        self.size += len(ids) // 4
        if self.size >= self.width * BATCH:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        ids = np.frombuffer(b"".join(self.held), "<u4")
        n = -(-len(ids) // self.width) if last else len(ids) // self.width
        full = np.zeros(n * self.width, self.kind)
        own = min(len(ids), len(full))
        full[:own] = ids[:own]
        length = np.clip(own - self.width * np.arange(n), 0, self.width).astype(np.int32)
        for k in range(0, n, BATCH):
            s = slice(k * self.width, min(n, k + BATCH) * self.width)
            arrays = [pa.FixedSizeListArray.from_arrays(pa.array(full[s]), self.width), pa.array(length[k : k + BATCH])]
            self.begins.append((self.sink.tell(), self.rows))
            self.rows += len(arrays[0])
            self.out.write_batch(pa.RecordBatch.from_arrays(arrays, schema=self.schema))
        rest = ids[own:].tobytes()
        self.held, self.size = [rest] if rest else [], len(rest) // 4

    def close(self) -> bytes:
        """Ends the file; returns where each record batch begins, its first sequence, and the number of sequences."""
        self._flush(True)
        self.out.close()
        return np.array([*self.begins, (self.sink.tell(), self.rows)], "<i8").tobytes()


class SequenceFile:
    """Random access to the sequences of a file; no copy of its ids or masks where it is mapped.

    With ``begins`` (what the writer's ``close`` told) a batch is read when it is
    asked for, and one is held at a time; without, the file must be mapped.
    """

    def __init__(self, source, begins: bytes | None = None):  # noqa: ANN001
        self.source, self.at, self.batch = source, -1, None
        with pa.ipc.open_stream(source) as reader:
            self.schema = reader.schema
            self.batches = list(reader) if begins is None else None
        self.width = int(self.schema.metadata[b"width"])
        self.edge = np.repeat(np.array([1, 0], np.uint8), self.width)  # every mask is a view of it
        if begins is None:
            self.starts = np.cumsum([0] + [b.num_rows for b in self.batches])
        else:
            self.offsets, self.starts = np.frombuffer(begins, "<i8").reshape(-1, 2).T

    def __len__(self) -> int:
        return int(self.starts[-1])

    def _batch(self, b: int) -> pa.RecordBatch:
        if self.batches is not None:
            return self.batches[b]
        if b != self.at:
            self.source.seek(int(self.offsets[b]))
            message = pa.ipc.read_message(self.source)
            if message.type == "schema":  # it stands before the first batch
                message = pa.ipc.read_message(self.source)
            self.at, self.batch = b, pa.ipc.read_record_batch(message, self.schema)
        return self.batch

    def sequence(self, k: int, column: str = "ids") -> np.ndarray:
        b = int(np.searchsorted(self.starts, k, "right")) - 1
        at = k - int(self.starts[b])
        if column == "mask":
            n = self._batch(b).column("length")[at].as_py()
            return self.edge[self.width - n : 2 * self.width - n]
        return self._batch(b).column(column).values.slice(at * self.width, self.width).to_numpy(zero_copy_only=True)

    def ids(self, start: int, n: int) -> np.ndarray:
        """Ids at a place of the file, across sequences."""
        first, last = start // self.width, (start + n - 1) // self.width
        if first == last:
            return self.sequence(first)[start - first * self.width :][:n]
        return np.concatenate([self.sequence(k) for k in range(first, last + 1)])[start - first * self.width :][:n]


_STEP = pa.schema([("part", pa.int32()), ("at", pa.int64()), ("doc_id", pa.int64()), ("n", pa.int64()), ("ids", pa.binary())])


def _encode(path: str, end: int) -> object:
    tail = np.array([end], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, at, enc = TaskContext.get().partitionId(), 0, encoder(path)
        for b in batches:
            for k in range(0, b.num_rows, 256):
                piece = b.slice(k, 256)
                ids = [x + tail for x in enc.encode(piece.column("text").to_pylist())]
                n = np.array([len(x) // 4 for x in ids], np.int64)
                start = at + np.cumsum(n) - n
                at += int(n.sum())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), part, np.int32)), pa.array(start), piece.column("doc_id"), pa.array(n), pa.array(ids, pa.binary())], schema=_STEP)

    return run


def _files(folder: str, width: int, wide: bool) -> object:
    """One task a partition: its rows, in order of place, become its file; the finished file is renamed into place."""
    kinds = pa.schema([("part", pa.int32()), ("at", pa.int64()), ("doc_id", pa.int64()), ("n", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        part = writer = sink = name = None

        def close() -> None:
            if writer:
                begins = writer.close()
                sink.close()
                beside = _open(f"{name}.begins", "wb")
                beside.write(begins)
                beside.close()
                for end in (".begins", ""):
                    system, inner = fs.FileSystem.from_uri(name + end)
                    system.move(inner, fs.FileSystem.from_uri(f"{folder}/{part:08d}.arrows{end}")[1])

        for b in batches:
            for p, ids in zip(b.column("part").to_pylist(), b.column("ids").to_pylist(), strict=True):
                if p != part:
                    close()
                    part, name = p, f"{folder}/.{p}-{uuid.uuid4().hex}"
                    sink = _open(name, "wb")
                    writer = SequenceWriter(sink, width, wide)
                writer.add(ids)
            yield pa.RecordBatch.from_arrays([b.column(c) for c in ("part", "at", "doc_id", "n")], schema=kinds)
        close()

    return run


def write_files(docs: DataFrame, tokenizer: str, folder: str | None = None, end: int = 1, width: int = WIDTH, rows_per_part: int = 500_000) -> tuple[DataFrame, str]:
    """Write ``docs`` as stream files; returns the index (part, at, doc_id, n, start) and the folder.

    A file takes one record batch of memory in its task.
    """
    spark = docs.sparkSession
    folder = folder or new_path(spark, "token-files")
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.monotonically_increasing_id().alias("row"))
    n = data_parts(spark, docs.count(), rows_per_part)
    ordered = src.repartitionByRange(n, F.col("doc_id").asc_nulls_first(), "row").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "row").select("doc_id", "text")
    index = ordered.mapInArrow(lean(_encode_to_file(tokenizer, end, folder, width)), "part int, at long, doc_id long, n long")
    index = stage(index, "token-index")
    totals = index.groupBy("part").agg(F.sum("n").alias("total"))
    base = {r["part"]: r["total"] for r in totals.collect()}  # one number a partition
    starts = dict(zip(sorted(base), np.concatenate([[0], np.cumsum([base[p] for p in sorted(base)])[:-1]]).astype(np.int64).tolist(), strict=True)) if base else {}
    table = spark.createDataFrame([(p, s) for p, s in starts.items()], "p int, base long")
    out = index.join(F.broadcast(table), index.part == table.p).select("part", "at", "doc_id", "n", (F.col("at") + F.col("base")).alias("start"))
    return out, folder


def _encode_to_file(path: str, end: int, folder: str, width: int) -> object:
    encode, files = _encode(path, end), _files(folder, width, encoder(path).wide)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return files(encode(batches))

    return run


def read_back(index: DataFrame, folder: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each index row, the checksum from the files' own ids."""
    kinds = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, file = None, None
        for b in batches:
            sums = []
            for p, at, n in zip(*(b.column(c).to_pylist() for c in ("part", "at", "n")), strict=True):
                if p != part:
                    name = f"{folder}/{p:08d}.arrows"
                    part, file = p, SequenceFile(_open(name, "rb"), _open(f"{name}.begins", "rb").read())
                sums.append(zlib.crc32(np.ascontiguousarray(file.ids(at, n), "<u4")))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("start"), b.column("n"), pa.array(sums, pa.int64())], schema=kinds)

    return index.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")

