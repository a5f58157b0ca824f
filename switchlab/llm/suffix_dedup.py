"""Removal of repeated substrings across documents (operator 3).

A byte goes when a string of ``length`` bytes that covers it also starts in a
document of smaller id. The strings are found in merged shard Burrows-Wheeler
transforms: each shard is sorted by itself, then the shards' transforms are
merged by refining their interleave. A pass over the interleave deals its symbols
stably into buckets; after h passes rows are ordered by their first h symbols,
and a boundary that first appears in pass h tells a common prefix of h - 1. After
``length`` passes, the rows between boundaries share ``length`` symbols: the
repeated intervals. No suffix of the union is sorted again.

What goes to a shard: a string belongs to the partition of its minimizer (the
smallest hashed gram in it), so equal strings meet in one partition whatever
document they are in. Neighbouring strings with one minimizer travel as one
segment. Three passes over packed documents, each a keyed exchange of packed
arrays:

1. five-byte hashes of a batch's minimizers; back comes one bit each: in two
   documents or not.
2. segments of those that are; each distinct one (by its bytes) once a batch with
   its smallest id. A partition merges the shards of its distinct segments, which
   gives each string its smallest id; a segment that is alone with its minimizer
   has no other to be merged with.
3. covered bytes are removed.

Scale: a passage that a third of all documents share is one entry a batch, not
one a document; a minimizer in more than ``hot_runs`` runs is dealt by the
hashes of its single strings, so no context-rich gram fills a partition;
partitions follow the input's bytes; the driver sees the total
size. Memory is a batch or a partition's segments.

Defined cases: null texts are empty; null ids count as larger than all others and
equal to each other; rows with equal ids don't match each other; texts shorter
than ``length`` stay whole; repeated rows give a row each; an empty table gives
no row.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, lean, named, parts, slices, stage

NONE_ID = (1 << 63) - 1
MIXED = -(1 << 63)  # in place of an owner: the strings of the segment have different ones


@dataclass(frozen=True)
class SubstringPlan:
    length: int = 50
    gram: int = 24
    batch_bytes: int = 2 << 20
    shard_symbols: int = 1 << 16
    merge_symbols: int = 1 << 18
    part_bytes: int = 32 << 20
    hot_runs: int = 1 << 14  # a minimizer with more runs than this is dealt by its strings


# ---------------------------------------------------------------- packed documents

_PACKED = pa.schema([("batch", pa.int64()), ("ids", pa.binary()), ("rest", pa.binary()), ("sizes", pa.binary()), ("body", pa.binary()), ("bytes", pa.int64())])
_PACKED_DDL = "batch long, ids binary, rest binary, sizes binary, body binary, bytes long"


def _pack(most: int, carry: bool) -> object:
    """Documents in packs of about ``most`` bytes. Columns are an id, a text and, with ``carry``, those that come back beside what is kept."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seq, zip_ = TaskContext.get().partitionId(), 0, zstandard.ZstdCompressor(level=3)
        ids: list[int] = []
        texts: list[bytes] = []
        rest: list[pa.RecordBatch] = []
        size = 0

        def row() -> pa.RecordBatch:
            body = zip_.compress(b"".join(texts))
            beside = zip_.compress(_to_ipc(rest)) if carry else None
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip([(part << 32) + seq, np.array(ids, "<i8").tobytes(), beside, np.array([len(t) for t in texts], "<i8").tobytes(), body, size], _PACKED.types, strict=True)], schema=_PACKED)

        for b in slices(batches):
            first, others = 0, b.select(range(2, b.num_columns)) if carry else None
            for i, (doc, text) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)):
                raw = (text or "").encode("utf-8", "replace")
                if texts and size + len(raw) > most:
                    if carry and i > first:
                        rest.append(others.slice(first, i - first))
                    yield row()
                    first, seq, ids, texts, rest, size = i, seq + 1, [], [], [], 0
                ids.append(NONE_ID if doc is None else doc)
                texts.append(raw)
                size += len(raw)
            if carry and b.num_rows > first:
                rest.append(others.slice(first))
        if texts:
            yield row()

    return run


def _to_ipc(pieces: list[pa.RecordBatch]) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, pieces[0].schema) as w:
        for piece in pieces:
            w.write_batch(piece)
    return sink.getvalue().to_pybytes()


# ---------------------------------------------------------------- minimizers

_K = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]
CHUNK = 1 << 15  # places handled at once: the working arrays stay in cache


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(30))
    h *= _K[4]
    h ^= h >> np.uint64(27)
    h *= _K[5]
    h ^= h >> np.uint64(31)
    return h


def gram_hashes(buf: np.ndarray, k: int) -> np.ndarray:
    """A 64-bit hash of the ``k`` bytes (eight or more) from each place of ``buf``."""
    n = len(buf) - k + 1
    word = np.lib.stride_tricks.as_strided(buf, (len(buf) - 7, 8), (1, 1)).copy().view("<u8").ravel()
    h = word[:n] * _K[0]
    for i, at in enumerate([*range(8, k - 7, 8), *([k - 8] if k % 8 else [])]):
        h ^= h >> np.uint64(32)
        h += word[at : at + n] * _K[1 + i % 3]
        h *= _K[0]
    return _mix(h)


def minimizers(h: np.ndarray, width: int) -> np.ndarray:
    """Place of the leftmost smallest hash (33 bits of it) in each ``width`` neighbours."""
    low = (h & np.uint64(0xFFFFFFFF80000000)) | np.arange(len(h), dtype=np.uint64)
    have = 1
    while have < width:
        step = min(have, width - have)
        low = np.minimum(low[: len(low) - step], low[step:])
        have += step
    return (low & np.uint64(0x7FFFFFFF)).astype(np.int64)


@dataclass
class Anchors:
    """Runs of strings with one minimizer: document, first string, number of strings, minimizer hash, digest of the run's bytes."""

    doc: np.ndarray
    start: np.ndarray
    n: np.ndarray
    m: np.ndarray
    s: np.ndarray
    grams: np.ndarray


class Batch:
    def __init__(self, ids: bytes, sizes: bytes, body: bytes, total: int):
        self.ids, self.sizes = np.frombuffer(ids, "<i8"), np.frombuffer(sizes, "<i8")
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.raw = zstandard.ZstdDecompressor().decompress(body, max_output_size=max(1, total)) if total else b""
        self.buf = np.frombuffer(self.raw, np.uint8)

    def anchors(self, plan: SubstringPlan) -> Anchors:
        size, k, total = plan.length, plan.gram, len(self.buf)
        empty = np.zeros(0, np.int64)
        if total < size:
            return Anchors(empty, empty, empty, empty.astype(np.uint64), empty.astype(np.uint64), empty.astype(np.uint64))
        grams = total - k + 1
        h = np.empty(grams, np.uint64)
        starts, ends, places = [], [], []
        last = -1  # minimizer of the string before
        limit = np.repeat(self.starts + self.sizes - size, self.sizes)  # last whole string of the document at each byte
        for at in range(0, total - size + 1, CHUNK):
            stop = min(at + CHUNK, total - size + 1)
            own = gram_hashes(self.buf[at : stop + size - 1], k)
            h[at : at + len(own)] = own
            place = minimizers(own, size - k + 1) + at
            whole = np.arange(at, stop) <= limit[at:stop]
            edge = ~whole
            edge[0] |= place[0] != last
            edge[1:] |= place[1:] != place[:-1]
            edge[self.starts[(self.starts >= at) & (self.starts < stop)] - at] = True
            last = int(place[-1])
            edge = np.nonzero(edge)[0]
            ends.append(edge + at)
            edge = edge[whole[edge]]
            starts.append(edge + at)
            places.append(place[edge])
        start, place, edge = np.concatenate(starts), np.concatenate(places), np.append(np.concatenate(ends), total - size + 1)
        n = edge[np.searchsorted(edge, start, "right")] - start
        doc = np.searchsorted(self.starts, start, "right") - 1
        m = h[place]
        return Anchors(doc, start, n, m, digest(h, start, n, plan), h)


def digest(grams: np.ndarray, start: np.ndarray, n: np.ndarray, plan: SubstringPlan) -> np.ndarray:
    """Hash of the bytes of each run, from the hashes of grams that cover them."""
    end, s = start + n - 1 + plan.length - plan.gram, n.astype(np.uint64)
    for at in range(0, 2 * plan.length - plan.gram, plan.gram):
        s = _mix(s * np.uint64(0x9E3779B97F4A7C15) + grams[np.minimum(start + at, end)])
    return s


def bucket_of(m: np.ndarray, n: int) -> np.ndarray:
    return ((m >> np.uint64(40)) % np.uint64(n)).astype(np.int32)


def _unpack_row(b: pa.RecordBatch, i: int) -> Batch:
    return Batch(*(b.column(c)[i].as_py() for c in ("ids", "sizes", "body", "bytes")))


def equal_groups(buf: np.ndarray, start: np.ndarray, size: np.ndarray, order: np.ndarray, new: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``order`` and starts of groups such that the spans of a group have the same bytes, not only the same digest.

    Each span is compared with the first of its group; one that differs becomes a
    group of its own right behind it.
    """
    group = np.cumsum(new) - 1
    first = order[new][group]
    bad = size[order] != size[first]
    at = np.nonzero(~new & ~bad)[0]
    ends = np.cumsum(size[order[at]])
    for lo, hi in _slices(ends, 1 << 20):
        x, y = order[at[lo:hi]], first[at[lo:hi]]
        differ = gather(buf, start[x], size[x]) != gather(buf, start[y], size[y])
        if differ.any():
            bad[at[lo:hi]] = np.logical_or.reduceat(differ, np.cumsum(size[x]) - size[x])
    if not bad.any():
        return order, new
    moved = np.lexsort((bad, group))
    return order[moved], (new | bad)[moved]


def _slices(ends: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Index ranges of about ``most`` by the running sums ``ends``."""
    lo = 0
    while lo < len(ends):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, "right")))
        yield lo, hi
        lo = hi


# ---------------------------------------------------------------- pass 1: which minimizers are in two documents

def _short(m: np.ndarray) -> np.ndarray:
    return m & np.uint64(0xFFFFFFFFFF)


def _five(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]).tobytes()


def _from_five(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(raw, np.uint8).reshape(-1, 5)
    return out.view("<u8").ravel()


def _distinct(a: Anchors, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (bucket, five-byte hash) of a batch, in order: bucket, hash, whether in two documents, how many runs (255 at most); and the place of each run in them."""
    own = (bucket_of(a.m, n).astype(np.uint64) << np.uint64(40)) | _short(a.m)
    u, inv = np.unique(own, return_inverse=True)
    least, most = np.full(len(u), 1 << 62), np.full(len(u), -1)
    np.minimum.at(least, inv, a.doc)
    np.maximum.at(most, inv, a.doc)
    runs = np.minimum(np.bincount(inv, minlength=len(u)), 255).astype(np.uint8)
    return (u >> np.uint64(40)).astype(np.int32), u & np.uint64(0xFFFFFFFFFF), least != most, runs, inv


_HASHES = pa.schema([("bucket", pa.int32()), ("batch", pa.int64()), ("m", pa.binary()), ("two", pa.binary()), ("runs", pa.binary())])


def _hashes(plan: SubstringPlan, n: int) -> object:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                bucket, m, two, runs, _ = _distinct(_unpack_row(b, i).anchors(plan), n)
                cut = np.searchsorted(bucket, np.arange(n + 1))
                full = np.nonzero(np.diff(cut))[0]
                yield pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), pa.array(np.full(len(full), b.column("batch")[i].as_py())), pa.array([_five(m[cut[k] : cut[k + 1]]) for k in full], pa.binary()), pa.array([np.packbits(two[cut[k] : cut[k + 1]]).tobytes() for k in full], pa.binary()), pa.array([runs[cut[k] : cut[k + 1]].tobytes() for k in full], pa.binary())], schema=_HASHES)

    return run


def _rows_of_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[list[dict]]:
    held: list[dict] = []
    for b in batches:
        for row in b.to_pylist():
            if held and held[-1]["bucket"] != row["bucket"]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


_BITS = pa.schema([("batch", pa.int64()), ("bucket", pa.int32()), ("bits", pa.binary()), ("hot", pa.binary())])


def _shared_bits(plan: SubstringPlan) -> object:
    """Per batch and bucket a bit for each hash: in two documents or not; and, if any is, whether in very many runs."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _rows_of_bucket(batches):
            own = [_from_five(r["m"]) for r in rows]
            two = [np.unpackbits(np.frombuffer(r["two"], np.uint8), count=len(m)) for r, m in zip(rows, own, strict=True)]
            u, inv, count = np.unique(np.concatenate(own), return_inverse=True, return_counts=True)
            flagged, hot = count > 1, np.bincount(inv, np.concatenate([np.frombuffer(r["runs"], np.uint8) for r in rows])) > plan.hot_runs
            flagged[inv[np.concatenate(two).astype(bool)]] = True
            ends = np.cumsum([len(m) for m in own])[:-1]
            bits = [np.packbits(x).tobytes() for x in np.split(flagged[inv], ends)]
            much = [np.packbits(x).tobytes() if x.any() else b"" for x in np.split((hot & flagged)[inv], ends)]
            yield pa.RecordBatch.from_arrays([pa.array([r["batch"] for r in rows], pa.int64()), pa.array([r["bucket"] for r in rows], pa.int32()), pa.array(bits, pa.binary()), pa.array(much, pa.binary())], schema=_BITS)

    return run


# ---------------------------------------------------------------- pass 2: smallest document of each string

def _candidates(buf: np.ndarray, a: Anchors, bits: dict[int, tuple[bytes, bytes]], n: int, plan: SubstringPlan) -> tuple[Anchors, np.ndarray, np.ndarray]:
    """Runs whose minimizer is in two documents, hot ones as runs of one string with a key of its own;
    the first run of each distinct (bucket, m, s), in order; the place of each run in them."""
    bucket, m, _, _, inv = _distinct(a, n)
    cut = np.searchsorted(bucket, np.arange(n + 1))
    flag, hot = np.zeros(len(m), bool), np.zeros(len(m), bool)
    for k in np.nonzero(np.diff(cut))[0]:
        own, much = bits[int(k)]
        flag[cut[k] : cut[k + 1]] = np.unpackbits(np.frombuffer(own, np.uint8), count=cut[k + 1] - cut[k])
        if much:
            hot[cut[k] : cut[k + 1]] = np.unpackbits(np.frombuffer(much, np.uint8), count=cut[k + 1] - cut[k])
    run = np.nonzero(flag[inv])[0]
    c = Anchors(a.doc[run], a.start[run], a.n[run], a.m[run], a.s[run], a.grams)
    if (odd := hot[inv[run]]).any():
        each = c.n[odd]
        start = np.arange(each.sum()) - np.repeat(np.cumsum(each) - each, each) + np.repeat(c.start[odd], each)
        one = np.ones(len(start), np.int64)
        key = digest(a.grams, start, one, plan)
        parts_ = [(c.doc[~odd], np.repeat(c.doc[odd], each)), (c.start[~odd], start), (c.n[~odd], one), (c.m[~odd], _mix(key)), (c.s[~odd], key)]
        c = Anchors(*(np.concatenate(x) for x in parts_), a.grams)
    key = np.empty(len(c.m), [("b", "<i4"), ("m", "<u8"), ("s", "<u8")])
    key["b"], key["m"], key["s"] = bucket_of(c.m, n), c.m, c.s
    order = np.lexsort((key["s"], key["m"], key["b"]))
    new = np.ones(len(order), bool)
    new[1:] = key[order][1:] != key[order][:-1]
    order, new = equal_groups(buf, c.start, c.n + plan.length - 1, order, new)
    place = np.empty(len(order), np.int64)
    place[order] = np.cumsum(new) - 1
    return c, order[new], place


def gather(buf: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Bytes of many spans laid end to end."""
    ends = np.cumsum(size)
    return buf[np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - size), size)]


_SEGMENTS = pa.schema([("bucket", pa.int32()), ("batch", pa.int64()), ("n", pa.int64()), ("body", pa.binary())])


def _bits_of(b: pa.RecordBatch, i: int) -> dict[int, tuple[bytes, bytes]]:
    return {x["bucket"]: (x["bits"], x["hot"]) for x in b.column("shared")[i].as_py() or []}


def _segments(plan: SubstringPlan, n: int) -> object:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        zip_ = zstandard.ZstdCompressor(level=1)
        for b in batches:
            for i in range(b.num_rows):
                batch = _unpack_row(b, i)
                a, head, place = _candidates(batch.buf, batch.anchors(plan), _bits_of(b, i), n, plan)
                least = np.full(len(head), NONE_ID)
                np.minimum.at(least, place, batch.ids[a.doc])
                bucket = bucket_of(a.m[head], n)
                cut = np.searchsorted(bucket, np.arange(n + 1))
                full = np.nonzero(np.diff(cut))[0]
                bodies = []
                for k in full:
                    h = head[cut[k] : cut[k + 1]]
                    seg = gather(batch.buf, a.start[h], a.n[h] + plan.length - 1)
                    bodies.append(zip_.compress(b"".join(x.tobytes() for x in (a.m[h], a.s[h], least[cut[k] : cut[k + 1]], a.n[h].astype("<i4"), seg))))
                yield pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), pa.array(np.full(len(full), b.column("batch")[i].as_py())), pa.array(np.diff(cut)[full]), pa.array(bodies, pa.binary())], schema=_SEGMENTS)

    return run


def shard_transform(symbols: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array of one shard by doubling, and its Burrows-Wheeler transform.

    ``symbols`` ends in a zero and has a zero after each string. Order beyond
    twice ``length`` symbols goes by place.
    """
    n = len(symbols)
    wide = np.concatenate([symbols.astype(np.int64), np.zeros(7, np.int64)])
    key = np.zeros(n, np.int64)
    for i in range(7):
        key = (key << 9) | wide[i : i + n]
    have = 7
    while True:
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.concatenate([[0], key[order][1:] != key[order][:-1]]))
        if have >= max(112, 2 * length) or rank[order[-1]] == n - 1:
            break
        after = np.zeros(n, np.int64)
        after[: max(0, n - have)] = rank[have:] + 1
        key = rank * (n + 1) + after
        have *= 2
    return order, symbols[order - 1]


def merge_transforms(shards: list[np.ndarray], depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Interleave of shard transforms refined ``depth`` times.

    Returns, for the merged order: the shard of each row, the row's place in its
    shard, and the common prefix with the row before (``depth`` or more as
    ``depth``; the first row has 0).
    """
    sizes = np.array([len(s) for s in shards])
    kind = np.uint8 if len(shards) <= 256 else np.uint16
    shard = np.repeat(np.arange(len(shards), dtype=kind), sizes)
    lookup = np.zeros(1 + max(int(s.max(initial=0)) for s in shards), bool)
    for s in shards:
        lookup[s] = True
    dense = np.cumsum(lookup) - 1
    every = dense[np.concatenate(shards)].astype(np.uint8 if lookup.sum() <= 256 else np.uint16)
    n = len(every)
    block, common = np.zeros(n, np.int32), np.full(n, depth, np.int32)
    common[0] = 0
    symbol, new = np.empty_like(every), np.zeros(n, bool)

    def rows() -> np.ndarray:
        """Places of the interleave, shard by shard; within a shard its rows are in order."""
        if len(shards) == 1:
            return np.arange(n)
        return np.concatenate([np.flatnonzero(shard == z) for z in range(len(shards))]) if len(shards) <= 16 else np.argsort(shard, kind="stable")

    for h in range(1, depth + 1):
        symbol[rows()] = every
        order = np.argsort(symbol, kind="stable")
        moved, told, shard = symbol[order], block[order], shard[order]
        new[1:] = (moved[1:] != moved[:-1]) | (told[1:] != told[:-1])
        common[new & (common == depth)] = h - 1
        block = np.cumsum(new, dtype=np.int32)
        if block[-1] == n - 1:  # all rows differ, so the order is final
            break
    row = np.empty(n, np.int64)
    row[rows()] = np.arange(n)
    return shard, row - (np.cumsum(sizes) - sizes)[shard], common


def smallest_owner(segments: np.ndarray, size: np.ndarray, owner: np.ndarray, plan: SubstringPlan) -> np.ndarray:
    """For each string of ``plan.length`` bytes in the segments (laid end to end), the smallest owner of an equal string."""
    ends = np.cumsum(size)
    symbols = np.zeros(int(ends[-1]) + len(size), np.uint16)
    at = np.arange(int(ends[-1])) + np.repeat(np.arange(len(size)), size)
    symbols[at] = segments.astype(np.uint16) + 1
    stops = ends + np.arange(len(size))  # places of the zeros
    of = np.repeat(np.arange(len(size)), size + 1)
    cuts, last = [0], 0
    for e in stops + 1:  # whole segments make a shard
        if e - last >= plan.shard_symbols:
            cuts.append(int(e))
            last = e
    if cuts[-1] != len(symbols):
        cuts.append(len(symbols))
    made = [shard_transform(symbols[a:b], plan.length) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    shard, row, common = merge_transforms([t for _, t in made], plan.length)
    base = np.array(cuts[:-1])
    place = np.concatenate([o for o, _ in made])[base[shard] + row] + base[shard]
    head = common < plan.length
    head[0] = True
    start = np.nonzero(head)[0]
    least = np.minimum.reduceat(owner[of[place]], start)
    value = np.empty(len(symbols), np.int64)
    value[place] = np.repeat(least, np.diff(np.append(start, len(symbols))))
    n = size - plan.length + 1
    return gather(value, stops - size, n)


def _portions(rows: np.ndarray, m: np.ndarray, size: np.ndarray, most: int) -> Iterator[np.ndarray]:
    """Rows (sorted by m) in portions of whole m, of about ``most`` bytes."""
    group = np.nonzero(np.concatenate([[True], m[1:] != m[:-1]]))[0]
    ends = np.cumsum(size)
    before = np.append(ends[group] - size[group], ends[-1])
    at = 0
    while at < len(group):
        to = max(at + 1, int(np.searchsorted(before, before[at] + most, "right")) - 1)
        yield rows[group[at] : group[to] if to < len(group) else len(rows)]
        at = to


_OWNERS = pa.schema([("batch", pa.int64()), ("bucket", pa.int32()), ("owners", pa.binary())])


def _owners(plan: SubstringPlan) -> object:
    """Per batch and bucket: smallest owner of each entry, and of each string where they differ within the entry."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unzip, zip_ = zstandard.ZstdDecompressor(), zstandard.ZstdCompressor(level=1)
        for rows in _rows_of_bucket(batches):
            got, segs = [], []
            for r in rows:
                raw, k = unzip.decompress(r["body"]), r["n"]
                arrays = [np.frombuffer(raw, t, k, at * k) for t, at in (("<u8", 0), ("<u8", 8), ("<i8", 16), ("<i4", 24))]
                got.append(arrays)
                segs.append(np.frombuffer(raw, np.uint8, offset=28 * k))
            m, s, doc, n = (np.concatenate(x) for x in zip(*got, strict=True))
            n = n.astype(np.int64)
            body = np.concatenate(segs)
            del got, segs
            size = n + plan.length - 1
            begin = np.cumsum(size) - size
            order = np.lexsort((doc, s, m))
            new = np.ones(len(m), bool)
            new[1:] = (m[order][1:] != m[order][:-1]) | (s[order][1:] != s[order][:-1])
            order, new = equal_groups(body, begin, size, order, new)
            place = np.empty(len(m), np.int64)
            place[order] = np.cumsum(new) - 1
            head = order[new]  # a distinct segment's row of the smallest document
            # equal strings have one minimizer: whole minimizers go to a merge of bounded size, and one that
            # has a single distinct segment (by its bytes) has nothing to interleave, all its strings being that segment's
            edge = np.nonzero(np.concatenate([[True], m[head][1:] != m[head][:-1]]))[0]
            each = np.diff(np.append(edge, len(head)))
            hard = np.nonzero(np.repeat(each > 1, each))[0]
            owner, where = doc[head], np.full(len(head), -1)
            told = first = np.zeros(0, np.int64)
            if len(hard):
                h = head[hard]
                told = np.concatenate([smallest_owner(gather(body, begin[x], size[x]), size[x], doc[x], plan) for x in _portions(h, m[h], size[h], plan.merge_symbols)])
                first = np.cumsum(n[h]) - n[h]
                low, high = np.minimum.reduceat(told, first), np.maximum.reduceat(told, first)
                owner[hard] = np.where(low == high, low, MIXED)
                where[hard] = np.arange(len(hard))
            at = 0
            out = []
            for r in rows:
                own = place[at : at + r["n"]]
                at += r["n"]
                o = owner[own]
                mixed = where[own[o == MIXED]]
                runs = gather(told, first[mixed], n[head[hard[mixed]]]) if len(mixed) else np.zeros(0, np.int64)
                out.append(zip_.compress(o.astype("<i8").tobytes() + runs.astype("<i8").tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array([r["batch"] for r in rows], pa.int64()), pa.array([r["bucket"] for r in rows], pa.int32()), pa.array(out, pa.binary())], schema=_OWNERS)

    return run


# ---------------------------------------------------------------- pass 3: remove

def covered(a: Anchors, place: np.ndarray, owners: np.ndarray, mixed: np.ndarray, count: np.ndarray, doc: np.ndarray, total: int, length: int) -> np.ndarray:
    """Which bytes of a batch are covered by a string owned by a smaller document."""
    own = owners[place]
    n = a.n
    value = np.repeat(own, n)
    if len(mixed):
        first = np.zeros(len(owners), np.int64)
        odd = owners == MIXED
        first[odd] = np.cumsum(count[odd]) - count[odd]
        is_odd = np.repeat(own == MIXED, n)
        value[is_odd] = gather(mixed, first[place[own == MIXED]], n[own == MIXED])
    hit = value < np.repeat(doc, n)
    start = (np.arange(len(value)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(a.start, n))[hit]
    edge = np.zeros(total + 1, np.int32)
    np.add.at(edge, start, 1)
    np.add.at(edge, start + length, -1)
    return np.cumsum(edge[:-1]) > 0


def _kept(batches: Iterator[pa.RecordBatch], plan: SubstringPlan, n: int) -> Iterator[tuple[pa.RecordBatch, int, Batch, list[int], list[int], list[bytes]]]:
    """For each pack: its row, the documents, and by document the bytes removed, the runs removed and what is left."""
    unzip = zstandard.ZstdDecompressor()
    for b in batches:
        for i in range(b.num_rows):
            batch = _unpack_row(b, i)
            a, head, place = _candidates(batch.buf, batch.anchors(plan), _bits_of(b, i), n, plan)
            owners, mixed = np.zeros(len(head), np.int64), []
            got = {x["bucket"]: x["owners"] for x in b.column("told")[i].as_py() or []}
            cut = np.searchsorted(bucket_of(a.m[head], n), np.arange(n + 1))
            for k in np.nonzero(np.diff(cut))[0]:
                told = np.frombuffer(unzip.decompress(got[int(k)]), "<i8")
                own = int(cut[k + 1] - cut[k])
                owners[cut[k] : cut[k + 1]] = told[:own]
                mixed.append(told[own:])
            gone = covered(a, place, owners, np.concatenate(mixed) if mixed else np.zeros(0, np.int64), a.n[head], batch.ids[a.doc], len(batch.buf), plan.length)
            removed, spans, kept = [], [], []
            for s, size in zip(batch.starts.tolist(), batch.sizes.tolist(), strict=True):
                g = gone[s : s + size]
                count = int(g.sum())
                removed.append(count)
                spans.append(int(g[0]) + int((g[1:] & ~g[:-1]).sum()) if count else 0)
                kept.append(batch.raw[s : s + size] if not count else batch.buf[s : s + size][~g].tobytes())
            yield b, i, batch, removed, spans, kept


def _digests(plan: SubstringPlan, n: int) -> object:
    kinds = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, _, batch, removed, spans, kept in _kept(batches, plan, n):
            ids = [None if d == NONE_ID else d for d in batch.ids.tolist()]
            cols = [ids, batch.sizes.tolist(), removed, spans, [hashlib.sha256(k).hexdigest() for k in kept]]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds.types, strict=True)], schema=kinds)

    return run


def _texts(plan: SubstringPlan, n: int, cols: list[str]) -> object:
    """The rows packed with their other columns, texts cut, n_chars of those set anew, emptied rows dropped."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unzip = zstandard.ZstdDecompressor()
        for b, i, _, removed, _, kept in _kept(batches, plan, n):
            rest = pa.ipc.open_stream(unzip.decompress(b.column("rest")[i].as_py())).read_all().combine_chunks()
            null = rest.column(rest.num_columns - 1).to_pylist()
            texts = [None if z else k.decode("utf-8", "ignore") for z, k in zip(null, kept, strict=True)]
            fields, at = [], 0
            for c in cols:
                if c == "text":
                    fields.append(pa.array(texts, pa.string()))
                    continue
                own, at = rest.column(at), at + 1
                if c == "n_chars":
                    own = pa.array([len(t) if r else v for v, t, r in zip(own.to_pylist(), texts, removed, strict=True)], pa.int64()).cast(own.type)
                fields.append(own)
            stays = pa.array([not r or bool(t) for r, t in zip(removed, texts, strict=True)], pa.bool_())
            yield from pa.Table.from_arrays(fields, names=cols).filter(stays).combine_chunks().to_batches()

    return run


def _packs_with_owners(packed: DataFrame, plan: SubstringPlan) -> tuple[DataFrame, int]:
    """Packs with their shared minimizers and the owners of their candidates; the number of buckets."""
    spark = packed.sparkSession
    total = packed.agg(F.sum("bytes")).first()[0] or 0
    n = max(parts(spark), -(-total // plan.part_bytes))
    hashes = packed.mapInArrow(lean(_hashes(plan, n)), "bucket int, batch long, m binary, two binary, runs binary")
    bits = hashes.repartition(n, "bucket").sortWithinPartitions("bucket", "batch").mapInArrow(lean(_shared_bits(plan)), "batch long, bucket int, bits binary, hot binary")
    shared = stage(bits.groupBy("batch").agg(F.collect_list(F.struct("bucket", "bits", "hot")).alias("shared")), "shared")  # a bit a minimizer of one batch
    joined = packed.join(shared.withColumnRenamed("batch", "b1"), F.col("batch") == F.col("b1"), "left").drop("b1")
    segments = joined.drop("rest").mapInArrow(lean(_segments(plan, n)), "bucket int, batch long, n long, body binary")
    owners = segments.repartition(n, "bucket").sortWithinPartitions("bucket", "batch").mapInArrow(lean(_owners(plan)), "batch long, bucket int, owners binary")
    told = stage(owners.groupBy("batch").agg(F.collect_list(F.struct("bucket", "owners")).alias("told")), "told")
    return joined.join(told.withColumnRenamed("batch", "b2"), F.col("batch") == F.col("b2"), "left").drop("b2"), n


def dedup(docs: DataFrame, plan: SubstringPlan = SubstringPlan()) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256."""
    packed = stage(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(_pack(plan.batch_bytes, False)), _PACKED_DDL), "packed")
    both, n = _packs_with_owners(packed, plan)
    return both.mapInArrow(lean(_digests(plan, n)), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def without_repeats(docs: DataFrame, plan: SubstringPlan = SubstringPlan()) -> DataFrame:
    """``docs`` with texts cut to what ``dedup`` leaves (a character that lost a byte goes), n_chars set anew, emptied rows dropped.

    Untouched texts stay as they are, empty and null ones included. Other columns
    travel in the packs, so no text is joined back to its row.
    """
    cols = docs.columns
    id_, text, null = fresh(cols, "pack_id", "pack_text", "pack_null")
    source = docs.select(F.col("doc_id").cast("long").alias(id_), F.col("text").alias(text), *named([c for c in cols if c != "text"]), F.col("text").isNull().alias(null))
    packed = stage(source.mapInArrow(lean(_pack(plan.batch_bytes, True)), _PACKED_DDL), "packed")
    both, n = _packs_with_owners(packed, plan)
    return both.mapInArrow(lean(_texts(plan, n, cols)), docs.schema)
