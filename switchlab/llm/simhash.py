"""SimHash near-duplicates (operator 4) joined by fuzzy Golay keys.

A fingerprint bit is one if more than half the shingle hashes (repeats included)
have it. Segments of 23 bits are decoded by the perfect binary Golay code: the
keys of a segment are the 12-bit indices of the codewords that decode the
segment itself or any vector one bit away, one key where the nearest codeword is
at two bits or less, six where it is at three. Two segments that differ in two
bits or less share a vector at one bit or less from both, so they share a key.

``link_fingerprints`` (64 bits, two differing bits at most): three segments of
22, 21 and 21 bits; two errors leave one of three segments without an error, and
the following segment has two errors or less, so the pair (exact segment, fuzzy
key of the next) is shared. Join on it, verify, and label components.

``near_copies`` (similarity of sets of word shingles, every link verified on the
whole sets): candidates come by two routes. Fingerprints of the sets meet by the
Golay keys above; they find what differs in two of 64 bits. At a similarity of
0.8, however, ten of 64 bits differ, and where copies differ by a block of words
no number of tables that stays small as the corpus grows meets them all. So an
exact route finds the rest: sets at the similarity share a shingle of their
prefixes in a common order (rare ones first). 128 fingerprint bits then rule out
pairs that are far apart, and each pair left is compared on its sets.

Scale: equal fingerprints are one row before the join; a bucket gives the links
of a spanning forest, not its pairs; hot buckets above ``dense`` rows look up
the fingerprints within two bits instead of comparing all with all. Links and
labels stay in tables.

Defined cases: null texts are empty, fingerprint zero, linked like any other;
null ids take part and are ignored by the minimum; repeated rows are separate
rows of one class; an empty table gives no row.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import component_labels, data_parts, drop, few, fresh, lean, named, parts, slices, stage

# fixed value: the generator polynomial of the binary Golay code of length 23
GOLAY = 0b101011100011


@cache
def _golay() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Syndromes of the low 12 and the high 11 bits, and the error pattern of each syndrome."""
    def syndrome(x: int) -> int:
        for i in range(22, 10, -1):
            if x >> i & 1:
                x ^= GOLAY << (i - 11)
        return x

    unit = [syndrome(1 << i) for i in range(23)]
    low, high = np.zeros(1 << 12, np.uint16), np.zeros(1 << 11, np.uint16)
    for i in range(12):
        low[1 << i : 2 << i] = low[: 1 << i] ^ unit[i]
    for i in range(11):
        high[1 << i : 2 << i] = high[: 1 << i] ^ unit[12 + i]
    errors = np.zeros(1 << 11, np.uint32)
    for a in range(23):
        errors[unit[a]] = 1 << a
        for b in range(a):
            errors[unit[a] ^ unit[b]] = 1 << a | 1 << b
            for c in range(b):
                errors[unit[a] ^ unit[b] ^ unit[c]] = 1 << a | 1 << b | 1 << c
    return low, high, errors


def decode(x: np.ndarray) -> np.ndarray:
    """Index (the 12 leading bits) of the codeword at three bits or less from each 23-bit vector."""
    low, high, errors = _golay()
    return ((x ^ errors[low[x & 0xFFF] ^ high[x >> 12]]) >> 11).astype(np.uint16)


def segment_keys(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All fuzzy keys of 23-bit vectors: (row, key), each key once a row."""
    x = x.astype(np.uint32)
    near = np.stack([decode(x), *(decode(x ^ np.uint32(1 << i)) for i in range(23))], axis=1)
    near.sort(axis=1)
    first = np.ones(near.shape, bool)
    first[:, 1:] = near[:, 1:] != near[:, :-1]
    row, col = np.nonzero(first)
    return row, near[row, col].astype(np.int64)


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "replace").lower().split()


def shingles(words: list[bytes], width: int) -> list[bytes]:
    if len(words) <= width:
        return [b" ".join(words)] if words else []
    return list(map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False)))


_digest = xxhash.xxh64_intdigest


def bit_counts(hashes: np.ndarray) -> np.ndarray:
    """How many of the hashes have each bit, lowest bit first; bytes are summed 255 at a time."""
    total = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 255 * 32):
        b = np.unpackbits(hashes[k : k + 255 * 32].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        whole = len(b) // 255 * 255
        total += b[:whole].reshape(-1, 255, 64).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
        total += b[whole:].sum(axis=0, dtype=np.uint8)
    return total


def fingerprint(hashes: np.ndarray) -> int:
    """64-bit fingerprint, zero without hashes."""
    if not len(hashes):
        return 0
    return int(np.packbits(2 * bit_counts(hashes) > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint_of(text: str | None, width: int = 3, seed: int = 42) -> int:
    sh = shingles(words_of(text), width)
    return fingerprint(np.fromiter((_digest(s, seed) for s in sh), np.uint64, len(sh)))


def _fingerprints(width: int) -> object:
    kinds = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            fps = np.array([fingerprint_of(t, width) for t in b.column("text").to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(fps.view(np.int64))], schema=kinds)

    return run


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links of a spanning forest of the links (a, b) over n rows: each row to the smallest of its component."""
    label = np.arange(n)
    while True:
        new = label.copy()
        np.minimum.at(new, a, label[b])
        np.minimum.at(new, b, label[a])
        new = np.minimum(new, new[new])
        if (new == label).all():
            break
        label = new
    at = np.nonzero(label != np.arange(n))[0]
    return label[at], at


def _links_within(fps: np.ndarray, most: int, dense: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links among distinct sorted fingerprints that differ in ``most`` (two at most) bits or less."""
    n, a, b = len(fps), [], []
    if n <= dense:
        for k in range(0, n, 512):
            d = np.bitwise_count(fps[k : k + 512, None] ^ fps[None, :])
            i, j = np.nonzero(d <= most)
            i = i + k
            a.append(i[i < j])
            b.append(j[i < j])
    else:
        unit = [1 << i for i in range(64)]
        flips = np.array(unit * (most > 0) + [x | y for i, x in enumerate(unit) for y in unit[:i]] * (most > 1), np.uint64)
        own = np.arange(n)
        for f in flips:
            other = fps ^ f
            at = np.minimum(np.searchsorted(fps, other), n - 1)
            hit = (fps[at] == other) & (own < at)
            a.append(own[hit])
            b.append(at[hit])
    return _forest(n, np.concatenate(a), np.concatenate(b)) if a else (np.empty(0, int), np.empty(0, int))


def _fuzzy_64(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = pa.schema([("key", pa.int64()), ("fp", pa.int64())])
    cut = [(0, 22), (22, 21), (43, 21)]
    for b in batches:
        fp = np.asarray(b.column("fp")).view(np.uint64)
        seg = [(fp >> np.uint64(s)) & np.uint64((1 << n) - 1) for s, n in cut]
        for i in range(3):
            row, key = segment_keys(seg[(i + 1) % 3])
            whole = (np.int64(i) << 40) | (seg[i][row].astype(np.int64) << 12) | key
            yield pa.RecordBatch.from_arrays([pa.array(whole), pa.array(fp[row].view(np.int64))], schema=kinds)


def runs(batches: Iterator[pa.RecordBatch], key: str = "key") -> Iterator[pa.Table]:
    """Groups of whole keys from batches sorted by ``key``: many small keys at a time, a long key as one."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        k = np.asarray(b.column(key))
        cut = int(np.searchsorted(k, k[-1]))
        if held and np.asarray(held[-1].column(key))[-1] != k[0]:
            yield pa.Table.from_batches(held)
            held = []
        if cut:
            yield pa.Table.from_batches([*held, b.slice(0, cut)])
            held = []
        held.append(b.slice(cut))
    if held:
        yield pa.Table.from_batches(held)


def _bucket_links(most: int, dense: int) -> object:
    kinds = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in runs(batches):
            key, fp = np.asarray(t.column("key")), np.asarray(t.column("fp")).view(np.uint64)
            at = np.nonzero(np.concatenate([[True], key[1:] != key[:-1]]))[0]
            size = np.diff(np.append(at, len(key)))
            a, b = [], []
            two = at[size == 2]  # most buckets: compared all at once
            hit = two[np.bitwise_count(fp[two] ^ fp[two + 1]) <= most]
            a.append(fp[hit])
            b.append(fp[hit + 1])
            for s, n in zip(at[size > 2], size[size > 2], strict=True):
                own = np.unique(fp[s : s + n])
                i, j = _links_within(own, most, dense)
                a.append(own[i])
                b.append(own[j])
            x, y = np.concatenate(a), np.concatenate(b)
            if len(x):
                yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(y.view(np.int64))], schema=kinds)

    return run


def close_prints(own: DataFrame, most: int, dense: int, keys_per_part: int = 8_000_000) -> DataFrame:
    """Links (a, b) among the distinct fingerprints ``own`` (fp) that span their classes at ``most`` differing bits, staged."""
    n = data_parts(own.sparkSession, 16 * own.count(), keys_per_part)  # some 16 keys a fingerprint
    keys = own.select("fp").mapInArrow(lean(_fuzzy_64), "key long, fp long")
    return stage(keys.repartition(n, "key").sortWithinPartitions("key").mapInArrow(lean(_bucket_links(most, dense)), "a long, b long").distinct(), "near")


def link_fingerprints(docs: DataFrame, width: int = 3, most: int = 2, dense: int = 4096) -> DataFrame:
    """doc_id, fp, component_id of every row; fingerprints at ``most`` (two at most) differing bits link."""
    if most > 2:
        raise ValueError("the keys guarantee two differing bits at most")
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = stage(src.mapInArrow(lean(_fingerprints(width)), "doc_id long, fp long"), "prints")
    own = stage(rows.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    links = close_prints(own, most, dense)
    roots = component_labels(links)
    first = roots.join(own, roots.node == own.fp).groupBy("root").agg(F.min("first").alias("component"))
    classes = stage(roots.join(first, "root").select("node", "component"), "classes")
    known = own.join(classes, own.fp == classes.node, "left").select(F.col("fp").alias("f"), F.coalesce("component", "first").alias("component_id"))
    out = rows.join(known, rows.fp == known.f).select("doc_id", "fp", "component_id")
    drop(links)
    return out


@dataclass(frozen=True)
class NearCopies:
    """Sets of five-word shingles, Jaccard similarity of 0.8 or more by default.

    ``slots`` counters tell the common shingles (for the order of the prefixes and
    for dealing out hot ones, never for the result); buckets above ``dense`` rows
    are linked in two rounds, first through ``leaders``; a set has a bitmap of
    ``bitmap`` bits; ``far`` of 128 fingerprint bits may differ (see
    ``_near_prints``) unless a set has ``short`` shingles or fewer; a key of more than ``hot_rows`` documents is dealt to several tasks; up to
    ``broadcast_rows`` content keys are broadcast to a pass over the texts.
    """

    width: int = 5
    alike: float = 0.8
    slots: int = 1 << 20
    dense: int = 8
    leaders: int = 3
    bitmap: int = 2048
    far: int = 38
    short: int = 40
    hot_rows: int = 1 << 18
    broadcast_rows: int = 1_000_000


_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]


def remix(h: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit numbers."""
    h = (h ^ (h >> np.uint64(30))) * _ODD[1]
    h = (h ^ (h >> np.uint64(27))) * _ODD[2]
    return h ^ (h >> np.uint64(31))


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a text."""
    words = words_of(text)
    if not words:
        return np.empty(0, np.uint64)
    w = np.fromiter((_digest(x, 42) for x in words), np.uint64, len(words))
    n = max(1, len(w) - width + 1)
    h = np.zeros(n, np.uint64)
    for i in range(min(width, len(w))):
        h = h * _ODD[0] + w[i : i + n]
    return np.unique(remix(h))


def prefix(h: np.ndarray, often: np.ndarray, alike: float) -> np.ndarray:
    """The first hashes of a set in the order (count, hash): two sets of similarity ``alike`` or more share one of theirs.

    They share ``alike`` of either set at least, so not all of the shared hashes
    can come after the first ``n - ceil(alike * n) + 1`` of a common order.
    """
    most = len(h) - math.ceil(alike * len(h) - 1e-9) + 1
    return h[np.argsort(often[h % np.uint64(len(often))], kind="stable")[:most]] if len(h) else h


_SEEN = pa.schema([("k1", pa.int64()), ("k2", pa.int64()), ("id", pa.int64()), ("node", pa.int64()), ("digest", pa.binary()), ("size", pa.int32()), ("f1", pa.int64()), ("f2", pa.int64()), ("bits", pa.binary()), ("slot", pa.int32()), ("n", pa.int64())])
_SEEN_DDL = "k1 long, k2 long, id long, node long, digest binary, size int, f1 long, f2 long, bits binary, slot int, n long"


def bitmap(h: np.ndarray, n: int) -> bytes:
    """``n`` bits, one set for each element of a set."""
    on = np.zeros(n, bool)
    on[(h % np.uint64(n)).astype(np.int64)] = True
    return np.packbits(on, bitorder="little").tobytes()


def may_be_alike(a: np.ndarray, na: int, b: np.ndarray, nb: np.ndarray, alike: float) -> np.ndarray:
    """Which of the sets (bitmaps ``b``, sizes ``nb``) can have the similarity to a set; those told off never have it.

    A bit that one bitmap has and the other lacks stands for an element at least
    that the other set lacks.
    """
    shared = np.minimum(na - np.bitwise_count(a & ~b).sum(axis=1, dtype=np.int64), nb - np.bitwise_count(b & ~a).sum(axis=1, dtype=np.int64))
    return (shared * (1 + alike) >= alike * (na + nb) - 1e-9) & _close(nb, na, alike)


def set_digest(h: np.ndarray, seed: int) -> bytes:
    return xxhash.xxh128_digest(h.astype("<u8").tobytes(), seed)


def _node(digest: bytes) -> int:
    """The number by which a set goes in joins: 64 bits of its digest."""
    return int.from_bytes(digest[:8], "little", signed=True)


def _copies_sets(p: NearCopies, seed: int) -> object:
    """A row a text: its content key, its set's digest and size, two fingerprints; and rows with ``slot``: counters of a task's common shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(p.slots, np.int64)
        for b in batches:
            for k in range(0, b.num_rows, 512):
                piece, sizes, digests, f1, f2, maps = b.slice(k, 512), [], [], [], [], []
                for text in piece.column("text").to_pylist():
                    h = shingle_set(text, p.width)
                    np.add.at(seen, (h % np.uint64(p.slots)).astype(np.int64), 1)
                    sizes.append(len(h))
                    digests.append(set_digest(h, seed))
                    f1.append(fingerprint(h))
                    f2.append(fingerprint(remix(h + _ODD[0])))
                    maps.append(bitmap(h, p.bitmap))
                prints = [pa.array(np.array(f, np.uint64).view(np.int64)) for f in (f1, f2)]
                none = pa.nulls(len(sizes))
                own = [piece.column(c) for c in ("k1", "k2", "id")]
                yield pa.RecordBatch.from_arrays([*own, pa.array(list(map(_node, digests)), pa.int64()), pa.array(digests, pa.binary()), pa.array(sizes, pa.int32()), *prints, pa.array(maps, pa.binary()), none.cast(pa.int32()), none.cast(pa.int64())], schema=_SEEN)
        mean = seen.mean()
        at = np.nonzero(seen > mean + 4 * mean**0.5 + 3)[0]
        none = pa.nulls(len(at))
        yield pa.RecordBatch.from_arrays([*(none.cast(t) for t in _SEEN.types[:9]), pa.array(at.astype(np.int32)), pa.array(seen[at])], schema=_SEEN)

    return run


_KEYS = pa.schema([("key", pa.int64()), ("salt", pa.int32()), ("node", pa.int64()), ("size", pa.int32())])


def _copies_keys(p: NearCopies, seed: int, often: Broadcast) -> object:
    """(key, salt, node, size) for the prefix of each set; a set once a task however many copies it has.

    A key that may have more than ``hot_rows`` documents is dealt out by salts from 1;
    about ``8 * leaders`` of its sets (the smallest by ``lead``) go to every salt,
    which ties the parts of the bucket together.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: set[int] = set()
        for b in batches:
            for at in range(0, b.num_rows, 512):
                out = []
                for text in b.column("text").slice(at, 512).to_pylist():
                    h = shingle_set(text, p.width)
                    node = _node(set_digest(h, seed))
                    if not len(h) or node in known:
                        continue
                    known.add(node)
                    key = prefix(h, often.value, p.alike)
                    split = 1 + often.value[key % np.uint64(p.slots)].astype(np.int64) // p.hot_rows
                    salt = np.where(split > 1, 1 + np.int64(lead(np.array([node]))[0] >> np.uint64(32)) % split, 0)
                    if (split > 1).any():
                        share = float(lead(np.array([node]))[0]) / 2.0**64
                        leads = (split > 1) & (share * split * p.hot_rows < 8 * p.leaders)
                        each = np.where(leads, split, 1)
                        first = np.repeat(np.cumsum(each) - each, each)
                        key, salt = np.repeat(key, each), np.where(np.repeat(leads, each), 1 + np.arange(each.sum()) - first, np.repeat(salt, each))
                    out.append((key, salt, np.full(len(key), node), np.full(len(key), len(h))))
                if out:
                    key, salt, node, size = (np.concatenate(x) for x in zip(*out, strict=True))
                    yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(salt.astype(np.int32)), pa.array(node, pa.int64()), pa.array(size.astype(np.int32))], schema=_KEYS)

    return run


def lead(node: np.ndarray) -> np.ndarray:
    """A global order of sets: the smallest of a bucket lead it."""
    return remix(node.astype(np.int64).view(np.uint64) + _ODD[0])


def _close(a: np.ndarray, b: np.ndarray, alike: float) -> np.ndarray:
    """Whether the sizes allow the similarity."""
    return np.minimum(a, b) >= alike * np.maximum(a, b) - 1e-9


_MET = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("key", pa.int64()), ("salt", pa.int32()), ("size", pa.int32())])
_MET_DDL = "a long, b long, key long, salt int, size int"
_PAIR = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def _pairs(a: np.ndarray, b: np.ndarray) -> list[pa.Array]:
    return [pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))]


def _copies_pairs(p: NearCopies) -> object:
    """From rows sorted by (key, salt): all pairs (a, b) of small buckets, and the rows of large ones, with ``key``, once more.

    A bucket is held as node and size alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in runs(batches):
            key, salt, row, size = (np.asarray(t.column(c)) for c in ("key", "salt", "node", "size"))
            order = np.lexsort((row, salt, key))
            key, salt, row, size = key[order], salt[order], row[order], size[order]
            edge = np.concatenate([[True], (key[1:] != key[:-1]) | (salt[1:] != salt[:-1])])
            own = edge.copy()
            own[1:] |= row[1:] != row[:-1]  # copies from other tasks
            key, salt, row, size, edge = key[own], salt[own], row[own], size[own], edge[own]
            at = np.nonzero(edge)[0]
            n = np.diff(np.append(at, len(key)))
            large = np.repeat((n > p.dense) | (salt[at] > 0), n)
            for m in range(2, p.dense + 1):  # buckets of one size: compared all at once
                i, j = np.triu_indices(m, 1)
                here = at[(n == m) & ~large[at]]
                for part in np.array_split(here, max(1, len(here) * len(i) >> 20)):
                    x, y = (part[:, None] + i).ravel(), (part[:, None] + j).ravel()
                    ok = _close(size[x], size[y], p.alike)
                    if ok.any():
                        none = pa.nulls(int(ok.sum()))
                        yield pa.RecordBatch.from_arrays([*_pairs(row[x[ok]], row[y[ok]]), none.cast(pa.int64()), none.cast(pa.int32()), none.cast(pa.int32())], schema=_MET)
            if large.any():
                none = pa.nulls(int(large.sum())).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(row[large]), none, pa.array(key[large]), pa.array(salt[large]), pa.array(size[large])], schema=_MET)

    return run


def _buckets(batches: Iterator[pa.RecordBatch], columns: tuple[str, ...]) -> Iterator[tuple[list[np.ndarray], np.ndarray, pa.Table]]:
    """Columns, bitmaps and rows of one bucket (key, salt) after another."""
    for t in runs(batches):
        t = t.combine_chunks()
        key, salt = np.asarray(t.column("key")), np.asarray(t.column("salt"))
        order = np.lexsort((salt, key))
        key, salt = key[order], salt[order]
        at = np.nonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (salt[1:] != salt[:-1])]))[0]
        for s, e in zip(at, np.append(at[1:], len(key)), strict=True):
            own = t.take(pa.array(order[s:e]))
            bits = np.frombuffer(b"".join(own.column("bits").to_pylist()), "<u8").reshape(e - s, -1)
            yield [np.asarray(own.column(c)) for c in columns], bits, own


def _leader_pairs(p: NearCopies) -> object:
    """Pairs of a large bucket's rows with its ``leaders``, the sets nearest to what most of the bucket has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (node, size), bits, _ in _buckets(batches, ("node", "size")):
            most = np.zeros(bits.shape[1] * 64, np.int64)
            for k in range(0, len(bits), 4096):
                most += np.unpackbits(bits[k : k + 4096].view(np.uint8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
            centre = np.packbits(2 * most > len(bits), bitorder="little").view("<u8")
            for i in np.lexsort((node, np.bitwise_count(bits ^ centre).sum(axis=1)))[: p.leaders]:
                ok = may_be_alike(bits[i], int(size[i]), bits, size, p.alike) & (node != node[i])
                if ok.any():
                    yield pa.RecordBatch.from_arrays(_pairs(node[ok], np.full(ok.sum(), node[i])), schema=_PAIR)

    return run


def _rest_pairs(p: NearCopies) -> object:
    """Pairs of rows in different components, one of them outside the bucket's largest, that bitmaps don't rule out.

    A pair that meets in several buckets is given in that of its smallest common key alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (key, node, size, root, rest), bits, own in _buckets(batches, ("key", "node", "size", "root", "rest")):
            lists = own.column("keys").combine_chunks()
            sets: dict[int, set[int]] = {}

            def keys_of(i: int, lists=lists, sets=sets) -> set[int]:  # noqa: ANN001
                if i not in sets:
                    sets[i] = set(lists[i].as_py())
                return sets[i]

            for i in np.nonzero(rest)[0].tolist():
                at = np.nonzero((root != root[i]) & (~rest | (node < node[i])) & _close(size, size[i], p.alike))[0]
                at = at[may_be_alike(bits[i], int(size[i]), bits[at], size[at], p.alike)]
                at = at[[min(keys_of(i) & keys_of(j)) == key[i] for j in at.tolist()]] if len(at) else at
                if len(at):
                    yield pa.RecordBatch.from_arrays(_pairs(node[at], np.full(len(at), node[i])), schema=_PAIR)

    return run


def _set_rows(width: int) -> object:
    kinds = pa.schema([("node", pa.int64()), ("h", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = [shingle_set(t, width).view(np.int64) for t in b.column("text").to_pylist()]
            ends = np.cumsum([0, *map(len, sets)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column("node"), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets)))], schema=kinds)

    return run


def _near_prints(pairs: DataFrame, heads: DataFrame, p: NearCopies) -> DataFrame:
    """Pairs that 128 fingerprint bits don't rule out.

    At a similarity of 0.8 the sets' angle is 0.151 of a half turn: 19.4 bits
    differ, with a spread of 4.1, so ``far`` of 38 is four and a half spreads away
    (one pair in 400,000 at that very similarity); unlike texts differ in 57.
    Small sets are not judged by their fingerprints.
    """
    side = [heads.select(F.col("node").alias(c), F.col("f1").alias(c + "1"), F.col("f2").alias(c + "2"), F.col("size").alias(c + "n")) for c in ("a", "b")]
    both = pairs.join(side[0], "a").join(side[1], "b")
    apart = F.bit_count(F.col("a1").bitwiseXOR(F.col("b1"))) + F.bit_count(F.col("a2").bitwiseXOR(F.col("b2")))
    return both.filter((apart <= p.far) | (F.least("an", "bn") <= p.short)).select("a", "b")


def _content_keys(docs: DataFrame) -> list[F.Column]:
    """128 bits of a row's id and text; rows that agree in both are copies of one another."""
    own = [F.col("doc_id").isNull(), F.col("doc_id").cast("long"), F.col("text").isNull(), F.col("text")]
    return [F.xxhash64(*own), F.xxhash64(F.lit(1), *reversed(own))]


def _verified(pairs: DataFrame, heads: DataFrame, docs: DataFrame, p: NearCopies) -> DataFrame:
    """The pairs whose sets are alike, by their whole sets; a set is read from the text of its first document."""
    near = stage(_near_prints(pairs, heads, p), "pairs")
    ends = near.select(F.col("a").alias("node")).union(near.select("b")).distinct().join(heads, "node").select("node", F.col("o.k1").alias("k1"), F.col("o.k2").alias("k2"))
    ends = stage(ends, "ends")
    texts = docs.select(*(k.alias(c) for k, c in zip(_content_keys(docs), ("k1", "k2"), strict=True)), "text").join(few(ends, p.broadcast_rows), ["k1", "k2"]).select("node", "text")
    sets = stage(texts.mapInArrow(lean(_set_rows(p.width)), "node long, h array<long>").groupBy("node").agg(F.first("h").alias("h")), "sets")  # equal rows have equal sets
    side = [sets.select(F.col("node").alias(c), F.col("h").alias("h" + c)) for c in ("a", "b")]
    shared = F.size(F.array_intersect("ha", "hb"))  # sets hold no element twice
    alike = near.join(side[0], "a").join(side[1], "b").filter(shared * (1 + p.alike) >= p.alike * (F.size("ha") + F.size("hb")) - 1e-9)
    out = stage(alike.select("a", "b"), "alike")
    drop(near, ends, sets)
    return out


def _golay_pairs(heads: DataFrame, most: int, dense: int) -> DataFrame:
    """Pairs of sets whose fingerprints differ in ``most`` bits or less, spanning their classes: the route of ``link_fingerprints``."""
    own = stage(heads.filter("size > 0").groupBy(F.col("f1").alias("fp")).agg(F.min("node").alias("least")), "distinct")
    links = close_prints(own, most, dense)
    a, b = (own.select(F.col("fp").alias(c), F.col("least").alias("n" + c)) for c in ("a", "b"))
    across = links.join(a, "a").join(b, "b").select("na", "nb")
    same = heads.filter("size > 0").join(own, F.col("f1") == F.col("fp")).filter("node != least").select("least", "node")
    return across.union(same).toDF("a", "b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def _by_bucket(rows: DataFrame, heads: DataFrame, n: int) -> DataFrame:
    """``rows`` with the bitmaps of their sets, sorted by bucket."""
    return rows.join(heads.select("node", "bits"), "node").repartition(n, "key", "salt").sortWithinPartitions("key", "salt")


def _apart_pairs(large: DataFrame, roots: DataFrame, heads: DataFrame, p: NearCopies, n: int) -> DataFrame:
    """What the first round left to compare in large buckets: rows outside a bucket's largest component with all of other components.

    Parts of a bucket that was dealt out each get all its rows of the first kind.
    """
    rows = stage(large.join(roots, "node", "left").select("key", "salt", "node", "size", F.coalesce("root", "node").alias("root")), "large")
    clusters = rows.select("key", "root", "node").distinct().groupBy("key", "root").agg(F.count("*").alias("n"))
    major = clusters.groupBy("key").agg(F.max(F.struct("n", "root")).alias("m"), F.count("*").alias("c")).filter("c > 1").select("key", F.col("m.root").alias("major"))
    marked = rows.join(major, "key").withColumn("rest", F.col("root") != F.col("major"))
    every = rows.select("key", "salt").distinct()
    rest = marked.filter("rest").select("key", "node", "size", "root", "rest").distinct().join(every, "key")
    cols = ["key", "salt", "node", "size", "root", "rest"]
    both = marked.filter("NOT rest").select(*cols).unionByName(rest.select(*cols))
    lists = marked.groupBy("node").agg(F.collect_set("key").alias("keys"))  # a set's prefix at most
    return _by_bucket(both.join(lists, "node"), heads, n).mapInArrow(lean(_rest_pairs(p)), "a long, b long").distinct()


def near_links(heads: DataFrame, docs: DataFrame, keys: DataFrame, p: NearCopies) -> DataFrame:
    """Links (a, b), all verified, that join what is alike among ``heads`` (node, size, f1, f2, bits, o) into components."""
    n = parts(heads.sparkSession)
    met = stage(keys.repartition(n, "key", "salt").sortWithinPartitions("key", "salt").mapInArrow(lean(_copies_pairs(p)), _MET_DDL), "met")
    large = met.filter("key IS NOT NULL").select("key", "salt", F.col("a").alias("node"), "size")
    through = _by_bucket(large, heads, n).mapInArrow(lean(_leader_pairs(p)), "a long, b long")
    pairs = stage(met.filter("key IS NULL").select("a", "b").union(through).union(_golay_pairs(heads, 2, 4096)).distinct(), "first")
    links = _verified(pairs, heads, docs, p)
    if large.isEmpty():
        return links
    again = _apart_pairs(large, component_labels(links), heads, p, n).join(pairs, ["a", "b"], "left_anti")
    out = links.union(_verified(again, heads, docs, p))
    drop(met, pairs)
    return out


def _sets_seen(docs: DataFrame, p: NearCopies) -> tuple[DataFrame, DataFrame, int]:
    """What is known of each row, the first row of each distinct set, and the seed that keeps the sets' numbers apart."""
    keyed = docs.select(*(k.alias(c) for k, c in zip(_content_keys(docs), ("k1", "k2"), strict=True)), F.col("doc_id").cast("long").alias("id"), "text")
    order = F.struct(F.col("id").isNull().alias("none"), "id", "k1", "k2")
    for seed in range(8):
        seen = stage(keyed.mapInArrow(lean(_copies_sets(p, seed)), _SEEN_DDL), "sets-seen")
        own = seen.filter("slot IS NULL").groupBy("digest", "size").agg(F.min(order).alias("o"), *(F.first(c).alias(c) for c in ("node", "f1", "f2", "bits")))
        heads = stage(own, "heads")
        if heads.groupBy("node").agg(F.count("*").alias("n")).filter("n > 1").isEmpty():
            return seen, heads, seed
        drop(seen, heads)
    raise RuntimeError("numbers of distinct sets clash under eight seeds")


def near_copies(docs: DataFrame, p: NearCopies = NearCopies()) -> DataFrame:
    """All columns of one row (smallest doc_id; null last) of each group of near copies.

    Equal sets of shingles are one class first, so a group of exact copies is one
    row in every bucket. No text is copied: rows go by an anti join on the keys
    of what is dropped. Rows that agree in id and text are one row.
    """
    spark, cols = docs.sparkSession, docs.columns
    seen, heads, seed = _sets_seen(docs, p)
    often = np.zeros(p.slots, np.int64)
    for r in seen.filter("slot IS NOT NULL").groupBy("slot").agg(F.sum("n").alias("n")).toLocalIterator():  # ``slots`` rows at most
        often[r["slot"]] = r["n"]
    shared = spark.sparkContext.broadcast(np.minimum(often, (1 << 31) - 1).astype(np.int32))
    keys = docs.select("text").mapInArrow(lean(_copies_keys(p, seed, shared)), "key long, salt int, node long, size int")
    links = near_links(heads, docs, keys, p)
    roots = component_labels(links)
    ranked = heads.join(roots, "node", "left").select(F.coalesce("root", "node").alias("root"), "o")
    keep = ranked.groupBy("root").agg(F.min("o").alias("o")).select(F.col("o.k1").alias("k1"), F.col("o.k2").alias("k2"))
    rows = seen.filter("slot IS NULL").groupBy("k1", "k2").agg(F.count("*").alias("n"))
    # what goes, and what stays but is there more than once
    marked = stage(rows.join(keep.withColumn("stays", F.lit(True)), ["k1", "k2"], "left").filter("stays IS NULL OR n > 1").select("k1", "k2", F.col("stays").isNotNull().alias("many")), "gone")
    drop(seen, heads)
    k1, k2, one = fresh(cols, "key_1", "key_2", "one")
    keyed = docs.select(*named(cols), *(k.alias(c) for k, c in zip(_content_keys(docs), (k1, k2), strict=True)))
    marks = marked.select(F.col("k1").alias(k1), F.col("k2").alias(k2), "many")
    out = keyed.join(few(marks.drop("many"), p.broadcast_rows), [k1, k2], "left_anti").select(*named(cols))
    if not marked.filter("many").isEmpty():
        plain = [c for c, kind in docs.dtypes if "map<" not in kind and kind != "variant"]
        again = keyed.join(marks.filter("many").drop("many"), [k1, k2], "left_semi").groupBy(k1, k2).agg(F.min_by(F.struct(*named(cols)), F.xxhash64(*named(plain))).alias(one))
        out = out.unionByName(again.select(*[F.col(one)[c].alias(c) for c in cols]))
    return out
