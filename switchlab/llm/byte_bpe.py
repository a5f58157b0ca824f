"""Byte-level BPE by a sentencepiece model made from the vocabulary (operator 2).

The model is serialised here, field by field: each token's bytes become printable
characters (one a byte), its score is the negative of its rank, so the highest
score among neighbouring pairs is the lowest rank; the normaliser is the
identity and no white space is touched. Pre-tokens are cut by the pattern and
encoded apart; decoding maps ids back to bytes.

Texts are cut where a single space stands between two characters that aren't
white space: no pre-token crosses such a place, and what stands before or after
it changes no pre-token on the other side. Each distinct chunk is encoded once
and kept in a bounded table.

Defined cases: null texts are empty; repeated rows are coded row by row; an
empty table gives no row.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_BREAK = re.compile(r"(?<=\S)(?= \S)")
_ODD = re.compile(r"\s\s|^\s|\s$")


def _field(number: int, kind: int, value: bytes | int) -> bytes:
    """One protobuf field: varint (0), bytes (2) or little-endian float (5)."""
    def varint(n: int) -> bytes:
        out = bytearray()
        while n > 127:
            out.append(n & 127 | 128)
            n >>= 7
        out.append(n)
        return bytes(out)

    head = varint(number << 3 | kind)
    if kind == 0:
        return head + varint(int(value))
    return head + (varint(len(value)) if kind == 2 else b"") + bytes(value)


def byte_letters() -> list[str]:
    """A printable character for each byte: itself where printable and not blank, else one from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    own = set(plain)
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


def load_ranks(path: str) -> list[bytes]:
    """Tokens in order of rank from a file of base64 token and rank a line."""
    with open(path, "rb") as f:
        pairs = sorted((int(r), base64.b64decode(t)) for t, r in map(bytes.split, f))
    if [r for r, _ in pairs] != list(range(len(pairs))):
        raise ValueError("ranks have gaps")
    return [t for _, t in pairs]


def serialise(tokens: list[bytes]) -> bytes:
    """A sentencepiece BPE model whose piece ids are the ranks; the unknown piece comes last."""
    letters = byte_letters()

    def piece(text: str, score: float, kind: int) -> bytes:
        body = _field(1, 2, text.encode()) + _field(2, 5, np.float32(score).tobytes()) + _field(3, 0, kind)
        return _field(1, 2, body)

    pieces = b"".join(piece("".join(letters[b] for b in t), -float(r), 1) for r, t in enumerate(tokens)) + piece("<unk>", 0.0, 2)
    trainer = _field(3, 0, 2) + _field(4, 0, len(tokens) + 1) + _field(40, 0, len(tokens)) + b"".join(_field(n, 0, (1 << 64) - 1) for n in (41, 42, 43))
    normaliser = _field(1, 2, b"identity") + _field(3, 0, 0) + _field(4, 0, 0) + _field(5, 0, 0)
    return pieces + _field(2, 2, trainer) + _field(3, 2, normaliser)


class ByteBPE:
    def __init__(self, path: str, pattern: str, most: int = 300_000):
        import regex
        import sentencepiece

        self.tokens = load_ranks(path)
        self.model = sentencepiece.SentencePieceProcessor()
        self.model.LoadFromSerializedProto(serialise(self.tokens))
        self.ranks = {t: r for r, t in enumerate(self.tokens)}
        self.cut, self.most = regex.compile(pattern), most
        self.letters = {i: c for i, c in enumerate(byte_letters())}
        self.kind = "<u2" if len(self.tokens) <= 1 << 16 else "<u4"
        self.known: dict[str, tuple[bytes, bytes]] = {}

    def pretokens(self, pieces: list[str]) -> list[list[int]]:
        """Ids of each pre-token; a pre-token that is a token is that token."""
        raw = [p.encode("utf-8", "replace") for p in pieces]
        whole = [self.ranks.get(r) for r in raw]
        rest = [i for i, w in enumerate(whole) if w is None]
        got = self.model.encode([raw[i].decode("latin-1").translate(self.letters) for i in rest], num_threads=1) if rest else []
        out: list[list[int]] = [[w] if w is not None else [] for w in whole]
        for i, ids in zip(rest, got, strict=True):
            out[i] = ids
        return out

    def chunks(self, text: str) -> list[str]:
        if not text:
            return []
        if _ODD.search(text):
            return _BREAK.split(text)
        first, *more = text.split(" ")
        return [first, *map(" ".__add__, more)]

    def encode(self, texts: list[str | None]) -> Iterator[tuple[np.ndarray, bytes]]:
        """Ids of each text, and the same as decimal text joined by spaces."""
        if len(self.known) > self.most:
            self.known.clear()
        cut = [self.chunks(t or "") for t in texts]
        known = self.known
        new = list({c for chunks in cut for c in chunks if c not in known})
        parts = [self.cut.findall(c) for c in new]
        single = list({p for ps in parts for p in ps})
        ids_of = dict(zip(single, self.pretokens(single), strict=True))
        for c, ps in zip(new, parts, strict=True):
            ids = [i for p in ps for i in ids_of[p]]
            known[c] = (np.array(ids, self.kind).tobytes(), " ".join(map(str, ids)).encode())
        for chunks in cut:
            got = [known[c] for c in chunks]
            yield np.frombuffer(b"".join([a for a, _ in got]), self.kind), b" ".join([d for _, d in got])

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids.tolist()))


@cache
def coder(path: str, pattern: str) -> ByteBPE:
    return ByteBPE(path, pattern)


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every row: encode, then decode the ids."""
    kinds = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(path, pattern)
        for b in batches:
            for k in range(0, b.num_rows, 128):
                piece, n, a, d = b.slice(k, 128), [], [], []
                for ids, text in bpe.encode(piece.column("text").to_pylist()):
                    n.append(len(ids))
                    a.append(hashlib.sha256(text).hexdigest())
                    d.append(hashlib.sha256(bpe.decode(ids)).hexdigest())
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(d, pa.string())], schema=kinds)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id and the list of ids of every row."""
    kinds = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(0, b.num_rows, 128):
                piece = b.slice(k, 128)
                got = [x.astype(np.int32) for x, _ in coder(path, pattern).encode(piece.column("text").to_pylist())]
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), pa.array(got, kinds.field("ids").type)], schema=kinds)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, ids array<int>")
