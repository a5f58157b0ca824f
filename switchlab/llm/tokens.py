"""Token ids of whole texts with a public ``tokenizers`` file.

The tokenizer drops white space and never joins text across it, so a text is cut
at ASCII white space and each distinct chunk is encoded by the library once; a
bounded table of chunks keeps the ids. Special-token strings hold no white
space, so they are found in their chunk as in the whole text.
"""

from __future__ import annotations

import re
from functools import cache

import numpy as np

from .common import env_once


# letters A-Z, a-z and those of Latin-1 in UTF-8 bytes, and the ASCII signs behind them (not ', which the tokenizer joins to some letters)
_WORD = re.compile(rb"((?:[A-Za-z]++|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])++)([!-&(-/:-@\[-`{-~]*+)").fullmatch


class ChunkEncoder:
    """bytes of little-endian unsigned 32-bit ids for texts, by way of a table of chunks.

    The tokenizer lower-cases, so chunks are looked up with A-Z lower-cased; a
    letter-only word with signs behind it is the word and the run of signs,
    which the tokenizer's pattern always splits. Texts that could hold a
    special token (``<|``), whose case counts, go to the library chunk by chunk
    as they are.
    """

    def __init__(self, path: str, most: int = 600_000):
        env_once()
        from tokenizers import Tokenizer

        self.library, self.known, self.most = Tokenizer.from_file(path), {}, most
        self.wide = self.library.get_vocab_size() > 1 << 16
        self.ends = np.zeros(self.library.get_vocab_size(), bool)
        for token, i in self.library.get_vocab().items():
            self.ends[i] = token.endswith("</w>")

    def _chunks(self, chunks: list[bytes]) -> list[bytes]:
        got = self.library.encode_batch_fast([c.decode("utf-8", "replace") for c in chunks], add_special_tokens=False)
        return [np.array(e.ids, "<u4").tobytes() for e in got]

    def _words(self, words: list[bytes]) -> list[bytes]:
        """Letter-only words, a hundred in one text: the ids of each end in its only end-of-word token."""
        ids = np.array(self.library.encode_batch_fast([b" ".join(words).decode()], add_special_tokens=False)[0].ids, "<u4")
        at = np.flatnonzero(self.ends[ids]) + 1
        if len(at) != len(words):
            return self._chunks(words)
        raw, at = ids.tobytes(), (4 * at).tolist()
        return [raw[i:j] for i, j in zip([0, *at[:-1]], at, strict=True)]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        raw = [(t or "").encode("utf-8", "replace") for t in texts]
        cut = [(r if b"<|" in r else r.lower()).split() for r in raw]
        if len(self.known) > self.most:
            self.known.clear()
        known, words, rest, split = self.known, set(), set(), []
        for c in set().union(*cut).difference(known):
            if not (m := _WORD(c)):
                rest.add(c)
            elif not (s := m[2]):
                words.add(c)
            else:
                split.append((c, w := m[1], s))
                if w not in known:
                    words.add(w)
                if s not in known:
                    rest.add(s)
        for own, ids, most in ((list(words), self._words, 128), (list(rest), self._chunks, 4096)):
            for k in range(0, len(own), most):
                known.update(zip(own[k : k + most], ids(own[k : k + most]), strict=True))
        for c, w, s in split:
            known[c] = known[w] + known[s]
        return [b"".join(map(known.__getitem__, chunks)) for chunks in cut]


@cache
def encoder(path: str) -> ChunkEncoder:
    return ChunkEncoder(path)
