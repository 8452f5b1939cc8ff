"""Ids of a byte-level BPE file, at a chunk's cost: chunks that a task has met are looked up, others encoded.

A text is cut where the file's own pre-tokenisation must cut as well: before a run of letters and signs with the blank
that leads it, and around other white space.  So the ids of the chunks, in order, are those of the text.
"""

from __future__ import annotations

import hashlib
import json
import re

import numpy as np
import regex
import tiktoken

from .common import process_cache
from .word_bpe import byte_letters

#: Chunks that a task remembers at once, and the longest worth remembering.
REMEMBER, REMEMBER_CHARS = 150_000, 80

#: White space as the library has it, which is not Python's: x1C to x1F are none.
BLANK = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"

#: The cuts.
CHUNKS = re.compile(f" ?[^{BLANK}]+|[{BLANK}]+(?![^{BLANK}])|[{BLANK}]+").findall

#: A run of white space is one piece; from this length on it is merged as such, since a pattern over it could overflow.
LONG_RUN = 64
BLANKS_ALONE = re.compile(f"[{BLANK}]+").fullmatch

#: Fixed value: the pre-tokenisation pattern of the public byte-level vocabularies.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


class ByteTokens(dict):
    """Chunk to its ids, as little-endian 32-bit bytes; what is missing is encoded."""

    def __init__(self, data: bytes) -> None:
        spec = json.loads(data)
        back = {c: b for b, c in enumerate(byte_letters())}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        ranks = {bytes(map(back.__getitem__, t)): i for t, i in spec["model"]["vocab"].items() if t not in self.special}
        self.encoding = tiktoken.Encoding("file", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.cut = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")").split

    def fresh(self, chunk: str) -> bytes:
        run = len(chunk) >= LONG_RUN and chunk[1] <= "\u3000" and BLANKS_ALONE(chunk)
        return np.array(self.encoding._encode_single_piece(chunk) if run else self.encoding.encode_ordinary(chunk), "<u4").tobytes()

    def __missing__(self, chunk: str) -> bytes:
        got = self.fresh(chunk)
        if len(chunk) <= REMEMBER_CHARS:
            if len(self) > REMEMBER:
                self.clear()
            self[chunk] = got
        return got

    def plain(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, CHUNKS(text)))

    def ids(self, text: str) -> bytes:
        """Ids of a whole text, four bytes each; special tokens of the file are found in it, as the library does."""
        if any(s in text for s in self.special):
            return b"".join(np.array([self.special[p]], "<u4").tobytes() if i % 2 else self.plain(p) for i, p in enumerate(self.cut(text)))
        return self.plain(text)


def load_tokens(data: bytes) -> ByteTokens:
    return process_cache(("byte_tokens", hashlib.sha256(data).hexdigest()), lambda: ByteTokens(data))
