"""Harmonic packing: reciprocal-capacity classes, bins of a fixed number of documents, filled by each worker alone.

A document of length n that fits a sequence is of class j = capacity // n and stays whole; j documents of a class make a
bin.  What a bin then lacks is filled by cutting other documents: those too long for a sequence, which have to be cut
anyway, and, when there are none, the documents of a bin that is given up for it.  At the end a worker lays what is left
end to end; its last tokens are cut into sequences of powers of two, which need no padding.  So workers share nothing, there
is no shuffle, nothing is padded, and few documents are cut that need not be.
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .byte_tokens import load_tokens
from .common import text_or_empty, tidied

CAPACITY = 1024

#: Bins that wait for filling in a worker, and tokens of cut documents that wait to fill them.
WAITING_BINS, WAITING_TOKENS = 64, 1 << 20

#: Rows that a worker sends on at once.
SEND = 20_000

#: A piece: document, place of its first token, tokens of the document, and the ids (four bytes each).
Piece = tuple[object, int, int, memoryview]


def power_lengths(n: int, capacity: int = CAPACITY) -> list[int]:
    """`n` tokens as whole sequences and powers of two, the long ones first."""
    out = [capacity] * (n // capacity)
    return out + [1 << k for k in range(capacity.bit_length(), -1, -1) if n % capacity >> k & 1]


class Packer:
    """One worker's bins.  `take` a document, then `done` bins are those that are full; `close` ends."""

    def __init__(self, capacity: int = CAPACITY) -> None:
        self.capacity, self.done = capacity, []
        self.open: dict[int, list[Piece]] = {}  # by class
        self.lacking: deque[list[Piece]] = deque()
        self.filling: deque[Piece] = deque()
        self.filling_tokens = 0

    def take(self, doc, ids: memoryview) -> None:
        n = len(ids) // 4
        if n > self.capacity:
            self._pour((doc, 0, n, ids))
        else:
            j = self.capacity // n
            waiting = self.open.setdefault(j, [])
            waiting.append((doc, 0, n, ids))
            if len(waiting) == j:
                self._settle(self.open.pop(j))
        while len(self.lacking) > WAITING_BINS:  # give a bin up: its documents fill others
            for piece in self.lacking.popleft():
                self._pour(piece)
            self._fill()
        while self.filling_tokens > WAITING_TOKENS:
            self.done.append(self._drawn(self.capacity))

    def _settle(self, pieces: list[Piece]) -> None:
        if sum(len(p[3]) for p in pieces) == 4 * self.capacity:
            self.done.append(pieces)
        else:
            self.lacking.append(pieces)
            self._fill()

    def _pour(self, piece: Piece) -> None:
        self.filling.append(piece)
        self.filling_tokens += len(piece[3]) // 4

    def _drawn(self, n: int) -> list[Piece]:
        """Pieces of the next `n` tokens of what fills."""
        out = []
        self.filling_tokens -= n
        while n:
            doc, at, size, ids = self.filling.popleft()
            k = min(n, len(ids) // 4)
            out.append((doc, at, size, ids[: 4 * k]))
            if 4 * k < len(ids):
                self.filling.appendleft((doc, at + k, size, ids[4 * k :]))
            n -= k
        return out

    def _fill(self) -> None:
        while self.lacking:
            gap = self.capacity - sum(len(p[3]) for p in self.lacking[0]) // 4
            if gap > self.filling_tokens:
                return
            self.done.append(self.lacking.popleft() + self._drawn(gap))

    def close(self) -> None:
        """All that is left, end to end; the short documents last, so that few of them are cut."""
        left = [p for pieces in [*self.lacking, *self.open.values()] for p in pieces]
        self.lacking.clear(), self.open.clear()
        for piece in sorted(left, key=lambda p: -p[2]):
            self._pour(piece)
        for n in power_lengths(self.filling_tokens, self.capacity):
            self.done.append(self._drawn(n))


def packed(docs: DataFrame, tokenizer_file: str, end_id: int = 0, capacity: int = CAPACITY) -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Each document (doc_id, text) is its ids and `end_id`, so a null or empty text is one token, however long a text or a run
    in it is.  Every id lies in one piece.  Repeated rows are packed each.  `capacity` is a power of two.  Sequences are full,
    or have a power of two of tokens.  Their ids are unique, not gapless; an empty table gives no rows.
    """
    with open(tokenizer_file, "rb") as f:
        data = docs.sparkSession.sparkContext.broadcast(f.read())
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens, worker = load_tokens(data.value), TaskContext.get().partitionId()
        end, made, kind = np.array([end_id], "<u4").tobytes(), 0, pa.int64()
        packer, rows = Packer(capacity), []

        def collect() -> None:
            nonlocal made
            for pieces in packer.done:
                at = 0
                for doc, start, size, ids in pieces:
                    rows.append((doc, start, len(ids) // 4, zlib.crc32(ids), size, (worker << 32) | made, at))
                    at += len(ids) // 4
                made += 1
            packer.done.clear()

        def send() -> pa.RecordBatch:
            out = pa.record_batch([pa.array(c, pa.int64() if i else kind) for i, c in enumerate(zip(*rows))], names)
            rows.clear()
            return out

        for batch in batches:
            kind = batch.schema.field(0).type
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                packer.take(doc, memoryview(tokens.ids(text.as_py()) + end))
                collect()
                if len(rows) >= SEND:
                    yield send()
        packer.close()
        collect()
        if rows:
            yield send()

    schema = docs.select("doc_id").schema
    for name in names[1:]:
        schema = schema.add(name, "long")
    return docs.select("doc_id", text_or_empty().alias("_text")).mapInArrow(tidied(run), schema)
