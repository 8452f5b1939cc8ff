"""BPE encoding and decoding with contiguous rank arrays.

A short word is a row of symbols with the ranks of its adjacent pairs.  The minimum of the ranks is found by a scan, the
boundary there is deleted, and the two neighbouring ranks are refreshed, until no pair has a rank.  Many words go through
these steps together, as the rows of one array.  A word beyond SHORT symbols is merged with a heap instead, which gives
the same result in n log n.  Each task keeps what it found for the words it has met.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import process_cache, text_or_empty, tidied

#: Symbols of the longest word that is merged in an array.
SHORT = 64

#: Chunks that a generation of a worker's memory holds, and the longest chunk worth remembering.
REMEMBER, REMEMBER_CHARS = 150_000, 80

NO_RANK = np.int32(2**31 - 1)


def byte_letters() -> list[str]:
    """The letter that stands for each byte: itself where it prints, else one of those from 256 on."""
    prints = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    return [chr(b) if b in prints else chr(next(rest)) for b in range(256)]


class WordBpe:
    """The model of a tokenizer file with word ends, pre-tokenised by its own pattern."""

    def __init__(self, data: bytes) -> None:
        spec = json.loads(data)
        model, self.end = spec["model"], spec["model"]["end_of_word_suffix"]
        self.vocab: dict[str, int] = model["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if "pattern" in p)
        self.words = regex.compile(pattern.replace(r"\s", r"\p{White_Space}"), regex.V1).findall
        self.letters = byte_letters()
        self.digits = {i: str(i) for i in self.token}
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        for r, (a, b) in enumerate(merges):
            self.rank.setdefault((self.vocab[a], self.vocab[b]), (r, self.vocab[a + b]))
        codes = np.array([(a << 32) | b for a, b in self.rank], np.int64)
        order = np.argsort(codes)
        self.codes = codes[order]
        self.ranks, self.merged = (np.array([v[i] for v in self.rank.values()], np.int32)[order] for i in (0, 1))
        self.first = np.array([self.vocab[x] for x in self.letters], np.int32)
        self.last = np.array([self.vocab[x + self.end] for x in self.letters], np.int32)

    def pair_ranks(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        code = (a.astype(np.int64) << 32) | b
        at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
        hit = self.codes[at] == code
        return np.where(hit, self.ranks[at], NO_RANK), self.merged[at]

    def merge_rows(self, flat: np.ndarray, start: np.ndarray, size: np.ndarray, width: int) -> list[list[int]]:
        """Words of `width` symbols at most, merged side by side; each is `size` symbols of `flat` from `start`."""
        n, sizes = len(size), size.copy()
        part = np.zeros((n, width + 1), np.int32)
        part[:, :width] = flat[np.minimum(start[:, None] + np.arange(width), len(flat) - 1)]
        rank = np.full((n, width + 1), NO_RANK, np.int32)
        made = np.zeros((n, width + 1), np.int32)
        inside = np.arange(width) < size[:, None] - 1
        rank[:, :width][inside], made[:, :width][inside] = self.pair_ranks(part[:, :width][inside], part[:, 1:][inside])
        done = np.zeros((n, width), np.int32)
        live = np.arange(n)
        while len(live):
            at = rank.argmin(axis=1)
            row = np.arange(len(live))
            stop = rank[row, at] == NO_RANK
            if stop.any():
                done[live[stop]], sizes[live[stop]] = part[stop, :width], size[stop]
                go = ~stop
                live, size, part, rank, made, at = live[go], size[go], part[go], rank[go], made[go], at[go]
                if not len(live):
                    break
                row = np.arange(len(live))
            part[row, at] = made[row, at]
            # the boundary after `at` goes: what follows moves one place down
            take = np.arange(width) + (np.arange(width) > at[:, None])
            part[:, :width] = np.take_along_axis(part, take, 1)
            keep = np.arange(width) + (np.arange(width) >= at[:, None])
            rank[:, :width], made[:, :width] = np.take_along_axis(rank, keep, 1), np.take_along_axis(made, keep, 1)
            size -= 1
            left, right = at > 0, at < size - 1
            r, a = row[left], at[left] - 1
            rank[r, a], made[r, a] = self.pair_ranks(part[r, a], part[r, a + 1])
            r, a = row[right], at[right]
            rank[r, a], made[r, a] = self.pair_ranks(part[r, a], part[r, a + 1])
            r, a = row[~right], at[~right]
            rank[r, a] = NO_RANK
        return [row[:k] for row, k in zip(done.tolist(), sizes.tolist())]

    def merge_long(self, ids: list[int]) -> list[int]:
        """The same merges by a heap of pairs over a linked list."""
        before, after = [*range(-1, len(ids) - 1)], [*range(1, len(ids) + 1)]
        heap: list[tuple[int, int, int, int]] = []

        def offer(i: int) -> None:
            j = after[i]
            if j < len(ids) and (found := self.rank.get((ids[i], ids[j]))):
                heapq.heappush(heap, (found[0], i, ids[i], ids[j]))

        for i in range(len(ids) - 1):
            offer(i)
        gone = bytearray(len(ids) + 1)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            if gone[i] or ids[i] != a or (j := after[i]) >= len(ids) or ids[j] != b:
                continue
            ids[i] = self.rank[a, b][1]
            gone[j] = 1
            after[i] = after[j]
            if after[j] < len(ids):
                before[after[j]] = i
            offer(i)
            if before[i] >= 0:
                offer(before[i])
        return [x for x, g in zip(ids, gone) if not g]

    def encode_words(self, words: list[str]) -> list[list[int]]:
        data = [w.encode("utf-8", "replace") for w in words]
        size = np.fromiter(map(len, data), np.int64, len(data))
        buffer = np.frombuffer(b"".join(data), np.uint8)
        last = np.cumsum(size) - 1
        flat = self.first[buffer]
        flat[last] = self.last[buffer[last]]
        start = last + 1 - size
        out: list[list[int] | None] = [None] * len(words)
        for i in np.flatnonzero(size > SHORT):
            out[i] = self.merge_long(flat[start[i] : start[i] + size[i]].tolist())
        for low, width in ((0, 6), (6, 10), (10, 14), (14, 20), (20, 32), (32, SHORT)):
            same = np.flatnonzero((size > low) & (size <= width))
            for k in range(0, len(same), 20_000):
                some = same[k : k + 20_000]
                for i, ids in zip(some.tolist(), self.merge_rows(flat, start[some], size[some], width)):
                    out[i] = ids
        return out


#: These count as white space for str.split() but not for the pattern; the capital sigma is lowered without its context.
ODD = re.compile("[\x1c-\x1fΣ]")


def chunks_of(model: WordBpe, text: str) -> list[str]:
    """Pieces of a lower-cased text that can be encoded one by one."""
    if not text.isascii() and not unicodedata.is_normalized("NFC", text):
        text = unicodedata.normalize("NFC", text)
    if ODD.search(text):
        return model.words("".join("σ" if c == "Σ" else c.lower() for c in text))
    return text.lower().split()


class Memory:
    """What a worker knows of chunks, in two generations: the older one goes when the younger is full."""

    def __init__(self, room: int = REMEMBER) -> None:
        self.room, self.young, self.old = room, {}, {}

    def missing(self, chunks: set[str]) -> list[str]:
        if len(self.young) > self.room:
            self.old, self.young = self.young, {}
        young, old, out = self.young, self.old, []
        for c in chunks:
            if c not in young:
                if (got := old.get(c)) is None:
                    out.append(c)
                else:
                    young[c] = got
        return out


def encode_texts(model: WordBpe, texts: list[str], memory: Memory) -> list[tuple[int, str, str]]:
    """(number of ids, ids as text, decoded text) of each; `memory` grows by the chunks met."""
    cut = regex.compile("(" + "|".join(map(regex.escape, model.special)) + ")").split if model.special else None
    split = []
    for t in texts:
        if model.special and any(s in t for s in model.special):
            split.append([x for i, p in enumerate(cut(t)) for x in ([p] if i % 2 else chunks_of(model, p))])
        else:
            split.append(chunks_of(model, t))
    new = memory.missing(set().union(*split))
    seen = memory.young
    seen.update({s: (str(i), s, 1) for s, i in model.special.items()})
    words = {c: model.words(c) for c in new if c not in model.special}
    fresh = list({w for ws in words.values() for w in ws})
    ids = dict(zip(fresh, model.encode_words(fresh))) if fresh else {}
    token, digits = model.token, model.digits
    for c, ws in words.items():
        flat = ids[ws[0]] if len(ws) == 1 else [i for w in ws for i in ids[w]]
        seen[c] = (" ".join([digits[i] for i in flat]), " ".join([token[i] for i in flat]), len(flat))
    out = []
    for chunks in split:
        got = [g for g in map(seen.__getitem__, chunks) if g[2]]
        out.append((sum([g[2] for g in got]), " ".join([g[0] for g in got]), " ".join([g[1] for g in got])))
    for c in new:
        if len(c) > REMEMBER_CHARS:
            del seen[c]
    return out


def load_model(data: bytes) -> tuple[WordBpe, Memory]:
    return process_cache(("word_bpe", hashlib.sha256(data).hexdigest()), lambda: (WordBpe(data), Memory()))


def blocks(texts: list, chars: int = 4_000_000) -> Iterator[slice]:
    """Runs of texts of bounded size, so that long texts don't add up."""
    start = size = 0
    for i, t in enumerate(texts):
        if size and size + len(t) > chars:
            yield slice(start, i)
            start, size = i, 0
        size += len(t)
    if start < len(texts):
        yield slice(start, len(texts))


def encoded(docs: DataFrame, tokenizer_file: str) -> DataFrame:
    """doc_id, n_tokens, ids (decimal, joined by a space), decoded: every whole text of `docs` (doc_id, text).

    A null text is empty; an empty text has no ids, an empty `ids` and an empty `decoded`.  Special tokens of the file are
    found in texts, as the library does.  The file is read by the driver and broadcast: its size is fixed, a few MB.
    """
    sc = docs.sparkSession.sparkContext
    with open(tokenizer_file, "rb") as f:
        data = sc.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, seen = load_model(data.value)
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for part in blocks(texts):
                rows = encode_texts(model, texts[part], seen)
                n, ids, decoded = zip(*rows)
                yield pa.record_batch([batch.column(0)[part], pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())], ["doc_id", "n_tokens", "ids", "decoded"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", text_or_empty().alias("_text")).mapInArrow(tidied(run), f"doc_id {kind}, n_tokens bigint, ids string, decoded string")


def digests(docs: DataFrame, tokenizer_file: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: as `encoded`, hashed where it is made."""
    sc = docs.sparkSession.sparkContext
    with open(tokenizer_file, "rb") as f:
        data = sc.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, seen = load_model(data.value)
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for part in blocks(texts):
                n, ids, decoded = zip(*((n, sha(i), sha(d)) for n, i, d in encode_texts(model, texts[part], seen)))
                yield pa.record_batch([batch.column(0)[part], pa.array(n, pa.int64()), pa.array(ids), pa.array(decoded)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", text_or_empty().alias("_text")).mapInArrow(tidied(run), f"doc_id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string")


def decode_ids(model: WordBpe, ids: str) -> str:
    """Tokens joined by a space, as the library decodes a file without a decoder."""
    return " ".join(model.token[int(i)] for i in ids.split())
