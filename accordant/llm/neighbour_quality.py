"""Quality by nearest-neighbour voting in a latent-semantic space.

The terms of a text are the trigrams of its characters' classes (letters, capitals, digits, blanks, marks, ...), its words
that come again within a few words, and its words themselves, hashed: how a text is written, in any language, and of what.
Labelled rows, a bounded sample, give term weights and a truncated decomposition.  Their latent vectors are broadcast, every
document is compared with all of them in blocks of exact cosine products, and the nearest ones vote with their similarities.
"""

from __future__ import annotations

import operator
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bag_minhash import WordHashes
from .common import Sent, text_or_empty, tidied
from .word_bpe import blocks

#: Labelled rows that are learnt from, at most: a sample by a hash of the id.  This bounds the model and its broadcast.
MAX_LABELLED = 3_000

#: Latent dimensions, neighbours that vote, and labelled rows that a term must be in.
DIMENSIONS, NEIGHBOURS, MIN_ROWS = 48, 5, 3

CLASSES = 12
TRIGRAMS = CLASSES**3

#: Distances at which a word that comes again is a term.
AGAIN = (1, 2, 3, 4)

#: Terms that words are hashed to, in lower case, and their share of the length of a text's vector.
WORDS, WORD_SHARE = 1024, 0.3
STYLE = TRIGRAMS + len(AGAIN)
TERMS = STYLE + WORDS


def _class_table() -> np.ndarray:
    table = np.full(256, 10, np.uint16)
    for at, chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t\r\v\f", b"\n", b".", b",;:", b"!?", b"#*$%&<>", b"|")):
        table[np.frombuffer(chars, np.uint8)] = at
    table[128:] = 11
    return table


def term_counts(texts: list[str], known: WordHashes | None = None) -> np.ndarray:
    """Counts of TERMS terms, a row a text; `known` remembers the hashes of words."""
    known = WordHashes() if known is None else known
    data = [t.encode("utf-8", "replace") for t in texts]
    size = np.fromiter(map(len, data), np.int64, len(data))
    kind = _class_table()[np.frombuffer(b"".join(data), np.uint8)]
    out = np.zeros((len(texts), TERMS), np.float32)
    if len(kind) > 2:
        code = np.full(len(kind), -1, np.int32)
        code[:-2] = (kind[:-2] * CLASSES + kind[1:-1]) * CLASSES + kind[2:]
        ends = np.cumsum(size)
        for back in (1, 2):  # windows that would reach into the next text
            code[(ends - back)[size >= back]] = -1
        inside = code >= 0
        row = np.repeat(np.arange(len(data), dtype=np.int64), size)[inside]
        flat = np.bincount(row * TRIGRAMS + code[inside], minlength=len(data) * TRIGRAMS)
        out[:, :TRIGRAMS] = flat.reshape(len(data), TRIGRAMS)
    for i, t in enumerate(texts):
        words = t.split()
        out[i, TRIGRAMS:STYLE] = [sum(map(operator.eq, words, words[d:])) for d in AGAIN]
        place = np.fromiter(map(known.__getitem__, t.lower().split()), np.uint64) % np.uint64(WORDS)
        out[i, STYLE:] = np.bincount(place.astype(np.int64), minlength=WORDS)
    return out


class Voter:
    """Term weights, latent axes, and the labelled rows' vectors and labels."""

    def __init__(self, counts: np.ndarray, labels: np.ndarray, dimensions: int = DIMENSIONS, neighbours: int = NEIGHBOURS) -> None:
        self.labels, self.neighbours = labels.astype(np.float64), neighbours
        seen = (counts > 0).sum(axis=0)
        self.terms = np.flatnonzero(seen >= min(MIN_ROWS, len(labels)))
        self.idf = (np.log((1 + len(labels)) / (1 + seen[self.terms])) + 1).astype(np.float32)
        x = self.weighted(counts)
        _, vectors = np.linalg.eigh((x.T @ x).astype(np.float64))
        self.axes = vectors[:, ::-1][:, :dimensions].astype(np.float32)
        self.known = self.latent(counts)
        self.prior = float(self.labels.mean())

    def weighted(self, counts: np.ndarray) -> np.ndarray:
        x, style = np.log1p(counts[:, self.terms]) * self.idf, self.terms < STYLE
        return _unit(np.hstack([_unit(x[:, style]), WORD_SHARE * _unit(x[:, ~style])]))

    def latent(self, counts: np.ndarray) -> np.ndarray:
        return _unit(self.weighted(counts) @ self.axes)

    def scores(self, counts: np.ndarray, block: int = 512) -> np.ndarray:
        """Share of label 1 in the votes; the prior where no neighbour is similar at all, as for an empty text."""
        out, k = np.full(len(counts), self.prior), min(self.neighbours, len(self.labels))
        for at in range(0, len(counts), block):
            cosine = self.latent(counts[at : at + block]) @ self.known.T
            near = np.argpartition(-cosine, k - 1, axis=1)[:, :k]
            vote = np.maximum(np.take_along_axis(cosine, near, 1), 0).astype(np.float64)
            total = vote.sum(axis=1)
            some = total > 0
            out[at : at + block][some] = (vote * self.labels[near]).sum(axis=1)[some] / total[some]
        return np.clip(out, 0.0, 1.0)


def _unit(x: np.ndarray) -> np.ndarray:
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    return np.divide(x, norm, out=np.zeros_like(x), where=norm > 0)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, usable: Column, bound: int = MAX_LABELLED) -> tuple[np.ndarray, np.ndarray]:
    """Term counts and labels of at most `bound` labelled rows, chosen by a hash of their ids; the rest is not read."""
    rows = labels.where(usable & F.col(label).isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", F.col(label).cast("int").alias("_label"))
    some = rows.orderBy(F.xxhash64("doc_id"), "doc_id", "_label").limit(bound).dropDuplicates(["doc_id"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for part in blocks(texts):
                counts = term_counts(texts[part]).astype("<u4")
                yield pa.record_batch([batch.column(0)[part], pa.array([zlib.compress(c.tobytes(), 1) for c in counts], pa.binary())], ["label", "counts"])

    found = docs.select("doc_id", text_or_empty().alias("_text")).join(F.broadcast(some), "doc_id").select("_label", "_text").mapInArrow(tidied(run), "label int, counts binary").collect()
    # rows of a repeated id come in any order: fix it, so that retries learn the same
    found = sorted((bytes(r["counts"]), r["label"]) for r in found)
    counts = np.array([np.frombuffer(zlib.decompress(c), "<u4") for c, _ in found], np.float32).reshape(-1, TERMS)
    return counts, np.array([x for _, x in found], np.int64)


def scored(docs: DataFrame, labels: DataFrame, label: str = "quality", usable: Column | None = None, threshold: float = 0.3, bound: int = MAX_LABELLED, keep_text: bool = True, names: tuple[str, str] = ("score", "predicted")) -> DataFrame:
    """`docs` with score (0 to 1, higher: label 1 likelier) and predicted (1 from `threshold` on); whole texts are read.

    `usable` says which rows of `labels` (doc_id, label) may be learnt from.  A null text counts as empty; an empty text
    gets the share of label 1.  Without any labelled row all scores are 0.5.  All columns of `docs` stay (the text only
    with `keep_text`), but those called as in `names`, the names of what is new, are replaced.
    """
    counts, known = labelled_sample(docs, labels, label, F.lit(True) if usable is None else usable, bound)
    voter = Sent(docs.sparkSession, Voter(counts, known) if len(known) else None)
    kept = [c for c in docs.columns if c not in names and (keep_text or c != "text")]
    schema = docs.select(*kept).schema.add(names[0], "double").add(names[1], "integer")
    text_at = kept.index("text") if keep_text else len(kept)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, words = voter.get(), WordHashes()
        for batch in (b.slice(at, 500) for b in batches for at in range(0, b.num_rows, 500)):
            texts = [t or "" for t in batch.column(text_at).to_pylist()]
            for part in blocks(texts):
                score = model.scores(term_counts(texts[part], words)) if model else np.full(len(texts[part]), 0.5)
                rows = batch.slice(part.start, part.stop - part.start)
                yield pa.record_batch([*rows.columns[: len(kept)], pa.array(score), pa.array((score >= threshold).astype(np.int32))], [*kept, *names])

    return docs.select(*kept, *([] if keep_text else ["text"])).mapInArrow(tidied(run), schema)


def held_out(modulus: int, remainder: int) -> Column:
    """Rows that the crc of their id, as text (a null id: empty), sets aside."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % modulus == remainder
