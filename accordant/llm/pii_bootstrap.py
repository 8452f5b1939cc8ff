"""Personal data: base patterns of four kinds, and a bootstrapped search for identifiers that they miss.

Seeds are the base matches, and strings that have the shape of a key or token.  A seed induces lexical patterns: the one,
two or three words before it, the one or two after it, and a name glued to it by = or :.  Patterns and what fills them form a
graph, whose edges are counted over all documents.  Confidence runs over it in rounds: a pattern is as good as the share of
what fills it, in the whole corpus, that is known, and a filler is as good as its best pattern.  Patterns that end above the
bar discover the identifiers that stand in them.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, text_or_empty, tidied

#: The base patterns and their kinds, in order.
KINDS = ("email", "ip", "card", "phone")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]+")
IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

#: The kind of what contexts discover.
FOUND = "context"

#: Fixed value: the shape of a key or token.  It is a seed, and no base kind: it counts only where a pattern holds it.
SECRET = re.compile(r"(?=[A-Za-z]*[0-9])(?=[0-9]*[A-Za-z])[0-9A-Za-z]{32,}")

#: Words before and after that a pattern has at most.
BEFORE, AFTER = 3, 2

#: A pattern longer than this goes by its digest.
PLAIN_CHARS = 64

#: A context needs so many distinct seeds, and at least this share of all edges of seeds (so there are at most 1 / MIN_SHARE).
MIN_SEEDS, MIN_SHARE = 5, 1e-5

#: Rounds over the graph, and the bar for a context and for a filler.
ROUNDS, BAR = 3, 0.8

SIGNS = re.compile(r"[0-9@]")
TOKEN = re.compile(r"[^\x20\x09-\x0D]+")
GLUE = re.compile(r"[A-Za-z_][A-Za-z0-9_.-]*[=:](?=.)")
EDGES = "\"'`()[]{}<>.,;:!?"


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """From each @ on: the run of local characters before it, from the last match on, and the domain after it."""
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and LOCAL.match(text, start - 1, start):
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            yield start, m.end()
            free = m.end()
        else:
            free = at + 1
        at = text.find("@", free)


def _octets(match: str) -> bool:
    return all(len(p := part.lstrip("0")) <= 3 and int(p or "0") <= 255 for part in match.split("."))


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by kind and then by start; leftmost and non-overlapping for each kind."""
    out = [("email", a, b) for a, b in _emails(text)] if "@" in text else []
    if not re.search("[0-9]", text):
        return out
    if "." in text:
        out += [("ip", m.start(), m.end()) for m in IP.finditer(text) if _octets(m.group())]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = re.sub(r"[\x20-]", "", m.group())
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15]
    return out


def pattern(side: str, words: list[str]) -> str:
    """The name of a pattern: its side, the number of its words, and they, or their digest where they are long."""
    text = " ".join(words)
    if len(text) > PLAIN_CHARS:
        text = "#" + hashlib.blake2b(text.encode("utf-8", "replace"), digest_size=16).hexdigest()
    return f"{side}{len(words)}:{text}"


def fillers(text: str, base: list[tuple[str, int, int]]) -> Iterator[tuple[list[str], int, int, bool]]:
    """(patterns, start, end, seed): seeds, and other tokens with a digit or @ that touch no base match, each with its patterns.

    Base matches in the same tokens share these tokens' neighbours.
    """
    if not SIGNS.search(text):
        return
    spans = [m.span() for m in TOKEN.finditer(text)]
    taken = sorted((a, b) for _, a, b in base)
    at = 0

    def around(first: int, last: int) -> list[str]:
        """Patterns of the tokens `first` to `last`."""
        words = [text[a:b].lower() for a, b in spans[max(0, first - BEFORE) : first]]
        more = [text[a:b].lower() for a, b in spans[last + 1 : last + 1 + AFTER]]
        return [pattern("L", words[-k:]) for k in range(1, len(words) + 1)] + [pattern("R", more[:k]) for k in range(1, len(more) + 1)]

    for i, (start, end) in enumerate(spans):
        while at < len(taken) and taken[at][1] <= start:
            at += 1
        if at < len(taken) and taken[at][0] < end:
            a, b = taken[at]
            if a >= start:  # it starts here; it may reach over several tokens
                last = i
                while last + 1 < len(spans) and spans[last + 1][0] < b:
                    last += 1
                glued = [pattern("G", [text[start:a].lower()])] if a > start and text[a - 1] in "=:" else []
                yield glued + around(i, last), a, b, True
        elif SIGNS.search(text, start, end):
            glued = GLUE.match(text, start, end)
            a, b = (glued.end() if glued else start), end
            while a < b and text[a] in EDGES:
                a += 1
            while b > a and text[b - 1] in EDGES:
                b -= 1
            if a < b:
                more = [pattern("G", [glued.group().lower()])] if glued else []
                yield more + around(i, i), a, b, SECRET.fullmatch(text, a, b) is not None


def _edge_rows(docs: DataFrame) -> DataFrame:
    """Edges of the graph with their counts: context, filler (a hash), seed, n."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            count: Counter = Counter()
            for t in batch.column(0):
                text = t.as_py()
                if SIGNS.search(text):
                    for contexts, a, b, seed in fillers(text, base_spans(text)):
                        name = hashlib.blake2b(text[a:b].encode("utf-8", "replace"), digest_size=12).digest()
                        for context in contexts:
                            count[context, name, seed] += 1
            if count:
                contexts, hashes, seeds = zip(*count)
                yield pa.record_batch([pa.array(contexts, pa.string()), pa.array(hashes, pa.binary()), pa.array(seeds, pa.bool_()), pa.array(count.values(), pa.int64())], ["context", "filler", "seed", "n"])

    rows = docs.select(text_or_empty().alias("_text")).mapInArrow(tidied(run), "context string, filler binary, seed boolean, n bigint")
    return rows.groupBy("context", "filler").agg(F.max("seed").alias("seed"), F.sum("n").alias("n"))


def _occurrences(docs: DataFrame, contexts: list[str]) -> DataFrame:
    """How often each context occurs in the corpus, whatever fills it, by the tokens that edges are made of."""
    wanted = docs.sparkSession.sparkContext.broadcast(frozenset(contexts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = wanted.value
        plain = {n.split(":", 1)[1] for n in names if n[1] == "1" and n[0] != "G"}
        sides = sorted({(n[0], int(n[1])) for n in names if n[0] != "G"})
        glued = any(n[0] == "G" for n in names)
        # a run of words is looked at only where its last one ends some pattern of as many words
        ends = {k: {n.rsplit(" ", 1)[-1] for n in names if n[0] != "G" and n[1] == str(k)} for k in range(2, BEFORE + 1)}
        digests = any(":#" in n for n in names)
        for batch in batches:
            count: Counter = Counter()
            for t in batch.column(0):
                text = t.as_py()
                tokens = [m.lower() for m in TOKEN.findall(text)]
                for w, n in Counter(tokens).items():
                    if w in plain or len(w) > PLAIN_CHARS:
                        for side in ("L", "R"):
                            name = pattern(side, [w])
                            if name in names:
                                count[name] += n
                    if glued and (m := GLUE.match(w)) and (name := pattern("G", [m.group()])) in names:
                        count[name] += n
                for k in sorted({k for _, k in sides if k > 1}):
                    for i in range(k - 1, len(tokens)):
                        if tokens[i] in ends[k] or digests:
                            for side in [s for s, size in sides if size == k]:
                                name = pattern(side, tokens[i - k + 1 : i + 1])
                                if name in names:
                                    count[name] += 1
            if count:
                yield pa.record_batch([pa.array(list(count), pa.string()), pa.array(count.values(), pa.int64())], ["context", "n"])

    return docs.select(text_or_empty().alias("_text")).mapInArrow(tidied(run), "context string, n bigint").groupBy("context").agg(F.sum("n").alias("total"))


def learn_contexts(docs: DataFrame, rounds: int = ROUNDS, bar: float = BAR, min_seeds: int = MIN_SEEDS) -> list[str]:
    """Patterns to trust, at most 1 / MIN_SHARE of them; `L2:token =` stands for the two words before."""
    edges = durable(_edge_rows(docs))
    seeds = edges.where("seed").count()
    enough = max(min_seeds, MIN_SHARE * seeds)
    hopeful = durable(edges.where("seed").groupBy("context").agg(F.count("*").alias("k")).where(F.col("k") >= enough).select("context"))
    names = [r["context"] for r in hopeful.collect()]
    if not names:
        return []
    # patterns are few by construction, so they are broadcast, and fillers of a frequent one stay where they are
    totals = durable(_occurrences(docs, names))
    graph = durable(edges.join(F.broadcast(totals), "context"))
    known = F.when(F.col("seed"), 1.0).otherwise(F.coalesce("belief", F.lit(0.0)))
    belief = graph.select("filler").limit(0).withColumn("belief", F.lit(0.0))

    def trusted(belief: DataFrame) -> DataFrame:
        share = F.sum(known * F.col("n")) / F.greatest(F.max("total"), F.sum("n"))
        return graph.join(belief, "filler", "left").groupBy("context").agg(share.alias("trust"))

    for _ in range(rounds):
        best = graph.where("not seed").join(F.broadcast(trusted(belief)), "context").groupBy("filler").agg(F.max("trust").alias("belief"))
        belief = durable(best.where(F.col("belief") >= bar))
    return sorted(r["context"] for r in trusted(belief).where(F.col("trust") >= bar).collect())


def all_spans(text: str, trusted: frozenset[str]) -> list[tuple[str, int, int]]:
    base = base_spans(text)
    if trusted:
        own = {(a, b) for _, a, b in base}
        base = base + [(FOUND, a, b) for contexts, a, b, _ in fillers(text, base) if (a, b) not in own and not trusted.isdisjoint(contexts)]
    return base


def spans(docs: DataFrame, trusted: list[str] | None = None) -> DataFrame:
    """doc_id, base and spans of each row of `docs` (doc_id, text): arrays of (kind, start, end), code points, end exclusive.

    `base` holds what the base patterns find; `spans` adds what trusted contexts discover, learnt from `docs` where not
    given.  A null or empty text has none; repeated rows are searched each; an empty table gives an empty result.
    """
    trusted = learn_contexts(docs) if trusted is None else trusted
    held = docs.sparkSession.sparkContext.broadcast(frozenset(trusted))
    span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        row = lambda ss: [{"kind": k, "start": a, "end": b} for k, a, b in ss]
        for batch in batches:
            found = [all_spans(t.as_py(), held.value) for t in batch.column(1)]
            yield pa.record_batch([batch.column(0), pa.array([row(s for s in f if s[0] != FOUND) for f in found], span), pa.array([row(f) for f in found], span)], ["doc_id", "base", "spans"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    one = "array<struct<kind:string,start:bigint,end:bigint>>"
    return docs.select("doc_id", text_or_empty().alias("_text")).mapInArrow(tidied(run), f"doc_id {kind}, base {one}, spans {one}")


def redacted(docs: DataFrame, trusted: list[str] | None = None) -> DataFrame:
    """`docs` with each span of its text replaced by its kind in brackets; overlapping spans become one.  Null stays null."""
    trusted = learn_contexts(docs) if trusted is None else trusted
    held = docs.sparkSession.sparkContext.broadcast(frozenset(trusted))
    at = docs.columns.index("text")

    def clean(text: str | None) -> str | None:
        if not text or not SIGNS.search(text) or not (found := all_spans(text, held.value)):
            return text
        out, end = [], 0
        for kind, a, b in sorted(found, key=lambda s: (s[1], -s[2])):
            if a >= end:
                out += [text[end:a], f"[{kind.upper()}]"]
            end = max(end, b)
        return "".join([*out, text[end:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pa.array([clean(t.as_py()) for t in batch.column(at)], pa.string())
            yield pa.record_batch([*batch.columns[:at], text, *batch.columns[at + 1 :]], batch.schema.names)

    return docs.withColumn("text", F.col("text").cast("string")).mapInArrow(tidied(run), docs.withColumn("text", F.col("text").cast("string")).schema)
