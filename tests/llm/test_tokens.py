"""Tokenizers against the library; packing against its laws; the histogram against a direct count."""

import os
import random
import zlib

import numpy as np
import pytest

os.environ["TOKENIZERS_PARALLELISM"] = "false"
from tokenizers import Tokenizer  # noqa: E402

from accordant.llm import byte_tokens, packing, token_histogram, word_bpe  # noqa: E402
from accordant.llm.queries import tokenizer_path  # noqa: E402

ALPHABET = "abcdefgh  \n\t'sTREÉéßΣςİıſ漢字数١٢½²!?.,;-_|#<> \u0085​\x1c\x1féåẞ\U0001f600"
WORD, BYTE = tokenizer_path("word_bpe_49k.json"), tokenizer_path("byte_bpe_50k.json")


def library(path):
    t = Tokenizer.from_file(path)
    t.no_padding()
    t.no_truncation()
    return t


def texts(n=1500):
    rnd = random.Random(1)
    some = ["".join(rnd.choice(ALPHABET) for _ in range(rnd.randint(0, 60))) for _ in range(n)]
    return [*some, "", "<|endoftext|>", "a <|startoftext|>b<|endoftext|>", "x" * 5000, "ab" * 300, "don't I'LL we've <|endoftext|>'s", " \n\n a\r\n b"]


def test_word_bpe_is_the_library():
    lib = library(WORD)
    with open(WORD, "rb") as f:
        model = word_bpe.WordBpe(f.read())
    memory = word_bpe.Memory(room=200)  # forgets often
    for start in range(0, 1500, 250):
        part = texts()[start : start + 250] if start else texts()[-20:]
        for t, (n, ids, decoded) in zip(part, word_bpe.encode_texts(model, part, memory)):
            want = lib.encode(t, add_special_tokens=False).ids
            assert (n, ids) == (len(want), " ".join(map(str, want)))
            assert decoded == lib.decode(want, skip_special_tokens=False) == word_bpe.decode_ids(model, ids)


def test_long_and_short_words_merge_alike():
    with open(WORD, "rb") as f:
        model = word_bpe.WordBpe(f.read())
    rnd = random.Random(3)
    words = ["".join(rnd.choice("theaningor") for _ in range(rnd.randint(2, 60))) for _ in range(300)]
    for w, ids in zip(words, model.encode_words(words)):
        data = w.encode()
        assert model.merge_long([int(model.first[b]) for b in data[:-1]] + [int(model.last[data[-1]])]) == ids


def test_byte_tokens_are_the_library():
    lib = library(BYTE)
    with open(BYTE, "rb") as f:
        mine = byte_tokens.ByteTokens(f.read())
    for t in texts():
        assert np.frombuffer(mine.ids(t), "<u4").tolist() == lib.encode(t, add_special_tokens=False).ids


def test_encoding_of_edges(spark, corpus, edges):
    rows = {r["doc_id"]: r for r in word_bpe.encoded(corpus(edges), WORD).collect()}
    lib = library(WORD)
    for i, t in enumerate(edges):
        want = lib.encode(t or "", add_special_tokens=False).ids
        assert rows[i]["n_tokens"] == len(want) and rows[i]["ids"] == " ".join(map(str, want))
    assert word_bpe.encoded(corpus(edges).limit(0), WORD).count() == 0


def check_packing(docs, rows, capacity=1024):
    lib = library(BYTE)
    ids = {i: np.array([*lib.encode(t or "", add_special_tokens=False).ids, 0], "<u4") for i, t in enumerate(docs)}
    pieces, bins = {i: [] for i in ids}, {}
    for r in rows:
        x = ids[r["doc_id"]]
        assert r["doc_tokens"] == len(x)
        assert zlib.crc32(x[r["start"] : r["start"] + r["length"]].tobytes()) == r["ids_crc32"]
        pieces[r["doc_id"]].append((r["start"], r["length"]))
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for i, x in ids.items():
        at = 0
        for start, length in sorted(pieces[i]):
            assert start == at
            at += length
        assert at == len(x)
    pad = total = 0
    for b in bins.values():
        at = 0
        for offset, length in sorted(b):
            assert offset == at
            at += length
        assert at <= capacity
        total += at
        pad += 0 if at & (at - 1) == 0 else capacity - at
    return pad / total


def cut_needlessly(rows, capacity=1024):
    """Share of the documents that fit a sequence but are cut."""
    fit = [r for r in rows if r["doc_tokens"] <= capacity]
    return len({r["doc_id"] for r in fit if r["length"] < r["doc_tokens"]}) / len({r["doc_id"] for r in fit})


def test_packing(corpus, edges):
    rnd = random.Random(4)
    docs = [*edges, *(" ".join(rnd.choice(["the", "of", "thing", "andor", "x"]) for _ in range(rnd.randint(0, 900))) for _ in range(600))]
    rows = packing.packed(corpus(docs), BYTE).collect()
    assert check_packing(docs, rows) == 0
    assert cut_needlessly(rows) < 0.45
    docs = [*edges, *(" ".join(rnd.choice(["the", "of", "thing"]) for _ in range(int(rnd.paretovariate(0.7) * 60) % 9000)) for _ in range(2000))]
    rows = packing.packed(corpus(docs), BYTE).collect()
    assert check_packing(docs, rows) == 0
    assert cut_needlessly(rows) < 0.1
    assert packing.packed(corpus(docs).limit(0), BYTE).count() == 0


def test_bins_hold_a_fixed_number_of_documents_of_a_class():
    """Without long documents every bin that is not given up has its class's number of whole documents."""
    packer, rnd = packing.Packer(), random.Random(5)
    for i in range(3000):
        packer.take(i, memoryview(bytes(4 * rnd.randint(1, 1024))))
    for pieces in packer.done:
        assert sum(len(p[3]) for p in pieces) == 4096
        whole = [p[2] for p in pieces if len(p[3]) == 4 * p[2]]
        assert any(sum(1024 // n == j for n in whole) >= j for j in {1024 // n for n in whole})


@pytest.mark.parametrize("n", [1, 63, 64, 65, 511, 512, 1023, 1024, 1025, 5000])
def test_cuts_of_what_is_left(n):
    lengths = packing.power_lengths(n)
    assert sum(lengths) == n and all(0 < x <= 1024 and x & (x - 1) == 0 for x in lengths)


@pytest.mark.parametrize("text", [" " * 10**6, "\n" * 10**6, "a" + " \n\t" * 300_000 + "b  c", "x" * 10**6, "\x1c" * 300_000 + " " * 300_000 + "\x1d y", " \u3000" * 200_000 + "z"])
def test_long_runs_are_encoded_as_the_library_does(text):
    with open(BYTE, "rb") as f:
        mine = byte_tokens.ByteTokens(f.read())
    assert np.frombuffer(mine.ids(text), "<u4").tolist() == library(BYTE).encode(text, add_special_tokens=False).ids


def test_histogram(corpus, edges):
    lib = library(BYTE)
    docs = [*edges, *("word " * k for k in range(40)), *("the cat " * 700 for _ in range(3))]
    want = [len(lib.encode(t or "", add_special_tokens=False).ids) for t in docs]
    hist = token_histogram.length_histogram(token_histogram.token_lengths(corpus(docs), BYTE))
    rows = {r["n_tokens"]: r for r in hist.collect()}
    assert sorted(rows) == sorted(set(want))
    for n, r in rows.items():
        assert r["docs"] == want.count(n)
        assert r["docs_from"] == sum(x >= n for x in want) and r["tokens_from"] == sum(x for x in want if x >= n)
        assert r["truncated"] == sum(min(x, n) for x in want)
        assert r["quantile"] == pytest.approx(sum(x <= n for x in want) / len(want))
    for limit in (0, 7, 1000, 10**6):
        assert token_histogram.truncated_total(hist, limit).first()[0] == sum(min(x, limit) for x in want)
    assert token_histogram.length_quantile(hist, 0.5).first()[0] == sorted(want)[(len(want) - 1) // 2]
    assert token_histogram.length_histogram(token_histogram.token_lengths(corpus(docs).limit(0), BYTE)).count() == 0
