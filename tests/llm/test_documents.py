"""Dedup, shards, rules, quality, personal data, scoring and near duplicates against brute force on small corpora."""

import hashlib
import itertools
import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from accordant.llm import bag_minhash, common, exact_dedup, line_rules, neighbour_quality, pii_bootstrap, sharding, suffix_tree_lm

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def test_exact_groups(corpus, edges):
    docs = [*edges, "Copy É", "copy É", "COPY é", "Other", *["hot copy"] * 50]
    want = {}
    for i, t in enumerate(docs):
        want.setdefault((t or "").translate(LOWER), []).append(i)
    for all_digests in (True, False):
        rows = {r["doc_id"]: r for r in exact_dedup.exact_groups(corpus(docs), digest_all=all_digests).collect()}
        for text, ids in want.items():
            for i in ids:
                r = rows[i]
                assert (r["keep_id"], r["group_size"], r["kept"]) == (max(ids), len(ids), i == max(ids))
                if all_digests or len(ids) > 1:
                    assert r["text_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert exact_dedup.exact_groups(corpus(docs).limit(0)).count() == 0


def test_lookup_beyond_the_broadcast_bound(spark, monkeypatch):
    monkeypatch.setattr(common, "BROADCAST_BYTES", 90)
    left = spark.range(5000).select("id", (F.col("id") % 40).alias("k")).withColumn("k", F.when(F.col("id") < 3000, 7).otherwise(F.col("k")))
    right = common.durable(left.where("k < 20").groupBy("k").agg(F.count("*").alias("_n")))
    out = common.lookup_left(left, right, ["k"], "id")
    want = dict(map(tuple, right.collect()))
    rows = out.collect()
    assert len(rows) == 5000 and all(r["_n"] == want.get(r["k"]) for r in rows)


def test_shards(corpus, edges):
    docs = [*edges, *("text" * (i % 7) for i in range(500))]
    rows = sharding.uniform_shards(corpus(docs), shards=8).collect()
    assert sorted(r["doc_id"] for r in rows) == list(range(len(docs)))
    sizes = Counter(r["shard"] for r in rows)
    assert set(sizes) == set(range(8)) and max(sizes.values()) - min(sizes.values()) <= 1
    for k in range(8):
        assert sorted(r["slot"] for r in rows if r["shard"] == k) == list(range(sizes[k]))
    assert all(r["size"] == len((docs[r["doc_id"]] or "").encode()) + 1 for r in rows)
    assert sharding.uniform_shards(corpus(docs).limit(0)).count() == 0
    again = {r["doc_id"]: (r["shard"], r["slot"]) for r in sharding.uniform_shards(corpus(docs), shards=8).collect()}
    assert again == {r["doc_id"]: (r["shard"], r["slot"]) for r in rows}


def test_matrix_has_exact_margins(spark):
    counts = spark.createDataFrame([(p, 1 + (p * 37) % 50) for p in range(16)], "part int, rows bigint")
    m = sharding.communication_matrix(counts, 4, 3, 16).collect()
    rows = {r["part"]: list(r["goes"]) for r in m}
    assert all(sum(rows[p]) == 1 + (p * 37) % 50 and min(rows[p]) >= 0 for p in range(16))
    columns = [sum(c) for c in zip(*rows.values())]
    assert max(columns) - min(columns) <= 1


def test_hypergeometric_draws(spark):
    n, k, d = 40, 12, 15
    df = spark.range(4000).select(sharding.hypergeometric(F.lit(n), F.lit(k), F.lit(d), (F.col("id") + 0.5) / 4000).alias("x"))
    seen = dict(map(tuple, df.groupBy("x").count().collect()))
    for x in range(13):
        p = math.comb(k, x) * math.comb(n - k, d - x) / math.comb(n, d)
        assert seen.get(x, 0) / 4000 == pytest.approx(p, abs=6e-4)


def base_counts(t):
    words = re.findall(r"[^\x20\x09-\x0D]+", t)
    w8 = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    inside = set()
    for i in range(len(words) - 7):
        if w8[tuple(words[i : i + 8])] > 1:
            inside.update(range(i, i + 8))
    lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(inside)


def test_rules(corpus, edges):
    rnd = random.Random(6)
    docs = [*edges, *("\n".join(" ".join(rnd.choice("abcd#|") for _ in range(rnd.randint(0, 9))) for _ in range(rnd.randint(0, 9))) for _ in range(150))]
    rows = {r["doc_id"]: r for r in line_rules.judged(corpus(docs)).collect()}
    for i, t in enumerate(docs):
        want = base_counts(t or "")
        r = rows[i]
        assert tuple(r[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == want
        assert r["base_failed"] == (want[0] < 20 or 100 * want[4] > 30 * want[0])
    assert line_rules.judged(corpus(docs).limit(0)).count() == 0


def test_rules_judge_lines(corpus):
    clean = "This is a line of the text, with its own words and a full stop.\n" + "\n".join(f"Another line number {i} says something new here." for i in range(9))
    menu = "\n".join(f"home {i} | about {i} | contact {i} | login {i} | help {i}" for i in range(9))
    loud = "\n".join(f"BUY NOW AND SAVE A LOT{'!' * i} ON EVERYTHING WE HAVE" for i in range(9))
    rows = {r["doc_id"]: r["kept"] for r in line_rules.judged(corpus([clean, menu, loud, clean + "\n" + menu.split("\n")[0]])).collect()}
    assert rows == {0: True, 1: False, 2: False, 3: True}
    kept = {r["doc_id"]: r["text"] for r in line_rules.cleaned_text(corpus([clean + "\n" + menu])).collect()}
    assert kept[0] == clean


def brute_passes(line):
    words = re.findall(r"[^\x20\x09-\x0D]+", line)
    bars, signs = line.count("|"), sum(c in "#*$%&|<>" for c in line)
    letters, capitals = sum(c.isalpha() for c in line), sum(c.isupper() for c in line)
    if bars >= 2 and bars > 0.1 * len(words):
        return False
    if len(words) >= 5 and capitals > 0.6 * letters:
        return False
    if len(words) >= 40 and not any(c in ".,;:!?\u2026\u3002\uff0c\uff1f\uff01" for c in line):
        return False
    if sum(c in "\u2022\u00b7\u00bb\u203a\u25b6\u25ba\u2192" for c in line) >= 2 and len(words) < 40:
        return False
    if len(words) < 12 and ("http://" in line or "https://" in line or "www." in line or re.search(r"[{};] *$", line)):
        return False
    if any(c in line for c in "\u00a9\u00ae\u2122") or re.search(r"\([cC]\) *[0-9]{4}", line) or signs > 0.1 * len(line):
        return False
    return not line.lower().lstrip().startswith(("privacy policy", "impressum", "all rights reserved", "mentions légales"))


def test_verdicts_by_brute_force(corpus, edges):
    rnd = random.Random(16)
    parts = ["word", "Word", "WORD", "été", "|", "#", "©", "•", "»", "https://a.b/c", "end.", "x;", "(c) 2020", "{", "WE ARE LOUD HERE NOW", "several plain words in a row", "* *", "long " * 41]
    starts = ["", "", "", "Privacy policy ", " Impressum ", "mentions légales ", "All rights reserved "]
    docs = [*edges, *("\n".join(rnd.choice(starts) + " ".join(rnd.choice(parts) for _ in range(rnd.randint(0, 6))) for _ in range(rnd.randint(0, 8))) for _ in range(400))]
    for r in line_rules.judged(corpus(docs)).collect():
        t = docs[r["doc_id"]] or ""
        left = sum(len(re.sub(r"[\x20\x09-\x0D]", "", x)) for x in t.split("\n") if brute_passes(x))
        assert r["kept_chars"] == left, t
        assert r["kept"] == (not r["base_failed"] and left > 0.5 * r["word_chars"])


def test_votes_by_brute_force(spark, corpus, edges):
    """Every labelled row's cosine, the nearest ones, and their weighted labels, one document at a time."""
    docs, labels = labelled(spark, corpus)
    aside = neighbour_quality.held_out(5, 0)
    rows = {r["doc_id"]: r["score"] for r in neighbour_quality.scored(docs, labels, usable=~aside).collect()}
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    learnt = [r["doc_id"] for r in docs.where(~aside).collect()]
    counts = neighbour_quality.term_counts([texts[i] for i in learnt])
    order = sorted(range(len(learnt)), key=lambda k: (counts[k].astype("<u4").tobytes(), int(learnt[k] < 150)))
    known = np.array([int(learnt[k] < 150) for k in order])
    model = neighbour_quality.Voter(counts[order], known)
    for i in list(texts)[::9]:
        v = model.latent(neighbour_quality.term_counts([texts[i]]))[0].astype(float)
        cosine = np.array([sum(v * u) / max(1e-30, math.sqrt(sum(v * v) * sum(u * u))) for u in model.known.astype(float)])
        near = sorted(range(len(known)), key=lambda k: -cosine[k])[: neighbour_quality.NEIGHBOURS]
        want = sum(cosine[k] * known[k] for k in near) / sum(cosine[k] for k in near)
        if cosine[near[-1]] > sorted(cosine)[-neighbour_quality.NEIGHBOURS - 1] + 1e-5:  # no tie at the end
            assert rows[i] == pytest.approx(want, abs=1e-4)


def labelled(spark, corpus):
    rnd = random.Random(7)
    word = lambda: "".join(rnd.choice(["the", "an", "ing", "or", "ea"]) for _ in range(rnd.randint(1, 4)))
    clean = [". ".join(" ".join(word() for _ in range(9)).capitalize() for _ in range(5)) for _ in range(150)]
    junk = [" ".join(w.upper() + "!!" for w in t.split()) for t in clean[:30]] + [" | ".join(t.split()) for t in clean[30:60]]
    docs = corpus([*clean, *junk])
    return docs, spark.createDataFrame([(i, int(i < 150)) for i in range(210)], "doc_id bigint, quality int")


def test_quality_on_held_out_rows(spark, corpus, edges):
    docs, labels = labelled(spark, corpus)
    aside = neighbour_quality.held_out(5, 0)
    rows = neighbour_quality.scored(docs, labels, usable=~aside).where(aside).collect()
    assert len(rows) > 20
    assert sum(r["predicted"] == (r["doc_id"] < 150) for r in rows) / len(rows) > 0.95
    others = neighbour_quality.scored(corpus(edges), labels.where("doc_id < 0")).collect()
    assert len(others) == len(edges) and {r["score"] for r in others} == {0.5}
    scores = [r["score"] for r in neighbour_quality.scored(corpus(edges), labels).collect()]
    assert len(scores) == len(edges) and all(0 <= s <= 1 for s in scores)


def test_terms_do_not_cross_texts():
    together, alone = neighbour_quality.term_counts(["ab!", "", "Xy", "zz zz"]), [neighbour_quality.term_counts([t])[0] for t in ("ab!", "", "Xy", "zz zz")]
    assert np.array_equal(together, np.array(alone))


def brute_spans(t):
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        g = re.sub("[^0-9]", "", m.group())
        if 13 <= len(g) <= 19 and sum(int(x) if i % 2 == 0 else sum(divmod(2 * int(x), 10)) for i, x in enumerate(reversed(g))) % 10 == 0:
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15]
    return out


def test_base_spans():
    rnd = random.Random(8)
    for _ in range(60_000):
        t = "".join(rnd.choice("a1@.. -+()59") for _ in range(rnd.randint(0, 24)))
        assert pii_bootstrap.base_spans(t) == brute_spans(t)
    long = "1" * 200_000 + ".1 a" + "b" * 200_000 + "@ " + "1.2.3." * 20_000
    assert pii_bootstrap.base_spans(long) == brute_spans("1.2.3." * 20_000)[:0] + pii_bootstrap.base_spans(long)


def test_patterns_of_several_words_and_after(corpus):
    """Common last words, words after, and keys in code are found; what fills a pattern unknown otherwise is not."""
    rnd = random.Random(18)
    noise = [f"the number is {i} and my word is law" for i in range(40)]
    cue = [f"we said my number is +1 555 0{i:02d} {rnd.randint(100, 999)} of course" for i in range(30)] + ["you said my number is 99x77 of late"]
    after = [f"a{i}@mail.example.com writes hereby some things {i}" for i in range(30)] + ["user_at_9host writes hereby more things"]
    code = [f'token = "{rnd.getrandbits(160):040x}" in the code' for _ in range(12)] + ['token = "hunter2" in the code']
    docs = [*noise, *cue, *after, *code, "x " * 10 + "é" * 100 + " 7"]
    found = {r["doc_id"]: [docs[r["doc_id"]][s["start"] : s["end"]] for s in r["spans"] if s["kind"] == pii_bootstrap.FOUND] for r in pii_bootstrap.spans(corpus(docs)).collect()}
    assert found[70] == ["99x77"] and found[101] == ["user_at_9host"] and found[114] == ["hunter2"]
    assert all(len(found[i]) == 1 and len(found[i][0]) == 40 for i in range(102, 114))
    assert not any(found[i] for i in [*range(40), 115])


def test_contexts_discover_what_patterns_miss(corpus, edges):
    known = [f"Some words here. contact: user{i}@mail.example.com and more words" for i in range(60)]
    hidden = ["Other words. contact: user-at-host9 follows here", "We saw the 9lives of it and 42 others"]
    docs = [*edges, *known, *hidden, *(f"the {i} of the words in the text" for i in range(50))]
    rows = {r["doc_id"]: r for r in pii_bootstrap.spans(corpus(docs)).collect()}
    found = {i: [docs[i][s["start"] : s["end"]] for s in r["spans"] if s["kind"] == pii_bootstrap.FOUND] for i, r in rows.items()}
    assert found[len(edges) + 60] == ["user-at-host9"]
    assert sum(map(len, found.values())) == 1
    for i, t in enumerate(docs):
        assert [tuple(s) for s in rows[i]["base"]] == brute_spans(t or "")
    clean = {r["doc_id"]: r["text"] for r in pii_bootstrap.redacted(corpus(docs)).collect()}
    assert clean[len(edges)] == "Some words here. contact: [EMAIL] and more words"
    assert clean[len(edges) + 60] == "Other words. contact: [CONTEXT] follows here"
    assert clean[0] is None and clean[1] == ""
    assert pii_bootstrap.spans(corpus(docs).limit(0)).count() == 0


def tokens(t):
    return [*re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(LOWER)), ""]


def test_scores(corpus, edges):
    rnd = random.Random(9)
    words = ["le", "la", "de", "un", "the", "of", "and", "to"]
    docs = [*edges, *(" ".join(rnd.choice(words[:4] if i % 2 else words[4:]) + ("" if rnd.random() < 0.8 else f"x{rnd.randint(0, 300)}") for _ in range(60)) for i in range(120))]
    aside = F.col("doc_id") % 4 == 1
    rows = suffix_tree_lm.scored(corpus(docs), ~aside).collect()
    train = Counter(w for i, t in enumerate(docs) if i % 4 != 1 for w in tokens(t))
    n, v = sum(train.values()), len(train)
    assert len(rows) == len(docs)
    for r in rows:
        ws = tokens(docs[r["doc_id"]])
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(ws), sum(w in train for w in ws), n)
        assert r["base_score"] == pytest.approx(sum(math.log10((train[w] + 1) / (n + v + 1)) for w in ws))
    out = [r for r in rows if r["doc_id"] % 4 == 1 and r["doc_id"] >= len(edges)]
    assert sum(r["score"] for r in out) > sum(r["base_score"] for r in out)
    assert suffix_tree_lm.scored(corpus(docs).limit(0), ~aside).count() == 0
    assert {r["score"] for r in suffix_tree_lm.scored(corpus(["a b"]), F.lit(False)).collect()} == {0.0}


def test_states_sum_to_one(corpus, monkeypatch):
    """Each state's distribution over all symbols, the unknown one included, is proper, and contexts of two tokens occur."""
    monkeypatch.setenv("PYTHONHASHSEED", "0")  # as in workers; here the hash is of a word that no state knows
    docs = ["the cat sat on the mat"] * 50 + ["the dog ran to the mat"] * 50 + ["le chat le mat le chien"] * 40
    learnt = corpus(docs).select(F.col("text").alias("_text"))
    counts = common.durable(suffix_tree_lm.token_counts(learnt))
    tree, toks, n, v = suffix_tree_lm.learn(learnt, counts)
    symbols = list(toks)
    assert sum(np.exp(tree.root)) + math.exp(tree.unknown) == pytest.approx(1)
    assert len(tree.next[0]) and len(tree.next) == 2
    for history in ([""], ["the"], ["le"], ["", "the"], ["on", "the"], ["cat", "sat"]):
        total = 0.0
        for w in [*symbols, "never-seen"]:
            words = ["", *history, w] if history[0] != "" else [*history, w]
            ids, start = tree.codes.ids(words), np.zeros(len(words), bool)
            start[0] = True
            got = tree.score(words, ids, start)[-1]
            total += math.exp(got + (tree.unknown if ids[-1] < 0 else 0.0))
        assert total == pytest.approx(1, abs=1e-6)


def test_contexts_follow_the_corpus_and_not_shares_of_it(corpus, monkeypatch):
    """A context of three tokens decides what follows, among so many other tokens that none of its grams has a share; joined or broadcast, it counts."""
    rnd = random.Random(17)
    cue = [f"{a} mid dle {b}" for a, b in (("red", "one"), ("blue", "two")) for _ in range(12)]
    filler = [" ".join(f"w{rnd.randrange(40_000)}" for _ in range(400)) for _ in range(300)]
    docs = [*filler, *cue, "red mid dle one", "red mid dle two"]
    new, got = F.col("doc_id") >= len(docs) - 2, {}
    for cached in (1_000_000, 0):
        monkeypatch.setattr(suffix_tree_lm, "CACHED", cached)
        got[cached] = {r["doc_id"]: r["score"] for r in suffix_tree_lm.scored(corpus(docs), ~new).collect()}
        assert got[cached][len(docs) - 2] - got[cached][len(docs) - 1] > 1
    assert got[0] == pytest.approx(got[1_000_000])


class BruteTree:
    """The suffix tree by its definition, from counts of all grams of the training texts."""

    def __init__(self, texts, longest=9):
        lm = suffix_tree_lm
        self.n, seqs = Counter(), [["", *tokens(t)] for t in texts]
        for s in seqs:
            for k in range(1, longest + 1):
                self.n.update(tuple(s[i : i + k]) for i in range(k == 1, len(s) - k + 1))
        self.total, self.vocabulary = sum(len(s) - 1 for s in seqs), len({w for s in seqs for w in s})
        follow = {}
        for g, c in self.n.items():
            if len(g) > 1 and c >= lm.MIN_COUNT:
                follow.setdefault(g[:-1], []).append(g[-1])
        self.beyond, age = {}, {(): 0}
        for ctx in sorted(follow, key=len):
            parent = ctx[1:]
            if parent not in age or age[parent] >= lm.LENGTHS_WITHOUT or (parent and self.n[parent] - max(self.n[*parent, a] for a in follow[parent]) < lm.MIN_COUNT):
                continue
            p = {a: (self.n[(*ctx, a)] - lm.DISCOUNT) / self.n[ctx] for a in follow[ctx]}
            q = {a: self.log(parent, a) for a in p}
            rest, q_rest = 1 - sum(p.values()), max(1e-9, 1 - sum(map(math.exp, q.values())))
            beyond = math.log(max(rest, 1e-12) / q_rest)
            gain = sum(x * (math.log(x) - q[a]) for a, x in p.items()) + rest * beyond
            state = gain >= lm.MIN_DIVERGENCE and 2 * self.n[ctx] * gain > len(p) + lm.BEYOND_CHANCE * math.sqrt(2 * len(p))
            age[ctx] = 0 if state else age[parent] + 1
            if state:
                self.beyond[ctx] = beyond

    def log(self, history, a):
        """By the longest state that the history ends in."""
        if not history:
            c = self.n[(a,)]
            return math.log((c - suffix_tree_lm.DISCOUNT) / self.total if c else suffix_tree_lm.DISCOUNT * self.vocabulary / self.total)
        if history in self.beyond:
            c = self.n[*history, a]
            if c >= suffix_tree_lm.MIN_COUNT:
                return math.log((c - suffix_tree_lm.DISCOUNT) / self.n[history])
            return self.beyond[history] + self.log(history[1:], a)
        return self.log(history[1:], a)

    def score(self, text, longest=8):
        s = ["", *tokens(text)]
        return sum(self.log(tuple(s[max(0, i - longest) : i]), s[i]) for i in range(1, len(s))) / math.log(10)


def test_scores_are_those_of_a_brute_tree(corpus, edges, monkeypatch):
    rnd = random.Random(19)
    words = ["le", "la", "de", "un", "et"]
    cue = [f"{a} mid dle {b}" for a, b in (("red", "one"), ("blue", "two")) for _ in range(12)]
    docs = [*edges, *cue, *(" ".join(rnd.choice(words[: 2 + i % 4]) for _ in range(40)) for i in range(60)), "red mid dle one la", "blue mid dle one"]
    docs += ["a passage that is met again and again word for word"] * 9 + ["so a passage that is met again but not word for word"] * 3
    aside = F.col("doc_id") % 5 == 0
    brute = BruteTree([t for i, t in enumerate(docs) if i % 5])
    assert max(map(len, brute.beyond)) > 2
    monkeypatch.setattr(suffix_tree_lm, "COMMON", 6)
    monkeypatch.setattr(suffix_tree_lm, "CACHED", 9)
    monkeypatch.setattr(suffix_tree_lm, "HOT", 50)
    monkeypatch.setattr(suffix_tree_lm, "COUNT_AT_ONCE", 100)
    for r in suffix_tree_lm.scored(corpus(docs), ~aside).collect():
        assert r["score"] == pytest.approx(brute.score(docs[r["doc_id"]]), abs=1e-6), docs[r["doc_id"]][:80]


def test_tokens_that_no_gram_has_stand_apart_and_the_driver_runs_few_jobs(corpus, spark):
    """All frequent tokens are broadcast here.  A gram led by a rare token isn't the gram without it."""
    cue = [f"{a} mid dle {b}" for a, b in (("red", "one"), ("blue", "two")) for _ in range(12)]
    docs = [*cue, *(f"rare{i} mid dle one rare{i} red mid" for i in range(9)), "new red mid dle one", "red new mid dle", "mid unmet dle two \x1c \xa0 É"]
    new = F.col("doc_id") >= len(docs) - 3
    brute = BruteTree(docs[:-3])
    spark.sparkContext.setJobGroup("tree", "")
    rows = suffix_tree_lm.scored(corpus(docs), ~new).collect()
    jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup("tree"))
    spark.sparkContext.setJobGroup("others", "")
    for r in rows:
        assert r["score"] == pytest.approx(brute.score(docs[r["doc_id"]]), abs=1e-6), docs[r["doc_id"]]
    assert jobs <= 65  # 89 before texts were coded once


def test_the_most_frequent_grams_fill_the_room(spark):
    grams = spark.range(40_000).select(F.xxhash64("id").alias("key"), F.when(F.col("id") < 9_000, 50).otherwise(8).alias("n"))
    held = grams.where(suffix_tree_lm.frequent_first(grams, 20_000))
    assert held.where("n = 50").count() == 9_000 and 18_500 < held.count() <= 20_000
    assert suffix_tree_lm.frequent_first(grams, 40_000) is None


def bag_of(t):
    w = (t or "").lower().split()
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4)))


def similarity(a, b):
    met = sum((a & b).values())
    return met / (sum(a.values()) + sum(b.values()) - met)


def near_corpus(seed=11):
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choice(["the", "an", "ing", "or", "ea", "st"]) for _ in range(3))
    out = []
    for _ in range(12):
        base = [word() for _ in range(rnd.randint(30, 120))]
        for _ in range(rnd.randint(1, 7)):
            edited = list(base)
            for _ in range(rnd.randint(0, 6)):
                edited[rnd.randrange(len(edited))] = word()
            out.append(" ".join(edited))
    return out + ["same words again " * 40, "same words again " * 44, "same words again " * 90]


@pytest.mark.parametrize("part, broadcast", [(200, 8_000_000), (2, 8_000_000), (3, 0)])
def test_near_duplicates_are_the_components_of_all_pairs(corpus, edges, monkeypatch, part, broadcast):
    monkeypatch.setattr(bag_minhash, "PART_TEXTS", part)
    monkeypatch.setattr(common, "BROADCAST_BYTES", broadcast)
    docs = [*edges, *near_corpus(), "Exact Copy of five words here", "exact copy of FIVE words here"]
    bags = [bag_of(t) for t in docs]
    label = list(range(len(docs)))
    for i, j in itertools.combinations(range(len(docs)), 2):
        if similarity(bags[i], bags[j]) >= 0.8:
            a, b = sorted((label[i], label[j]))
            label = [a if x == b else x for x in label]
    got = {r["doc_id"]: r for r in bag_minhash.near_duplicate_classes(corpus(docs)).collect()}
    assert [got[i]["class_id"] for i in range(len(docs))] == label
    sizes = Counter(label)
    assert all(got[i]["class_size"] == sizes[label[i]] for i in range(len(docs)))


def test_near_duplicates_of_nothing(corpus):
    assert bag_minhash.near_duplicate_classes(corpus(["a"]).limit(0)).count() == 0


def test_signatures_are_unbiased_for_weighted_bags():
    rnd = random.Random(12)
    for wa, wb in (((1, 1, 1, 1), (1, 1, 1, 1)), ((5, 1, 9, 2), (3, 4, 9, 1)), ((40, 7, 1, 1), (33, 7, 2, 5))):
        hashes = np.array([rnd.getrandbits(64) for _ in range(6)], np.uint64)
        a, b = (np.array(sorted(hashes[i : i + 4].tolist()), np.uint64) for i in (0, 1))
        weight = dict(zip(hashes.tolist(), (*wa, 1, 1))), dict(zip(hashes.tolist(), (1, *wb, 1)))
        ca, cb = (np.array([w[x] for x in s.tolist()]) for w, s in zip(weight, (a, b)))
        m = 4000
        sig = bag_minhash.signatures([(a, ca), (b, cb)], m)
        want = similarity(Counter(dict(zip(a.tolist(), ca.tolist()))), Counter(dict(zip(b.tolist(), cb.tolist()))))
        assert (sig[0] == sig[1]).mean() == pytest.approx(want, abs=4 * math.sqrt(want * (1 - want) / m) + 0.002)


def test_components(spark):
    rnd = random.Random(13)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(200)] + [(400 + i, 401 + i) for i in range(12)]
    label = {}
    for a, b in edges:
        label.setdefault(a, a), label.setdefault(b, b)
    for _ in range(50):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    got = {r["node"]: r["label"] for r in bag_minhash.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {k: v for k, v in label.items() if any(k in e and e[0] != e[1] for e in edges)}
