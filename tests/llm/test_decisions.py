"""What methods decide, against plain versions written apart from them."""

import math
import random
import re
import struct

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from noisyseq.llm import fingerprints, licences, quality, sharding, toxicity

from test_operators import A_Z, SCHEMA, make_texts

TERM = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def signed(n: int) -> int:
    return n - (1 << 64) if n >> 63 else n


def test_labels_by_every_place(spark):
    own, notices = random.Random(5), list(licences.NOTICES.values())
    texts = [*make_texts(3), " ".join(notices), "x ".join(notices), *notices, "gnu general public license version 3", "all reserved rights all rights reserved"]
    for _ in range(60):
        words = " ".join(own.sample(notices, 3)).split()
        texts.append(" ".join(w for w in words if own.random() > 0.03))
    rows = [(i, t, "en", "s", 0) for i, t in enumerate(texts)] + [(None, notices[0], "en", "s", 0)]
    found = licences.op5_rare_word_licences(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(found) == len(rows)
    by = {r.doc_id: r for r in found}
    for i, t, *_ in rows:
        words = TERM.findall((t or "").translate(A_Z))
        labels, score = set(), 0.0
        for label, notice in licences.NOTICES.items():
            whole, phrase = notice.split(), licences.KEY_PHRASES[label][0].split()
            at = next(k for k in range(len(whole)) if whole[k : k + len(phrase)] == phrase)
            for k in range(len(words) - len(phrase) + 1):
                if words[k : k + len(phrase)] == phrase:
                    votes = sum(0 <= k - at + j < len(words) and words[k - at + j] == w for j, w in enumerate(whole))
                    if votes >= min(3, len(whole)):
                        labels.add(label)
                        score = max(score, votes / len(whole))
        base = {x for p, x in licences.BASE_PHRASES.items() if any(words[k : k + len(p.split())] == p.split() for k in range(len(words)))}
        assert by[i].labels == ",".join(sorted(labels | base)) and by[i].score == pytest.approx(1.0 if base else score)


def test_fingerprints_by_subsets(spark):
    own = random.Random(6)
    words = [f"t{i}" for i in range(900)]
    texts = [" ".join(own.choice(words) for _ in range(own.randrange(0, 60))) for _ in range(240)]
    texts[7], texts[9], texts[30] = texts[3], "", texts[31].upper()
    report = fingerprints.op6_imatch(spark.createDataFrame([(i, t or None) for i, t in enumerate(texts)], "doc_id long, text string")).collect()
    by = {r.doc_id: r for r in report}
    terms = lambda t: set(TERM.findall(t.translate(A_Z)))
    counts = {}
    for t in texts:
        for w in terms(t):
            counts[w] = counts.get(w, 0) + 1
    n = len(texts)
    lexicon = {w for w, c in counts.items() if max(2, fingerprints.LOW * n) <= c <= fingerprints.HIGH * n}
    assert len(lexicon) > 50

    def subsets(t):
        hashes = {w: signed(xxhash.xxh64(w.encode(), seed=42).intdigest()) for w in terms(t) & lexicon}
        return [frozenset(w for w, h in hashes.items() if (h >> 5 + 11 * s) % share == which) for s, (share, k) in enumerate(fingerprints.SUBSETS) for which in range(k)]

    def like(a, b):
        if terms(a) == terms(b):
            return 1.0
        pairs = [(x, y) for x, y in zip(subsets(a), subsets(b), strict=True) if x or y]
        return sum(x == y for x, y in pairs) / len(pairs) if pairs else 0.0

    for i, t in enumerate(texts):
        after = texts[(i + 1) % n]
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        assert by[i].near_edited == pytest.approx(like(t, edited)) and by[i].near_next == pytest.approx(like(t, after))
        for j in (3, 7, 30, 31, (i + 1) % n):
            parts = [[by[k].fingerprint[16 + 8 * x : 24 + 8 * x] for x in range(fingerprints.N_SUBSETS)] for k in (i, j)]
            assert [a == b for a, b in zip(*parts, strict=True)] == [a == b for a, b in zip(subsets(t), subsets(texts[j]), strict=True)]
            assert (by[i].fingerprint == by[j].fingerprint) == (terms(t) == terms(texts[j]))


def test_shards_by_the_rule(spark):
    ids = [*range(50), -7, 1 << 62]
    weights = [1.0, 2.5, 0.5, 1.0]
    frame = spark.createDataFrame([(i, "x") for i in ids], "doc_id long, text string")
    found = {r.doc_id: (r.shard, r.grown_shard) for r in sharding.assign_shards(frame, 4, weights, 2.0).collect()}

    def score(key, shard, weight):
        h = 42
        for part in (struct.pack("<i", 17), struct.pack("<i", shard), struct.pack("<q", key)):
            h = xxhash.xxh64(part, seed=h).intdigest()
        return weight / -math.log(((h >> 11) + 0.5) / (1 << 53))

    for i in ids:
        scores = [score(i, s, w) for s, w in enumerate([*weights, 2.0])]
        assert found[i] == (int(np.argmax(scores[:4])), int(np.argmax(scores)))


def test_verdicts_by_plain_votes(spark):
    own = random.Random(2)
    word = lambda: own.choice(["alpha", "beta", "gamma", "delta"]) + str(own.randrange(500))
    texts = [" ".join(word() for _ in range(own.randrange(20, 200))) for _ in range(80)]
    texts += [" ".join(own.choice(["#$%", "WOW!!!", "a", word()]) for _ in range(120)) for _ in range(12)] + [None, "", "same same same " * 40]
    rows = [(i, t, "en", "s", 0) for i, t in enumerate(texts)] + [(None, texts[0], "en", "s", 0)]
    found = {r.doc_id: r for r in quality.op9_quality_rules(spark.createDataFrame(rows, SCHEMA)).collect()}

    def votes(t):
        s = dict(zip(quality.STATS, quality.text_stats(t or ""), strict=True))
        n, chars, letters = max(s["n_words"], 1), max(s["word_chars"], 1), max(s["n_letters"], 1)
        few = s["n_words"] <= 2000
        three = lambda bad, good: -1 if bad else 1 if good else 0
        length, kinds, noise = s["word_chars"] / n, s["n_distinct"] / n, (s["n_symbols"] + s["n_marks"]) / chars
        return (
            three(n < 50, n >= 60),
            three(length < 2 or length > 20, 3 <= length <= 11),
            three(s["n_symbols"] / n > 0.15, s["n_symbols"] / n <= 0.05),
            three(s["n_repeat_words"] / n > 0.5, s["n_repeat_words"] / n <= 0.3),
            three(kinds < 0.1 and few, kinds >= 0.25 or not few),
            three(s["n_upper"] / letters > 0.4, s["n_upper"] / letters <= 0.15),
            three(s["n_marks"] / n > 0.2, s["n_marks"] / n <= 0.05),
            three(noise > 0.04, noise <= 0.01),
        )

    seen = {}
    for _, t, *_ in rows:
        seen[votes(t)] = seen.get(votes(t), 0) + 1
    patterns = sorted(seen)
    model = quality.LabelModel().fit(np.array(patterns, float), np.array([seen[v] for v in patterns], float))
    for i, t, *_ in rows:
        odds = model.prior / (1 - model.prior)
        for k, v in enumerate(votes(t)):
            odds *= model.good[k][v + 1] / model.bad[k][v + 1]
        assert found[i].posterior == pytest.approx(odds / (1 + odds), abs=1e-9)
        assert found[i].kept == (not found[i].base_failed and found[i].posterior >= 0.5)
    assert sum(r.kept for r in found.values()) >= 50 and not any(found[i].kept for i in range(80, 92))


def test_toxicity_of_awkward_rows(spark):
    own = random.Random(1)
    rows = [(i, " ".join(own.choice(["calm", "warm", "kind", "vilest"] if i % 5 == 0 else ["calm", "warm", "kind"]) for _ in range(30)), "en", "s", 0) for i in range(200)]
    rows += [(0, rows[0][1], "en", "s", 0), (None, rows[0][1], "en", "s", 0), (900, None, "en", "s", 0), (901, "long " * 50_000, "en", "s", 0)]
    docs = spark.createDataFrame(rows, SCHEMA)
    marks = spark.createDataFrame([(i, 1, int(i % 5 == 0)) for i in range(200)] + [(None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")
    plain = sorted(map(repr, toxicity.op7_weak_toxicity(docs, marks).collect()))
    odd = docs.select("*", *(F.lit(1).alias(n) for n in ("toxic", "score", "votes", "n", "bad", "held_out", "predicted")))
    assert sorted(map(repr, toxicity.op7_weak_toxicity(odd, marks).collect())) == plain and len(plain) == len(rows)
    assert toxicity.op7_weak_toxicity(docs.limit(0), marks).count() == 0
