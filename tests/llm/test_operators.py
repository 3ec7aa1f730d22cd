"""Each training-data operator against brute force on small fixtures, with the awkward rows that tables have."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
from noisyseq import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from noisyseq.llm import components, encoding, fingerprints, licences, lines, neardup, packing, quality, sharding, substrings, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
A_Z = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def make_texts(seed=7):
    own = random.Random(seed)
    words = [f"w{i}" for i in range(400)] + ["the", "Of", "and,", "naïve", "日本", "don't", "x" * 300]
    text = lambda n: " ".join(own.choice(words) for _ in range(n))
    passage, three = text(60), "\n".join(text(6) for _ in range(3))
    base = text(120)
    out = [None, "", " \t\n", "one", "two words", "a\n\n\n\nb", text(5000), base, base, base.upper()]
    for i in range(1, 9):
        near = base.split()
        for j in range(0, i):
            near[own.randrange(len(near))] = f"edit{i}_{j}"
        out.append(" ".join(near))
    out += [f"{text(40)} {passage} {text(30)}" for _ in range(4)] + [f"{text(5)}\n{three}\n{text(7)}" for _ in range(3)] + [f"{three}\n{three}"]
    out += [text(own.randrange(10, 200)) for _ in range(25)] + ["Released under the MIT License. " + text(9), "Apache  License, Version 2!", "Licensed CC BY-NC 4.0; cc by nc", "All rights reserved."]
    out += ["<|endoftext|> in " + text(20), "tail \r\n <|startoftext|>", "#" * 50 + text(80), "Same Same Same " * 60]
    return out


@pytest.fixture(scope="module")
def rows():
    found = [(i * 3 + 1, t, "en", "src0", len(t or "")) for i, t in enumerate(make_texts())]
    return [*found, found[8], found[20]]  # repeated rows


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def awkward(docs):
    """Extra columns whose names the operators use themselves."""
    names = ("stats", "votes", "starts", "found_id", "anchor", "tokens", "sketch", "node", "shard", "part", "rank", "spot", "run")
    return docs.select("*", *(F.lit(1).alias(n) for n in names))


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


OPERATORS = [
    encoding.op1_chunked_bpe,
    packing.op2_least_squares_packing,
    lines.op3_line_windows,
    neardup.op4_chosen_path_join,
    licences.op5_rare_word_licences,
    fingerprints.op6_imatch,
    sharding.op8_rendezvous_sharding,
    quality.op9_quality_rules,
    substrings.op10_seed_and_extend,
]


@pytest.mark.parametrize("operator", OPERATORS, ids=lambda f: f.__name__)
def test_empty_table(operator, empty):
    assert operator(empty).count() == 0


@pytest.mark.parametrize("operator", OPERATORS, ids=lambda f: f.__name__)
def test_clashing_columns_change_nothing(operator, docs, awkward):
    plain, odd = (sorted(map(repr, operator(d).collect())) for d in (docs, awkward))
    assert plain == odd


@pytest.mark.parametrize("bits", [3, 10])
def test_coding(docs, rows, bits):
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = [t or "" for _, t, *_ in rows]
    own = encoding.ChunkCoder(_tokenizer_assets.path("byte_bpe_50k.json"), bits)
    for text, ids in zip(texts, own.encode(texts), strict=True):
        assert ids.tolist() == library.encode(text, add_special_tokens=False).ids
        assert own.decode(ids) == library.decode(ids.tolist(), skip_special_tokens=False)


def test_coding_digest_and_round_trip(docs, rows):
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    expected = []
    for i, t, *_ in rows:
        ids = library.encode(t or "", add_special_tokens=False).ids
        decoded = library.decode(ids, skip_special_tokens=False).encode()
        expected.append((i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(decoded).hexdigest()))
    assert sorted(map(tuple, encoding.op1_chunked_bpe(docs).collect())) == sorted(expected)
    back = {r.doc_id: r.text for r in encoding.decode_documents(encoding.encode_documents(docs)).collect()}
    assert back == {i: t or "" for i, t, *_ in rows}


def test_coding_of_random_text():
    own, alphabet = random.Random(1), ["a", "b", " ", "  ", "\n", "'s", "'", "ll", "'re", "1", "22", "é", "日", "\t", "!", "́", "\r\n", "\x1c", "\x85", "　", "_", "²", " the", "İ", "Σ"]
    texts = ["".join(own.choice(alphabet) for _ in range(own.randint(0, 200))) for _ in range(800)]
    byte, word = (Tokenizer.from_file(_tokenizer_assets.path(x)) for x in ("byte_bpe_50k.json", "word_bpe_49k.json"))
    for a, b in zip(encoding.ChunkCoder(_tokenizer_assets.path("byte_bpe_50k.json"), 3).encode(texts), byte.encode_batch(texts, add_special_tokens=False), strict=True):
        assert a.tolist() == b.ids
    for a, b in zip(packing.WordCoder(_tokenizer_assets.path("word_bpe_49k.json")).encode(texts), word.encode_batch(texts, add_special_tokens=False), strict=True):
        assert np.frombuffer(a, "<u4").tolist() == [*b.ids, 2]


def test_packing(docs, rows):
    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    ids = {i: np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4") for i, t, *_ in rows}
    copies, held, sequences = {}, {}, {}
    for i, *_ in rows:
        copies[i] = copies.get(i, 0) + 1
    for r in packing.op2_least_squares_packing(docs).collect():
        assert r.doc_tokens == len(ids[r.doc_id]) and r.ids_crc32 == zlib.crc32(ids[r.doc_id][r.start : r.start + r.length].tobytes())
        held.setdefault(r.doc_id, np.zeros(len(ids[r.doc_id]), int))[r.start : r.start + r.length] += 1
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all((held[i] == n).all() for i, n in copies.items())
    for pieces in sequences.values():
        pieces.sort()
        assert pieces[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(pieces, pieces[1:], strict=False))
        total = sum(n for _, n in pieces)
        assert total == 4096 or total & (total - 1) == 0


def test_packing_plan_keeps_the_histogram():
    own = random.Random(2)
    histogram = {own.randint(1, 4096): own.randint(1, 500) for _ in range(300)} | {4096: 7, 2048: 9, 1024: 30}
    solved = packing.plan(histogram)
    used = {}
    for n, c in histogram.items():
        for sequence, offset in zip(*(x.tolist() for x in solved.place(np.full(c, n), np.arange(c))), strict=True):
            if sequence >= 0:
                used.setdefault(sequence, []).append((offset, n))
    assert len(used) == solved.sequences
    for pieces in used.values():
        pieces.sort()
        assert sum(n for _, n in pieces) == 4096 and pieces[0][0] == 0
        assert all(a + n == b for (a, n), (b, _) in zip(pieces, pieces[1:], strict=False))


def test_lines(docs, rows):
    unique = sorted(set(rows))
    first, starts = {}, {}
    for i, t, *_ in unique:
        own = (t or "").split("\n")
        for k in range(len(own) - 2):
            w = tuple(own[k : k + 3])
            if WORD.search("".join(w)):
                if w in first:
                    starts.setdefault(i, set()).add(k)
                first.setdefault(w, (i, k))
    found = {r.doc_id: r for r in lines.op3_line_windows(docs).collect()}
    for i, t, *_ in unique:
        own = (t or "").split("\n")
        kept = [x for k, x in enumerate(own) if not any(s <= k < s + 3 for s in starts.get(i, ()))]
        assert (found[i].n_lines, found[i].n_removed, found[i].kept_sha256) == (len(own), len(own) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    assert sum(r.n_removed > 0 for r in found.values()) >= 3


def shingles(text, k):
    w = WORD.findall((text or "").translate(A_Z))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def brute_components(rows, k, percent):
    sets = {i: shingles(t, k) for i, t, *_ in rows}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("small", [64, 3])
@pytest.mark.parametrize(("k", "percent"), [(3, 85), (5, 80)])
def test_near_duplicates(docs, rows, k, percent, small, monkeypatch):
    monkeypatch.setattr(neardup, "SMALL_NODE", small)  # 3: nodes are large, so branches, balls and the exact way for the rest run too
    monkeypatch.setattr(neardup, "BLOCK", 64 if small == 64 else 2)
    found = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs, k, percent).collect()}
    assert found == brute_components(rows, k, percent)


def test_components(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 105), (105, 103)] + [(200, 200 + i) for i in range(1, 30)]
    found = {r.node: r.component for r in components.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(found[i] == 1 for i in range(1, 41)) and found[103] == 100 and found[229] == 200


def test_licences(docs, rows):
    phrases = {p: x for p, x in licences.BASE_PHRASES.items()}
    found = {r.doc_id: r for r in licences.op5_rare_word_licences(docs).collect()}
    for i, t, *_ in rows:
        w = re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", (t or "").translate(A_Z))
        spots = [(k, x) for p, x in phrases.items() for k in range(len(w)) if w[k : k + len(p.split())] == p.split()]
        r, starts = found[i], [k for k, _ in spots]
        assert (r.n_words, r.n_base, r.first_word, r.last_word) == (len(w), len(spots), min(starts, default=None), max(starts, default=None))
        assert r.base_labels == ",".join(sorted({x for _, x in spots})) and set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(","))
        assert 0 <= r.score <= 1
    assert any("all-rights-reserved" in r.labels for r in found.values())


def test_fingerprints(docs, rows):
    ordered = sorted(((i, t or "") for i, t, *_ in rows), key=lambda x: x[0])
    report = fingerprints.op6_imatch(docs).collect()
    assert len(report) == len(rows)
    by = {r.doc_id: r for r in report}
    alone = {i for i, _ in ordered if sum(j == i for j, _ in ordered) == 1}
    for (i, t), (_, nxt) in zip(ordered, [*ordered[1:], ordered[0]], strict=True):
        if i in alone:
            half = len(t) // 2
            assert by[i].n_chars == len(t) and by[i].edited_sha256 == hashlib.sha256((t[: len(t) - half] + nxt[:half]).encode()).hexdigest()
    prints = {}
    for i, t in ordered:
        prints.setdefault(t, set()).add(by[i].fingerprint)
    assert all(len(x) == 1 for x in prints.values())
    assert all(0 <= x <= 1 for r in report for x in (r.near_edited, r.near_next))
    assert {r.doc_id: r.fingerprint for r in fingerprints.fingerprints(docs).collect()} == {i: by[i].fingerprint for i, _ in ordered}


def test_sharding(docs, rows):
    found = sharding.op8_rendezvous_sharding(docs).collect()
    assert len(found) == len(rows)
    texts = {i: (t or "").encode() for i, t, *_ in rows}
    slots = {}
    for r in found:
        assert r.size == len(texts[r.doc_id]) + 16 and r.text_crc32 == zlib.crc32(texts[r.doc_id])
        assert 0 <= r.shard < 40 and r.grown_shard in (r.shard, 40)
        slots.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(x) == list(range(len(x))) for x in slots.values())


def test_shard_weights(spark):
    ids = spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("x").alias("text"))
    counts = {r.shard: r["count"] for r in sharding.assign_shards(ids, 3, [1, 2, 1]).groupBy("shard").count().collect()}
    assert counts[1] / 20_000 == pytest.approx(0.5, abs=0.02)


def test_quality(docs, rows):
    found = {r.doc_id: r for r in quality.op9_quality_rules(docs).collect()}
    for i, t, *_ in rows:
        t = t or ""
        w, r = WORD.findall(t), found[i]
        seen, dup = set(), 0
        for line in t.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        grams = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
        counts = Counter(grams)
        covered = {k + j for k, g in enumerate(grams) if counts[g] > 1 for j in range(3)}
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup)
        assert r.n_repeat_words == len(covered)
        failed = len(w) < 50 or 100 * r.n_repeat_words > 50 * len(w)
        assert r.base_failed == failed and not (failed and r.kept)


def test_label_model_tells_classes_apart():
    own = np.random.default_rng(4)
    truth = own.random(3000) < 0.85
    votes = np.stack([np.where(truth, np.where(own.random(3000) < 0.02, -1, 1), np.where(own.random(3000) < 0.5, -1, 1)) for _ in range(5)], 1)
    patterns, spot, counts = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    p = quality.LabelModel().fit(patterns.astype(float), counts.astype(float)).posterior(patterns.astype(float))[spot.ravel()]
    assert ((p >= 0.5) == truth).mean() > 0.95


def test_substrings(docs, rows):
    unique, first = sorted(set(rows)), {}
    words = {i: WORD.findall(t or "") for i, t, *_ in unique}
    for i in sorted(words):
        for k in range(len(words[i]) - 12):
            first.setdefault(tuple(words[i][k : k + 13]), i)
    found = {r.doc_id: r for r in substrings.op10_seed_and_extend(docs).collect()}
    for i, w in words.items():
        gone = {k + j for k in range(len(w) - 12) if first[tuple(w[k : k + 13])] < i for j in range(13)}
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        assert (found[i].n_words, found[i].n_removed, found[i].kept_sha256) == (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    assert sum(r.n_removed > 0 for r in found.values()) >= 5


def test_cut_text_keeps_the_rest():
    text = "  a b\tc d  e\n"
    assert substrings.without(text, [1], 2) == "  a d  e\n"
    assert substrings.without(text, [0], 5) == "\n"


def test_toxicity(spark):
    own = random.Random(9)
    words = [f"w{i}" for i in range(300)]
    rows, labels = [], []
    for i in range(1500):
        toxic = own.random() < 0.15
        text = [own.choice(words) for _ in range(60)] + [own.choice(["vilest", "grubman", "zorkish", "zorkful"]) for _ in range(3 if toxic else 0)]
        own.shuffle(text)
        rows.append((i, " ".join(text), "en", "s", 0))
        labels.append((i, 1, int(toxic)))
    rows += [(1500, None, "en", "s", 0), (1501, "", "en", "s", 0)]
    docs, marks = spark.createDataFrame(rows, SCHEMA), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    found = {r.doc_id: r for r in toxicity.op7_weak_toxicity(docs, marks).collect()}
    assert len(found) == 1502 and found[1500].score == found[1501].score
    held = [i for i in range(1500) if zlib.crc32(str(i).encode()) % 4 == 2]
    assert all(found[i].held_out for i in held)
    assert np.mean([found[i].predicted == labels[i][2] for i in held]) > 0.97
    assert toxicity.op7_weak_toxicity(docs.limit(0), marks).count() == 0
    flat = {r.score for r in toxicity.op7_weak_toxicity(docs, marks.limit(0)).collect()}
    assert len(flat) == 1
