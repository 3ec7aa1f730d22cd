"""Ids that are shared, sparse, negative or far apart, and rows without any."""

import hashlib

import pytest

from noisyseq.llm import fingerprints, substrings

SCHEMA = "doc_id long, text string"


def words(tag, n=20):
    return " ".join(f"{tag}{i}" for i in range(n))


def test_texts_of_one_document_are_judged_by_themselves(spark):
    rows = [(3, words("a")), (5, words("a")), (5, words("b")), (7, words("c") + " " + words("b")), (7, words("c"))]
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    found = sorted((r.doc_id, r.n_removed, r.kept_sha256) for r in substrings.op10_seed_and_extend(spark.createDataFrame(rows, SCHEMA)).collect())
    assert found == sorted([(3, 0, sha(words("a"))), (5, 20, sha("")), (5, 0, sha(words("b"))), (7, 20, sha(words("c"))), (7, 0, sha(words("c")))])


IDS = {
    "extreme": [-(1 << 63), -9 * 10**18, -5, 0, 3, 9 * 10**18, (1 << 63) - 1],
    "hashed": [(i * 0x9E3779B97F4A7C15) % (1 << 64) - (1 << 63) for i in range(700)],
    "outlier": [*range(600), 10**18],
    "dense": list(range(-300, 300)),
    "one": [42],
}


@pytest.mark.parametrize("kind", IDS)
def test_next_text_by_any_ids(spark, monkeypatch, kind):
    monkeypatch.setattr(fingerprints, "RUN_ROWS", 16)
    ids = sorted(IDS[kind])
    texts = {i: f"text of {i} " + words(f"x{i % 97}_", 5 + i % 7) for i in ids}
    frame = spark.createDataFrame([(i, texts[i]) for i in sorted(ids, key=lambda i: hash((i, 1)))], SCHEMA).repartition(3)
    found = {r.doc_id: r for r in fingerprints.op6_imatch(frame).collect()}
    assert set(found) == set(ids)
    for i, after in zip(ids, [*ids[1:], ids[0]], strict=True):
        t, half = texts[i], len(texts[i]) // 2
        assert found[i].edited_sha256 == hashlib.sha256((t[: len(t) - half] + texts[after][:half]).encode()).hexdigest()
    runs = fingerprints.in_runs(frame).groupBy("run").count().collect()
    if len(ids) > 500:  # runs are about as many as rows ask for, whatever the ids
        assert max(r["count"] for r in runs) <= 300 and len(runs) <= len(ids) / 2 + 300


def test_rows_without_ids_come_first(spark):
    rows = [(None, words(f"n{i}_")) for i in range(40)] + [(4, words("d")), (9, words("e"))]
    found = fingerprints.op6_imatch(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(found) == 42 and sum(r.doc_id is None for r in found) == 40
    t, nxt = words("d"), words("e")
    assert next(r for r in found if r.doc_id == 4).edited_sha256 == hashlib.sha256((t[: len(t) - len(t) // 2] + nxt[: len(t) // 2]).encode()).hexdigest()
