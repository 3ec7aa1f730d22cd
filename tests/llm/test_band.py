"""The lexicon's band: terms from 0.1 % to 2 % of the documents."""

from noisyseq.llm import fingerprints


def test_band_holds_commoner_and_rarer_terms(spark):
    # c*: 15 of 1,200 documents each (1.25 %); r*: 2 of 1,200 (0.17 %); the: all; own*: one each
    rows = [(i, f"the c{i % 80} r{i // 2} own{i}") for i in range(1200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    held = {w: sum(w in t.split() for _, t in rows) for w in {w for _, t in rows for w in t.split()}}
    words = [w for w, n in held.items() if max(2, 1.2) <= n <= 24]
    assert any(w.startswith("r") for w in words) and any(w.startswith("c") for w in words)
    codes = spark.createDataFrame([(w,) for w in words], "w string").selectExpr("xxhash64(w) AS term")
    assert {r.term for r in fingerprints.lexicon(docs).collect()} == {r.term for r in codes.collect()}


def test_half_of_a_text_of_common_terms_is_recognised(spark):
    rows = [(i, f"c{i % 80} xxxxx{i} yyyyy{i}") for i in range(1200)]  # 15 documents share each first word
    report = fingerprints.op6_imatch(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert all(r.near_edited > 0 for r in report)


def test_edited_fingerprints_are_those_of_the_edited_texts(spark):
    rows = [(i, f"c{i % 60} c{(i * 7) % 60} d{i % 50} e{i % 45} the own{i}") for i in range(1200)]
    texts = [t for _, t in rows]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    edited = [t[: len(t) - len(t) // 2] + n[: len(t) // 2] for t, n in zip(texts, texts[1:] + texts[:1], strict=True)]
    words = fingerprints.lexicon(docs)
    own = {r.doc_id: r.fingerprint for r in fingerprints.fingerprints(spark.createDataFrame(list(enumerate(edited)), "doc_id long, text string"), words).collect()}
    assert {r.doc_id: r.edited_fingerprint for r in fingerprints.op6_imatch(docs).collect()} == own
