"""The pipeline's stages one after the other, each held against brute force on its own input."""

import re

import corpus_pipeline
from noisyseq.llm import neardup

from test_operators import SCHEMA, WORD, brute_components, make_texts

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def rows_of(frame):
    return [(r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in frame.collect()]


def test_stages(spark, tmp_path):
    rows = [(i, t, "en", "src", len(t or "")) for i, t in enumerate(make_texts(11))]
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    docs, stages = spark.read.parquet(f"{tmp_path}/documents.parquet"), dict(corpus_pipeline.STAGES)
    assert [re.sub(r"\W", "", n).lower() for n in stages] == ["qualityrules", "linededup", "minhashneardedup", "substringdedup", "packing"]
    kept = stages["quality rules"](spark, docs, str(tmp_path))
    assert kept.columns == COLUMNS and all(len(WORD.findall(r[1])) >= 50 for r in rows_of(kept))
    assert set(rows_of(kept)) <= set(rows)
    thinned = stages["line dedup"](spark, kept, str(tmp_path))
    assert thinned.columns == COLUMNS and {r[0] for r in rows_of(thinned)} == {r[0] for r in rows_of(kept)}
    assert all(n == len(t) for _, t, _, _, n in rows_of(thinned))
    single = stages["MinHash near-dedup"](spark, thinned, str(tmp_path))
    expected = {i for i, (_, c) in brute_components(rows_of(thinned), 5, 80).items() if c == i}
    assert single.columns == COLUMNS and {r[0] for r in rows_of(single)} == expected
    cut = stages["substring dedup"](spark, single, str(tmp_path))
    seen = set()
    for _, t, *_ in sorted(rows_of(cut)):
        w = WORD.findall(t)
        own = {tuple(w[k : k + 50]) for k in range(len(w) - 49)}
        assert not own & seen
        seen |= own
    pieces = stages["packing"](spark, cut, str(tmp_path))
    assert {r.doc_id for r in pieces.collect()} == {r[0] for r in rows_of(cut)}
    whole = corpus_pipeline.run(spark, str(tmp_path))
    # the run does what its stages do one after the other: the same ids of the same documents, however they are cut
    tokens = lambda rows: sorted({(r.doc_id, r.doc_tokens) for r in rows})
    done, staged = whole.collect(), pieces.collect()
    assert tokens(done) == tokens(staged) and sum(r.length for r in done) == sum(r.length for r in staged) == sum(n for _, n in tokens(done))
    assert neardup.trees_for(0.8) >= 7


def test_empty_and_repeated_rows(spark, tmp_path):
    empty = spark.createDataFrame([], SCHEMA)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, "").count() == 0, name
    text = " ".join(f"word{i}" for i in range(120))
    rows = [(1, text, "en", "s", len(text))] * 3 + [(2, text, "en", "s", len(text))]
    rows += [(3 + i, " ".join(f"t{i}x{j}" for j in range(120)), "en", "s", 1) for i in range(5)]
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    docs, kept = spark.read.parquet(f"{tmp_path}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, "")
        kept.append(sorted(r[0] for r in rows_of(docs)))
        assert docs.columns == COLUMNS, name
    assert kept[0] == kept[1] == [1, 1, 1, 2, 3, 4, 5, 6, 7] and kept[2] == kept[3] == [1, 1, 1, 3, 4, 5, 6, 7]


def test_extra_columns_and_nulls_survive(spark):
    rows = [(1, None, 5, "a"), (2, "x y", None, None), (None, " ".join(f"w{i}" for i in range(80)), 1, "b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, starts long, stats string")
    for name, stage in corpus_pipeline.STAGES[1:4]:
        out = stage(spark, docs, "")
        assert out.columns == docs.columns and out.count() == 3, name
    assert corpus_pipeline.STAGES[0][1](spark, docs, "").count() == 1
