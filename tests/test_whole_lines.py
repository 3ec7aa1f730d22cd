"""Line databases read whole lines."""

import random
import re
from collections import Counter

import pytest

from noisyseq.plans import catalog
from noisyseq.sources import sequences as S

DATA = "/root/testdata/sf0.001"
ADDED = ["support_lines_k2", "seq_lines_profile", "symbol_match_lines"]


@pytest.mark.parametrize("name", ADDED)
def test_oracle_of_whole_lines(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    found = catalog.queries()[name](spark, DATA)
    columns = sorted(found.columns)
    truth = con.sql(catalog.oracle_sql()[name]).select(*(f'"{c}"' for c in columns)).fetchall()
    assert sorted(tuple(map(str, (r[c] for c in columns))) for r in found.collect()) == sorted(tuple(map(str, r)) for r in truth)


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Short lines, and lines with a run of rare letters past letter 128."""
    top = str(tmp_path_factory.mktemp("lines"))
    texts = ["a" * 200 + "qxzjv\nab\n\n12", "B c" * 100 + "qxzjv", None, "é1"]
    spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string").write.parquet(f"{top}/documents.parquet")
    return top, texts


def test_every_letter_counts(spark, folder):
    top, texts = folder
    own = {(i * S.LINES + j): re.sub("[^a-z]", "", x.lower()) for i, t in enumerate(texts, 1) for j, x in enumerate((t or "").split("\n"))}
    found = {r.sid: "".join(chr(96 + s) for s in r.syms) for r in S.seq_doc_lines(spark, top).frame.collect()}
    assert found == {sid: x for sid, x in own.items() if x}
    pairs = Counter(p for x in found.values() for p in {f"{ord(a) - 96}.{ord(b) - 96}" for a, b in zip(x, x[1:], strict=False)})
    assert {r.pid: r.total for r in catalog.queries()["support_lines_k2"](spark, top).collect()} == pairs


@pytest.mark.parametrize("miner", [catalog.flagship, catalog.QUERIES["doc_lines_long_patterns"]])
def test_miners_see_the_ends_of_long_lines(spark, tmp_path, miner):
    own = random.Random(3)
    texts = ["".join(own.choice("abcdefghijklmnop") for _ in range(200)) + "qxzjv" for _ in range(80)]
    spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    end = ".".join(str(ord(c) - 96) for c in "qxzjv")
    assert any(end in r.pid for r in miner(spark, str(tmp_path)).select("pid").collect())


def test_levels_run_until_one_is_empty(spark, tmp_path):
    own = random.Random(4)
    texts = ["".join(own.choice("abcdefghijklmnop") for _ in range(20)) + "qrstuvwxyz" for _ in range(40)]
    spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    found = {r.pid: r.total for r in catalog.queries()["support_levelwise_lines"](spark, str(tmp_path)).collect()}
    assert found[".".join(str(s) for s in range(17, 27))] == 40
