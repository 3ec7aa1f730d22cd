"""What makes noise over all letters of all lines fit its time, with the values it had before."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from noisyseq.functions import compat, digests
from noisyseq.operators import kernel
from noisyseq.plans import mine, workloads
from noisyseq.sources import noise
from noisyseq.sources.sequences import SequenceDb


def test_draws_are_those_of_the_expression(spark):
    sids, lengths = [7, -123456789012, None, 2**62], np.array([120, 3, 11, 0])
    asked = [(s, i + 1) for s, n in zip(sids, lengths, strict=True) for i in range(n)]
    rows = spark.createDataFrame([(k, *x) for k, x in enumerate(asked)], "k int, sid long, pos int")
    own = [r.u for r in rows.select("k", compat.draw(42, F.col("sid"), F.col("pos")).alias("u")).orderBy("k").collect()]
    assert digests.draws(42, sids, lengths).tolist() == own


def test_long_texts_are_drawn_too():
    assert digests.draws(10**40, [2**62], np.array([3])).shape == (3,)


def test_channel_keeps_nulls_and_symbols_without_a_row(spark):
    db = spark.createDataFrame([(1, [1, None, 0, 30, 2, -3]), (2, None), (3, []), (None, [4, 4])], "sid long, syms array<int>")
    found = {r.sid: r.syms for r in noise.channel(db, {1: [(2, 1.0)], 2: [(1, 0.0), (5, 1.0)], 4: []}).collect()}
    assert found == {1: [2, None, 0, 30, 5, -3], 2: None, 3: [], None: [4, 4]}


@pytest.mark.parametrize("exact", [False, True])
def test_last_steps_of_whole_sequences_change_nothing(exact, monkeypatch):
    draw = np.random.default_rng(3)
    lengths = draw.integers(0, 90, 700)
    flat = draw.integers(0, 28, lengths.sum()).astype(np.int32)
    column = pa.ListArray.from_arrays(pa.array(np.append(0, lengths.cumsum()).astype(np.int32)), pa.array(flat))
    entries = workloads.rescaled_entries(workloads.posterior_entries(workloads.keyboard_channel(0.2), dict.fromkeys(range(1, 27), 1 / 26)))
    entries = {k: round(1000 * x) for k, x in entries.items()} if exact else entries
    letters = range(1, 27)
    for patterns in ([(a,) for a in letters], [(a, b) for a in letters for b in letters], [(a, 0, b, c) for a in (1, 5) for b in letters for c in letters]):
        counted = []
        for choice in (True, False):
            monkeypatch.setattr(kernel.Ends, "pays", lambda *a, c=choice: c)
            own = kernel.Counter(patterns, kernel.Matrix(entries, exact))
            own.add(column)
            counted.append(own)
        a, b = counted
        assert a.sums == pytest.approx(b.sums, rel=1e-12) and a.squares == pytest.approx(b.squares, rel=1e-12) and a.tops.tolist() == b.tops.tolist()


def test_one_search_serves_match_and_rescaled_match(spark, monkeypatch):
    db = SequenceDb(noise.random_db(spark, 60, 12, 4), 4, "")
    entries = workloads.uniform_entries(4, 0.2)
    noisy = noise.uniform(db.frame, 0.2, 4)
    plain, rescaled = (mine.levelwise(noisy, x, 0.3, max_k=3).frequent for x in (entries, workloads.rescaled_entries(entries)))
    searches, real = [], mine.levelwise
    monkeypatch.setattr(mine, "levelwise", lambda *a, **o: searches.append(1) or real(*a, **o))
    found = {r.model: r.found for r in workloads.robustness(spark, db, (0.2,), 0.3, max_k=3).collect()}
    assert (found["match"], found["rescaled"]) == (len(plain), len(rescaled)) and len(searches) == 3
