"""Worked examples with recomputed values."""

import math

import pytest
from pyspark.sql import functions as F

from noisyseq.functions import bounds, compat, lattice
from noisyseq.functions import expressions as E
from noisyseq.operators import collapse, match, phase1
from noisyseq.sources import fixtures

SYMBOL = {1: 0.7, 2: 0.8, 3: 0.3875, 4: 0.425, 5: 0.075}
PAIRS = {
    (1, 1): 0.07, (1, 2): 0.2025, (1, 3): 0.02, (1, 4): 0.025, (1, 5): 0.00375,
    (2, 1): 0.39125, (2, 2): 0.21, (2, 3): 0.16, (2, 4): 0.051875, (2, 5): 0.03,
    (3, 1): 0.165, (3, 2): 0.07, (3, 3): 0.035, (3, 4): 0.13625, (3, 5): 0.0,
    (4, 1): 0.07, (4, 2): 0.32125, (4, 3): 0.0225, (4, 4): 0.0425, (4, 5): 0.00375,
    (5, 1): 0.03375, (5, 2): 0.005625, (5, 3): 0.0075, (5, 4): 0.028125, (5, 5): 0.0,
}


def values(frame, key="pid", value="match"):
    return {r[key]: r[value] for r in frame.collect()}


def test_matrix_is_valid(spark):
    c = fixtures.matrix(spark)
    assert compat.validate(c, 5).count() == 0
    asked = spark.createDataFrame([(1, 2), (2, 1), (0, 3), (1, 5)], "truth int, observed int")
    assert sorted((r.truth, r.observed, r.p) for r in compat.lookup(c, asked).collect()) == [(0, 3, 1.0), (1, 2, 0.1), (1, 5, 0.0), (2, 1, 0.05)]


@pytest.mark.parametrize("engine", ["arrow", "expr", "sql"])
def test_pair_matches(spark, engine):
    found = values(match.database_match(fixtures.sequences(spark), PAIRS, fixtures.matrix(spark), engine))
    for p, x in PAIRS.items():
        assert found.get(lattice.pid(p), 0.0) == pytest.approx(x, abs=1e-12)


def test_symbols_and_chain(spark):
    db, c = fixtures.sequences(spark), fixtures.matrix(spark)
    for distinct in (True, False):
        assert values(phase1.symbol_match(db, c, distinct), "sym") == pytest.approx(SYMBOL)
    chain = [(3,), (3, 2), (3, 2, 2), (3, 2, 2, 1)]
    both = {r.pid: (r.support, r.match) for r in match.compare(db, chain, c, 5).collect()}
    assert [both[lattice.pid(p)][0] for p in chain] == [0.5, 0, 0, 0]
    assert [both[lattice.pid(p)][1] for p in chain] == pytest.approx([0.3875, 0.07, 0.016, 0.01305])


def test_windows_and_alignment(spark):
    c = fixtures.matrix(spark)
    db = spark.createDataFrame([(1, [1, 2, 2, 3, 4, 1], [1, 2])], "sid long, syms array<int>, elems array<int>")
    table = E.dense(c, 5)
    row = db.select(E.window_matches(F.col("elems"), F.col("syms"), table, 5).alias("w"), E.best_alignment(F.col("elems"), F.col("syms"), table, 5).alias("b"), E.log_sequence_match(F.col("elems"), F.col("syms"), table, 5).alias("l")).first()
    assert row.w == pytest.approx([0.72, 0.08, 0.005, 0, 0])
    assert (row.b.value, row.b.start) == (pytest.approx(0.72), 1)
    assert row.l == pytest.approx(math.log(0.72))
    gap = spark.createDataFrame([(1, [1, 2, 2], [1, 0, 2]), (2, [1], [1, 2])], "sid long, syms array<int>, elems array<int>")
    assert [r.m for r in gap.select("sid", E.sequence_match(F.col("elems"), F.col("syms"), table, 5).alias("m")).orderBy("sid").collect()] == pytest.approx([0.72, 0.0])


def test_redistribution_sums_to_one(spark):
    rows = match.redistribute((2, 2), fixtures.matrix(spark)).collect()
    assert len(rows) == 9 and sum(r.share for r in rows) == pytest.approx(1)
    assert {r.pid: r.share for r in rows}["2.2"] == pytest.approx(0.64)


def test_bounds():
    assert bounds.epsilon(1, 1e-4, 10_000) == pytest.approx(0.0214597, abs=1e-7)
    assert bounds.epsilon(0.05, 1e-4, 10_000) / bounds.epsilon(1, 1e-4, 10_000) == pytest.approx(0.05)
    assert bounds.sample_size(bounds.epsilon(1, 1e-4, 10_000), 1, 1e-4) in (10_000, 10_001)
    assert bounds.tail(0.02, 1, 5000) == pytest.approx(bounds.tail(0.01, 1, 5000) ** 4)
    assert bounds.label(0.5, 0.5, 0.0) == "ambiguous"


def test_subpatterns():
    assert lattice.is_sub((1, 0, 3), (1, 2, 3)) and lattice.is_sub((2,), (1, 2, 3)) and not lattice.is_sub((1, 3), (1, 2, 3))
    assert lattice.canon([0, 1, 0, 2, 0]) == (1, 0, 2)
    signature = (3, 0, 0, 1, 0, 0, 0, 0, 0, 2, 0, 0, 4)
    assert lattice.size(signature) == 4 and len(signature) == 13 and lattice.widest_gap(signature) == 5


def test_halfway_layer_and_collapse():
    top = (1, 2, 3, 4, 5)
    layer = set(lattice.halfway([(1,)], [top]))
    assert layer == {lattice.parse(x) for x in ("1.2.3", "1.2.0.4", "1.2.0.0.5", "1.0.3.4", "1.0.3.0.5", "1.0.0.4.5")}
    undecided = set(lattice.interval((1,), top)) - {(1,), top}
    frequent = {(1, 2, 3), (1, 2, 0, 0, 5)}
    left = collapse.propagate(undecided, {p: p in frequent for p in layer})
    assert left == {(1, 0, 0, 4)}
    chain = [(1, 2), (1, 2, 3), (1, 2, 3, 4), (1, 2, 3, 4, 5), (1, 2, 3, 4, 5, 6)]
    power = collapse.power(chain, 0)
    assert max(power, key=power.get) == chain[2] and power[chain[2]] == 2


def test_storage():
    assert compat.ENTRY_BYTES * 10_000 * 10_000 // 10 == 40_000_000
