"""Engines, layers and stored tables against each other and against brute force."""

import random
from itertools import combinations
from types import SimpleNamespace

import pytest

from noisyseq.functions import compat, lattice
from noisyseq.operators import border, collapse, match, phase1, sampling
from noisyseq.plans import mine, workloads
from noisyseq.sources import fixtures, storage
from noisyseq.sources.sequences import SequenceDb
from noisyseq.streaming import tracker

from test_miners import frame, random_sequences


@pytest.mark.parametrize("max_gap", [0, 1, None])
def test_patterns_between_by_brute_force(max_gap):
    q, p = (1, 2, 0, 3, 1, 2, 4), (2,)
    for k in range(1, 7):
        expected = set()
        spots = [i for i, x in enumerate(q) if x]
        for keep in combinations(spots, k):
            r = lattice.canon(x if i in keep else 0 for i, x in enumerate(q))
            if lattice.is_sub(p, r) and (max_gap is None or lattice.widest_gap(r) <= max_gap):
                expected.add(r)
        assert set(lattice.between(p, q, k, max_gap)) == expected


def test_layers_halve_and_quarter():
    low, high = (1,), tuple(range(1, 10))
    found = list(lattice.layers([low], [high], 10**6, 0))
    assert [sorted({lattice.size(p) for p in layer}) for layer in found][:3] == [[5], [3], [7]]
    assert {p for layer in found for p in layer} == {tuple(range(1, n + 1)) for n in range(2, 10)}
    assert sum(map(len, lattice.layers([low], [high], 3, 0))) == 3
    assert len(list(lattice.layers([low], [high], 10**6, 0, most=1))) == 1
    # of a long pattern with wildcards free, only what fits is ever made
    assert len(lattice.halfway([(1,)], [tuple(range(1, 41))], 50, None)) == 50


def test_large_regions_are_settled_implicitly(monkeypatch):
    universe = border.expand([(1, 2, 3, 4, 5, 6, 7), (2, 2, 3), (8,), (5, 1, 1, 6)], 0)
    truth = border.expand([(1, 2, 3, 4), (5, 6), (5, 1, 1), (8,)], 0)
    undecided = {p for p in universe if lattice.size(p) > 1}
    count = lambda probes, r: {p: float(p in truth) for p in probes}
    rounds = []
    for most in (0, 10**6):
        monkeypatch.setattr(collapse, "EXPLICIT_MOST", most)
        for budget in (2, 5, 100):
            done = collapse.run(undecided, 0.5, count, budget, "layers", None, 0)
            assert done.frequent == undecided & truth and done.infrequent == undecided - truth
            assert max(done.rounds) <= budget
            rounds.append(len(done.rounds))
    assert rounds[:3] == sorted(rounds[:3], reverse=True) and rounds[3:] == sorted(rounds[3:], reverse=True)


def test_matrices_in_blocks_change_nothing(spark, monkeypatch):
    sequences = random_sequences(50, 5, 9)
    db, entries = frame(spark, sequences), fixtures.matrix(spark)
    whole = mine.three_phase(db, entries, 0.25, n=20, max_k=3, spread="unit", verify=True)
    monkeypatch.setattr(compat, "MAX_BROADCAST_ENTRIES", 6)
    assert isinstance(compat.source(entries), compat.Blocks)
    parts = mine.three_phase(db, entries, 0.25, n=20, max_k=3, spread="unit", verify=True)
    assert parts.frequent == whole.frequent == set(mine.brute(sequences, fixtures.entries(), 0.25, 3))
    assert parts.ledger.passes > whole.ledger.passes


def test_engines_agree(spark):
    db, c = frame(spark, random_sequences(40, 5, 12)), fixtures.matrix(spark)
    patterns = [(1, 2), (3, 0, 1), (2,), (5, 4, 3, 2), (1, 0, 0, 1)]
    answers = [{r.pid: r.match for r in match.database_match(db, patterns, c, engine).collect()} for engine in ("arrow", "anchor", "expr", "log", "sql")]
    for other in answers[1:]:
        assert other == pytest.approx(answers[0])
    pieces = match.chunk(db, 6, 3)
    assert {r.pid: r.total for r in match.totals(pieces, patterns, c).collect()} == pytest.approx({r.pid: r.total for r in match.totals(db, patterns, c).collect()})


def test_real_samples_at_any_budget(spark):
    """Phase 3 settles a real region; more budget never takes more passes."""
    own = random.Random(8)
    sequences = [[own.randint(1, 4) for _ in range(own.randint(4, 14))] for _ in range(120)]
    db, expected = frame(spark, sequences), None
    for options in ({"order": "layers"}, {"order": "greedy"}, {"store": "implicit"}):
        passes = []
        for budget in (4, 16, 10**6):
            found = mine.three_phase(db, match.identity_entries(4), 0.2, n=40, max_k=5, spread="unit", verify=True, budget=budget, **options)
            expected = expected or set(mine.brute(sequences, match.identity_entries(4), 0.2, 5))
            assert found.frequent == expected
            passes.append(sum(s.phase == "collapse" for s in found.ledger.scans))
        assert passes == sorted(passes, reverse=True) and passes[-1] <= 1 < passes[0], options


def test_cpu_is_counted(spark):
    found = mine.levelwise(frame(spark, random_sequences(200, 5, 30)), fixtures.entries(), 0.2, max_k=2)
    assert sum(s.cpu_ms for s in found.ledger.scans) > 0


def test_first_pass_variants_and_samples(spark):
    db = SequenceDb(frame(spark, random_sequences(300, 5, 9)), 5, "")
    rows = workloads.first_pass_variants(spark, db, fixtures.matrix(spark)).collect()
    assert len(rows) == 5 and all(r.once == pytest.approx(r.each) for r in rows)
    assert "Exchange hashpartitioning(sid" not in phase1.per_sequence(db.frame, fixtures.matrix(spark))._jdf.queryExecution().toString()
    assert 100 < sampling.bernoulli(db.frame, 0.5).count() < 200
    assert 60 < sampling.stratified(db.frame.selectExpr("*", "sid % 2 AS side"), "side", {0: 0.5, 1: 0.1}).count() < 130


def test_windowed_stream_is_built(spark, tmp_path):
    events = "/root/testdata/sf0.001/events.parquet"
    stream = tracker.windowed_symbol_match(tracker.event_stream(spark, events), fixtures.matrix(spark))
    assert stream.isStreaming and stream.columns == ["window", "truth", "total", "users"]


def test_keyboard_channel_is_a_channel():
    rows = workloads.keyboard_channel(0.2)
    assert sorted(rows) == list(range(1, 27)) and all(sum(p for _, p in own) == pytest.approx(1) for own in rows.values())
    assert {o for o, _ in rows[1]} == {1, 17, 23, 19, 26}  # a: q, w, s, z


def test_stored_tables(spark):
    table = storage.stored(spark.range(10), "numbers")
    assert storage.is_stored(table) and table.count() == 10
    storage.dropped(table)
    cluster = SimpleNamespace(conf=SimpleNamespace(get=lambda name, default=None: None), sparkContext=SimpleNamespace(master="spark://elsewhere:7077"))
    with pytest.raises(RuntimeError):
        storage.shared_dir(cluster)
