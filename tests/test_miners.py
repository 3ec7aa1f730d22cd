"""All miners return the same patterns; properties of match."""

import random

import pytest

from noisyseq.functions import bounds, compat, lattice
from noisyseq.operators import border, collapse, match, phase2, sampling
from noisyseq.plans import metrics, mine, workloads
from noisyseq.sources import fixtures, noise


def random_sequences(n, m, length, seed=5):
    own = random.Random(seed)
    return [[own.randint(1, m) for _ in range(own.randint(1, length))] for _ in range(n)]


def frame(spark, sequences):
    return spark.createDataFrame([(i, s, len(s)) for i, s in enumerate(sequences)], "sid long, syms array<int>, len int")


@pytest.mark.parametrize("max_gap", [0, 1])
def test_miners_agree(spark, max_gap):
    sequences = random_sequences(60, 5, 9)
    db, entries, t = frame(spark, sequences), fixtures.entries(), 0.25
    expected = mine.brute(sequences, entries, t, 3, max_gap)
    options = {"max_k": 3, "max_gap": max_gap}
    found = mine.levelwise(db, entries, t, **options)
    assert found.frequent == set(expected)
    for p, x in expected.items():
        assert found.match[p] == pytest.approx(x)
    assert mine.lookahead(db, entries, t, **options).frequent == set(expected)
    whole = {"n": 10**6, "spread": "unit", "verify": True, **options}
    for extra in ({}, {"order": "greedy", "budget": 3}, {"store": "implicit", "budget": 5}, {"max_layers": 1}, {"search": "dfs"}, {"search": "lookahead"}):
        assert mine.three_phase(db, entries, t, **whole, **extra).frequent == set(expected), extra
    assert mine.sampled_levelwise(db, entries, t, **whole).frequent == set(expected)


def test_collapse_variants_and_budgets():
    universe = border.expand([(1, 2, 3, 4, 5, 6), (2, 2, 3)], 0)
    truth = border.expand([(1, 2, 3, 4), (5, 6)], 0)
    undecided = {p for p in universe if lattice.size(p) > 1}
    count = lambda probes, r: {p: 1.0 if p in truth else 0.0 for p in probes}
    rounds = []
    for budget in (1, 5, 10**6):
        for order in ("layers", "greedy"):
            done = collapse.run(undecided, 0.5, count, budget, order, None, 0)
            assert done.frequent == undecided & truth
            assert done.frequent | done.infrequent == undecided
        rounds.append(len(done.rounds))
    assert rounds == sorted(rounds, reverse=True) and rounds[-1] == 1
    implicit = collapse.run_implicit(border.maximal_of_any(undecided), [(s,) for s in range(1, 7)], 0.5, count, 4, 0)
    assert implicit.frequent >= undecided & truth and not implicit.frequent & (undecided - truth)


def test_open_pattern_above_no_border_element_is_settled():
    done = collapse.run({(1, 0, 0, 1)}, 0.5, lambda probes, r: {p: 0.4 for p in probes}, 10, "layers", None, 2)
    assert done.infrequent == {(1, 0, 0, 1)}


def test_monotone_identity_and_uniform(spark):
    sequences = [s for s in random_sequences(40, 4, 8) if len(s) >= 3]
    db = frame(spark, sequences)
    entries = {(t, o): p for (t, o), p in fixtures.entries().items() if t < 5 and o < 5}
    patterns = [p for k in (1, 2, 3) for p in border.expand([(1, 2, 3)], None) | border.expand([(4, 0, 1)], None) if lattice.size(p) == k]
    found = {lattice.parse(r.pid): r.total for r in match.totals(db, patterns, entries).collect()}
    for p in patterns:
        for q in lattice.parents(p):
            assert found[p] <= found[q] + 1e-12
    support = {r.pid: r.support for r in match.database_support(db, [(1, 2)], 4).collect()}
    assert support["1.2"] == pytest.approx(sum(any(s[i : i + 2] == [1, 2] for i in range(len(s))) for s in sequences) / len(sequences))
    even = {r.pid: r.match for r in match.database_match(db, [(1, 2), (3, 3), (2,)], compat.uniform(spark, 4)).collect()}
    assert even["1.2"] == pytest.approx(1 / 16) == even["3.3"] and even["2"] == pytest.approx(1 / 4)


def test_chunks_change_nothing(spark):
    db = frame(spark, random_sequences(20, 5, 40))
    patterns, c = [(1, 2), (3, 0, 1), (2,)], fixtures.matrix(spark)
    whole = {r.pid: r.match for r in match.database_match(db, patterns, c, "expr").collect()}
    assert {r.pid: r.match for r in match.chunked_match(db, patterns, c, 7).collect()} == pytest.approx(whole)


def test_partitioning_changes_nothing(spark):
    db = frame(spark, random_sequences(50, 5, 12))
    runs = [{r.pid: r.total for r in match.totals(x, [(1, 2), (2, 2)], fixtures.units(), exact=True).collect()} for x in (db.coalesce(1), db.repartition(7))]
    assert runs[0] == runs[1]


def test_samples(spark):
    db = frame(spark, [[1]] * 200)
    assert sampling.bottom_n(db, 50).count() == 50 and sampling.bottom_n(db, 0).count() == 0 and sampling.bottom_n(db, 999).count() == 200
    assert {r.sid for r in sampling.bottom_n(db, 50, 1).collect()} != {r.sid for r in sampling.bottom_n(db, 50, 2).collect()}
    hits = [0] * 10
    for seed in range(400):
        picked = sampling.sequential(range(10), 3, 10, seed)
        assert len(picked) == 3
        for i in picked:
            hits[i] += 1
    assert all(70 < h < 170 for h in hits)


def test_labels_close_and_degenerate_bound(spark):
    labels = phase2.Labels({(1, 2): "frequent", (1,): "ambiguous", (2,): "ambiguous"})
    phase2.close_labels(labels, 0)
    assert labels.of("frequent") == {(1, 2), (1,), (2,)}
    sample = phase2.Sample(frame(spark, [[1, 2]]), 1, fixtures.entries(), 0.1, symbol_match={1: 1.0})
    with pytest.warns(UserWarning):
        sample.check()


def test_matrices(spark):
    wrong = compat.perturb(compat.uniform_noise(spark, 6, 0.2), 0.1)
    assert compat.validate(wrong, 6).count() == 0
    assert compat.validate(compat.neighbour(spark, 6, 0.2), 6).count() == 0
    assert compat.validate(compat.sparse_random(spark, 30, 0.2), 30).count() == 0
    pairs = spark.createDataFrame([(1, 1), (1, 1), (2, 1), (2, 2)], "truth int, observed int")
    assert {(r.truth, r.observed): r.p for r in compat.learn(pairs).collect()} == pytest.approx({(1, 1): 2 / 3, (2, 1): 1 / 3, (2, 2): 1.0})
    rescaled = compat.rescale_rows(fixtures.matrix(spark))
    assert max(r.p for r in rescaled.collect()) == 1.0


def test_noise_rate_and_motif(spark):
    db = noise.random_db(spark, 300, 40, 6)
    clean = {r.sid: r.syms for r in db.collect()}
    noisy = {r.sid: r.syms for r in noise.uniform(db, 0.3, 6).collect()}
    changed = sum(a != b for s in clean for a, b in zip(clean[s], noisy[s], strict=True)) / sum(map(len, clean.values()))
    assert changed == pytest.approx(0.3, abs=0.02)
    planted = noise.plant_motif(db, [1, 0, 2, 3], 0.5)
    share = {r.pid: r.support for r in match.database_support(planted, [(1, 0, 2, 3)], 6).collect()}["1.0.2.3"]
    assert share > 0.45


def test_concealed_substitution_is_found_by_match(spark):
    """Three substitutions hide a pattern from support; match still sees it."""
    db = frame(spark, [[4, 5, 6]] * 5 + [[7, 8]] * 5)
    entries = {(s, s): 0.8 for s in range(1, 9)} | {(1, 4): 0.2, (2, 5): 0.2, (3, 6): 0.2}
    assert {r.pid: r.total for r in match.totals(db, [(1, 2, 3)], match.identity_entries(8)).collect()}["1.2.3"] == 0
    assert {r.pid: r.total for r in match.totals(db, [(1, 2, 3)], entries).collect()}["1.2.3"] > 0


def test_measures():
    assert metrics.accuracy([1, 2], [2, 3]) == 0.5 and metrics.completeness([], []) == 1.0
    labels = phase2.Labels({(1,): "frequent", (2,): "infrequent"})
    errors = metrics.error_rate(labels, {(1,): 0.1, (2,): 0.9}, 0.5)
    assert errors["false_frequent"] == 1.0 and errors["false_infrequent"] == 1.0
    assert metrics.missed_histogram([], {(1,): 0.52}, 0.5) == {0: 1}


@pytest.mark.parametrize("sequences", [[], [[1]], [[1, 2]] * 3])
def test_small_databases(spark, sequences):
    db = frame(spark, sequences)
    for run in (lambda: mine.levelwise(db, fixtures.entries(), 0.5, max_k=3), lambda: mine.three_phase(db, fixtures.entries(), 0.5, n=10, max_k=3, spread="unit", verify=True)):
        assert run().frequent == set(mine.brute(sequences, fixtures.entries(), 0.5, 3)) if sequences else run().frequent == set()


def test_unit_spread_rarely_errs(spark):
    """Mislabels of the unit spread stay within delta, with room for chance."""
    own = random.Random(3)
    population = [1.0 if own.random() < 0.3 else 0.0 for _ in range(4000)]
    mean, wrong = sum(population) / len(population), 0
    for _ in range(300):
        s = [own.choice(population) for _ in range(100)]
        wrong += bounds.label(sum(s) / 100, mean, bounds.epsilon(1, 0.1, 100)) == "infrequent"
    assert wrong / 300 <= 0.1


def test_workload_rows(spark):
    from noisyseq.sources.sequences import SequenceDb

    db = SequenceDb(frame(spark, random_sequences(40, 5, 10)), 5, "")
    rows = workloads.robustness(spark, db, (0.2,), 0.4, max_k=2).collect()
    assert {r.model for r in rows} == {"support", "match", "rescaled"}
    found = workloads.miners(spark, db, fixtures.entries(), (0.3,), n=40, max_k=3).collect()
    assert len({r.frequent for r in found}) == 1


def test_first_pass_gives_both(spark):
    from noisyseq.operators import phase1

    db, n = frame(spark, random_sequences(400, 5, 9)), 400
    for size in (50, 400, 0):
        first = phase1.run(db, fixtures.entries(), size, 7)
        separate = {r.sym: (r.match, r.top) for r in phase1.symbol_match(db, fixtures.matrix(spark)).collect()}
        assert first.n == n and {s: (first.match[s], first.top[s]) for s in separate} == {s: pytest.approx(x) for s, x in separate.items()}
        assert {r.sid for r in first.sample.collect()} == {r.sid for r in sampling.bottom_n(db, size, 7).collect()}
