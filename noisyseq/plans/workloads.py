"""The experiments: one function each, a row for each setting."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from noisyseq.functions import compat, lattice
from noisyseq.functions.bounds import TIE
from noisyseq.operators import match, phase1, phase2
from noisyseq.plans import metrics, mine
from noisyseq.sources import noise
from noisyseq.sources.sequences import SequenceDb
from noisyseq.sources.storage import dropped, is_stored, stored


def uniform_entries(m: int, alpha: float) -> dict[tuple[int, int], float]:
    """The uniform-noise matrix on the driver, for alphabets of checked size."""
    if m * m > 1_000_000:
        raise ValueError("a dense matrix of this alphabet is a frame: compat.uniform_noise")
    off = alpha / max(m - 1, 1)
    return {(t, o): (1 - alpha if t == o else off) for t in range(1, m + 1) for o in range(1, m + 1) if t == o or off}


def row_maxima(entries: dict[tuple[int, int], float]) -> dict[int, float]:
    top: dict[int, float] = {}
    for (t, _), p in entries.items():
        top[t] = max(top.get(t, 0.0), p)
    return top


def rescaled_entries(entries: dict[tuple[int, int], float]) -> dict[tuple[int, int], float]:
    top = row_maxima(entries)
    return {(t, o): p / top[t] for (t, o), p in entries.items()}


def neighbour_channel(m: int, alpha: float) -> dict[int, list[tuple[int, float]]]:
    """Observed symbols of each true one where values slip into bins beside them."""
    rows = {}
    for t in range(1, m + 1):
        near = [o for o in (t - 1, t + 1) if 1 <= o <= m]
        rows[t] = [(t, 1 - alpha if near else 1.0), *((o, alpha / len(near)) for o in near)]
    return rows


def posterior_entries(rows: dict[int, list[tuple[int, float]]], prior: dict[int, float]) -> dict[tuple[int, int], float]:
    """True given observed, from observed given true and the symbols' shares."""
    joint = {(t, o): q * prior.get(t, 0.0) for t, own in rows.items() for o, q in own}
    total: dict[int, float] = {}
    for (_, o), x in joint.items():
        total[o] = total.get(o, 0.0) + x
    return {k: x / total[k[1]] for k, x in joint.items() if x > 0}


# Letters of a keyboard, row by row.
KEYS = ("qwertyuiop", "asdfghjkl", "zxcvbnm")


def keyboard_channel(alpha: float) -> dict[int, list[tuple[int, float]]]:
    """Observed letters of each typed one where fingers slip to keys beside, above or below; a is 1."""
    at = {c: (y, x + y / 2) for y, row in enumerate(KEYS) for x, c in enumerate(row)}
    code, rows = lambda c: ord(c) - 96, {}
    for c, (y, x) in at.items():
        near = [d for d, (v, u) in at.items() if d != c and abs(v - y) <= 1 and abs(u - x) <= 1]
        rows[code(c)] = [(code(c), 1 - alpha), *((code(d), alpha / len(near)) for d in sorted(near))]
    return dict(sorted(rows.items()))


def realistic_noise(spark: SparkSession, db: SequenceDb, alphas: Sequence[float], threshold: float, max_k: int = 3, seed: int = 42, rows=None) -> DataFrame:
    """Robustness under substitutions that prefer neighbours (``rows``: alpha to a channel), with the matrix that Bayes' rule gives for the data's own shares."""
    frame, cores = db.frame, spark.sparkContext.defaultParallelism
    data = kept(SequenceDb(frame.repartition(2 * cores, "sid") if frame.rdd.getNumPartitions() < cores else frame, db.m, db.sql, db.labels))
    counts = data.frame.selectExpr("explode(syms) AS s").groupBy("s").count().collect()
    prior = {r.s: r["count"] / sum(x["count"] for x in counts) for r in counts}
    slips = rows or (lambda a: neighbour_channel(db.m, a))
    matrix = lambda a: posterior_entries(slips(a), prior)
    channel = lambda frame, a: noise.channel(frame, slips(a), seed)
    found = robustness(spark, data, alphas, threshold, max_k, matrix=matrix, channel=channel)
    dropped(data.frame)
    return found


ROBUST = "alpha double, model string, k int, found long, reference long, common long, accuracy double, completeness double"


def robustness(spark: SparkSession, db: SequenceDb, alphas: Sequence[float], threshold: float, max_k: int = 12, by_size: bool = False, budget: int = 5000, seed: int = 42, matrix=None, channel=None) -> DataFrame:
    """Support, match and row-rescaled match on noisy copies against support on the clean data.

    Rescaling divides every window's value by the same maxima, 1 at most, so what match finds is among what
    rescaled match finds, and its values are those times the maxima: one search serves both.
    """
    options = {"budget": budget, "max_k": max_k}
    data, rows = db if is_stored(db.frame) else kept(db), []
    clean = mine.support(data.frame, db.m, threshold, **options).frequent
    for alpha in alphas:
        noisy = stored(channel(data.frame, alpha) if channel else noise.uniform(data.frame, alpha, db.m, seed), "noisy")
        entries = matrix(alpha) if matrix else uniform_entries(db.m, alpha)
        top = row_maxima(entries)
        rescaled = mine.levelwise(noisy, rescaled_entries(entries), threshold, **options).match
        plain = {p for p, x in rescaled.items() if x * math.prod(top[s] for s in p if s) >= threshold - TIE}
        for model, found in (("support", mine.support(noisy, db.m, threshold, **options).frequent), ("match", plain), ("rescaled", set(rescaled))):
            for k in range(1, max_k + 1) if by_size else (0,):
                f, r = ({p for p in x if not k or lattice.size(p) == k} for x in (found, clean))
                rows.append((float(alpha), model, k, len(f), len(r), len(f & r), metrics.accuracy(f, r), metrics.completeness(f, r)))
        dropped(noisy)
    if data is not db:
        dropped(data.frame)
    return spark.createDataFrame(rows, ROBUST)


def matrix_error(spark: SparkSession, db: SequenceDb, errors: Sequence[float], alpha: float, threshold: float, max_k: int = 6, budget: int = 5000, seed: int = 42) -> DataFrame:
    """Match on noisy data with a matrix in error, against support on the data without noise."""
    clean = stored(db.frame.select("sid", "syms"), "sequences")
    reference = mine.support(clean, db.m, threshold, budget=budget, max_k=max_k).frequent
    noisy = stored(noise.uniform(clean, alpha, db.m, seed), "noisy")
    right, rows = compat.uniform_noise(spark, db.m, alpha), []
    for e in errors:
        found = mine.levelwise(noisy, compat.perturb(right, e, seed) if e else right, threshold, budget=budget, max_k=max_k).frequent
        rows.append((float(e), len(found), len(reference), len(found & reference), metrics.accuracy(found, reference), metrics.completeness(found, reference)))
    dropped(clean, noisy)
    return spark.createDataFrame(rows, "error double, found long, reference long, common long, accuracy double, completeness double")


def candidates_by_level(spark: SparkSession, db: SequenceDb, alphas: Sequence[float], threshold: float, max_k: int = 50, budget: int = 5000, seed: int = 42) -> DataFrame:
    """Candidates of each level under both models, by noise."""
    clean, rows = stored(db.frame.select("sid", "syms"), "sequences"), []
    for alpha in alphas:
        noisy = stored(noise.uniform(clean, alpha, db.m, seed), "noisy") if alpha else clean
        for model, entries in (("support", match.identity_entries(db.m)), ("match", uniform_entries(db.m, alpha))):
            levels = mine.levelwise(noisy, entries, threshold, budget=budget, max_k=max_k).levels
            rows += [(float(alpha), model, k, n) for k, n in sorted(levels.items())]
        if alpha:
            dropped(noisy)
    dropped(clean)
    return spark.createDataFrame(rows, "alpha double, model string, k int, candidates long")


def labelled(db: SequenceDb, entries: dict, threshold: float, n: int, delta: float = 1e-4, spread: str = "restricted", bound: str = "chernoff", max_k: int = 8, seed: int = 42, search: str = "bfs") -> phase2.Labels:
    """Phases 1 and 2 alone."""
    first, _, labels = mine.prepared(db.frame, entries, threshold, n, delta, spread, bound, search, seed, 5000, 0, 256, max_k)
    dropped(first.sample)
    return labels


def kept(db: SequenceDb) -> SequenceDb:
    """The database as a stored table, for experiments that read it often."""
    return SequenceDb(stored(db.frame.select("sid", "syms"), "sequences"), db.m, db.sql, db.labels)


def sample_sizes(spark: SparkSession, db: SequenceDb, sizes: Sequence[int], alphas: Sequence[float], threshold: float, max_k: int = 6, seed: int = 42) -> DataFrame:
    """Ambiguous patterns by sample size and noise."""
    rows, clean = [], kept(db)
    for alpha in alphas:
        noisy = kept(SequenceDb(noise.uniform(clean.frame, alpha, db.m, seed), db.m, "")) if alpha else clean
        entries = uniform_entries(db.m, alpha) if alpha else match.identity_entries(db.m)
        for n in sizes:
            rows.append((float(alpha), n, metrics.ambiguous(labelled(noisy, entries, threshold, n, max_k=max_k, seed=seed))))
        if alpha:
            dropped(noisy.frame)
    dropped(clean.frame)
    return spark.createDataFrame(rows, "alpha double, n long, ambiguous long")


def spreads(spark: SparkSession, db: SequenceDb, entries: dict, threshold: float, n: int, delta: float = 1e-4, max_k: int = 8, seed: int = 42) -> DataFrame:
    """Mean spread and ambiguous patterns of each level by kind of spread, and their ratio to those of the unit spread."""
    rows, own, unit = [], kept(db), None
    for kind in ("unit", "restricted", "sound"):
        labels = labelled(own, entries, threshold, n, delta, kind, max_k=max_k, seed=seed)
        unit = labels if unit is None else unit
        mean, ratio = metrics.average_spread(labels), metrics.ambiguous_ratio(labels, unit)
        for k in sorted(mean):
            rows.append((kind, k, mean[k], sum(lattice.size(p) == k for p in labels.of("ambiguous")), ratio.get(k)))
    dropped(own.frame)
    return spark.createDataFrame(rows, "spread string, k int, mean_spread double, ambiguous long, ratio_to_unit double")


CONFIDENCE = "delta double, seed int, ambiguous long, frequent long, error_rate double, false_frequent double, false_infrequent double, missed long, bucket int, missed_in_bucket long"


def confidence(spark: SparkSession, db: SequenceDb, entries: dict, threshold: float, n: int, deltas: Sequence[float], spread: str = "restricted", max_k: int = 5, seeds: Sequence[int] = (42,)) -> DataFrame:
    """Ambiguous patterns and error rate by delta and draw, with a row for each step of 5 % over the threshold in which patterns were missed (null: none was)."""
    rows, own = [], kept(db)
    truth = mine.levelwise(own.frame, entries, threshold, max_k=max_k, budget=5000).match
    for delta in deltas:
        for seed in seeds:
            labels = labelled(own, entries, threshold, n, delta, spread, max_k=max_k, seed=seed)
            errors = metrics.error_rate(labels, truth, threshold)
            missed = metrics.missed_histogram(labels.possible(), truth, threshold)
            facts = (float(delta), seed, metrics.ambiguous(labels), len(truth), errors["error_rate"], errors["false_frequent"], errors["false_infrequent"], sum(missed.values()))
            rows += [(*facts, bucket, count) for bucket, count in sorted(missed.items())] or [(*facts, None, 0)]
    dropped(own.frame)
    return spark.createDataFrame(rows, CONFIDENCE)


MINERS = "threshold double, miner string, passes long, probes long, wall_ms long, cpu_ms long, frequent long, longest long, border_gap long, decay double"


def miners(spark: SparkSession, db: SequenceDb, entries: dict, thresholds: Sequence[float], n: int, budget: int = 2000, max_k: int = 256, delta: float = 1e-4, seed: int = 42) -> DataFrame:
    """Passes, patterns counted, wall and counting CPU time of each miner; ``frequent`` is the same for all where nothing was mislabelled.

    ``border_gap``: levels between the longest pattern that the sample calls frequent and the
    longest frequent one; ``decay``: mean match of a level as a share of the level below's.
    """
    rows, own = [], kept(db)
    options = {"budget": budget, "max_k": max_k, "max_span": max_k}
    for t in thresholds:
        for name, run in (
            ("border collapsing", lambda t=t: mine.three_phase(own.frame, entries, t, n=n, delta=delta, seed=seed, **options)),
            ("border collapsing, greedy", lambda t=t: mine.three_phase(own.frame, entries, t, n=n, delta=delta, seed=seed, order="greedy", **options)),
            ("sampled level-wise", lambda t=t: mine.sampled_levelwise(own.frame, entries, t, n=n, delta=delta, seed=seed, **options)),
            ("look-ahead", lambda t=t: mine.lookahead(own.frame, entries, t, **options)),
            ("level-wise", lambda t=t: mine.levelwise(own.frame, entries, t, **options)),
        ):
            found = run()
            scans = found.ledger.scans
            gap = metrics.border_gap(found.labels.of("frequent"), found.frequent) if found.labels else None
            decay = metrics.level_decay(found.match)
            mean = sum(decay.values()) / len(decay) if decay else None
            rows.append((float(t), name, found.ledger.passes, found.ledger.probes, sum(s.wall_ms for s in scans), sum(s.cpu_ms for s in scans), len(found.frequent), max(map(lattice.size, found.frequent), default=0), gap, mean))
    dropped(own.frame)
    return spark.createDataFrame(rows, MINERS)


def alphabet_sizes(spark: SparkSession, sizes: Sequence[int], n_sequences: int, length: int, threshold: float, sample: int, density: float = 0.1, max_k: int = 4, seed: int = 42) -> DataFrame:
    """Passes and time by alphabet size on random sequences with a sparse matrix; storage of the matrix."""
    rows = []
    for m in sizes:
        frame = stored(noise.random_db(spark, n_sequences, length, m, seed), "sequences")
        sparse = stored(compat.sparse_random(spark, m, density, seed), "matrix")
        found = mine.three_phase(frame, sparse, threshold, n=sample, max_k=max_k, seed=seed)
        scans = found.ledger.scans
        rows.append((m, found.ledger.passes, found.ledger.probes, sum(s.wall_ms for s in scans), sum(s.cpu_ms for s in scans), len(found.frequent), compat.matrix_bytes(sparse)))
        dropped(frame, sparse)
    return spark.createDataFrame(rows, "m long, passes long, probes long, wall_ms long, cpu_ms long, frequent long, matrix_bytes long")


def first_pass_variants(spark: SparkSession, db: SequenceDb, matrix: DataFrame) -> DataFrame:
    """Symbol match with and without looking each distinct symbol up once: the same values."""
    a = phase1.symbol_match(db.frame, matrix, distinct=True).selectExpr("sym", "match AS once")
    return a.join(phase1.symbol_match(db.frame, matrix, distinct=False).selectExpr("sym", "match AS each"), "sym")
