"""Miners: the three-phase method and those it is compared with.

All return the same frequent patterns where they verify everything; they differ in the
passes over the full database that they take. The driver holds patterns, never
sequences.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from itertools import product

from pyspark.sql import DataFrame, SparkSession

from noisyseq.functions import compat, lattice
from noisyseq.functions.bounds import TIE
from noisyseq.functions.lattice import Pattern
from noisyseq.operators import border, collapse, match, phase1, phase2
from noisyseq.plans.ledger import Database, ScanLedger
from noisyseq.sources.storage import dropped, is_stored, stored


@dataclass
class Result:
    """Frequent patterns with exact match where it was counted, by the sample otherwise, and how each was found."""

    match: dict[Pattern, float | None]
    provenance: dict[Pattern, str]
    ledger: ScanLedger
    labels: phase2.Labels | None = None
    levels: dict[int, int] = field(default_factory=dict)
    max_gap: int | None = 0

    @property
    def frequent(self) -> set[Pattern]:
        return set(self.match)

    @property
    def border(self) -> set[Pattern]:
        return border.maximal(self.match, self.max_gap)

    def frame(self, spark: SparkSession) -> DataFrame:
        tops = self.border
        rows = [(lattice.pid(p), list(p), lattice.size(p), len(p), x, self.provenance[p], p in tops) for p, x in sorted(self.match.items())]
        return spark.createDataFrame(rows, "pid string, elems array<int>, k int, span int, match double, provenance string, maximal boolean")


def database(db: DataFrame, matrix: DataFrame | dict | compat.Table | compat.Blocks, budget: int = 2000, n: int | None = None) -> Database:
    """The sequences as a stored table, so that no pass runs what built them again, with the matrix in a form that its size allows."""
    frame = db if is_stored(db) else stored(db.select("sid", "syms"), "sequences")
    return Database(frame.select("sid", "syms"), compat.source(matrix), frame.count() if n is None else n, budget)


def symbols_of(data: Database) -> list[int]:
    return data.matrix.truths()


def levelwise(db: DataFrame, matrix, threshold: float, budget: int = 2000, max_gap: int = 0, max_span: int = 64, max_k: int = 64) -> Result:
    """One level of patterns after the other over the full database."""
    data = database(db, matrix, budget)
    found = data.count({(s,) for s in symbols_of(data)}, "level", 1)
    levels, level = {1: len(found)}, {p for p, x in found.items() if x >= threshold - TIE}
    out = {p: found[p] for p in level}
    k = 1
    while level and k < max_k:
        k += 1
        fresh = lattice.candidates(level, max_gap, max_span)
        if not fresh:
            break
        levels[k] = len(fresh)
        found = data.count(fresh, "level", k)
        level = {p for p, x in found.items() if x >= threshold - TIE}
        out |= {p: found[p] for p in level}
    return Result(out, {p: "counted" for p in out}, data.ledger, levels=levels, max_gap=max_gap)


def support(db: DataFrame, m: int, threshold: float, **options) -> Result:
    """The support model: exact occurrences at the same threshold."""
    return levelwise(db, match.identity_entries(m), threshold, **options)


def lookahead(db: DataFrame, matrix, threshold: float, budget: int = 2000, max_gap: int = 0, max_span: int = 64, max_k: int = 64) -> Result:
    """A deterministic miner for long patterns: every pass counts the next level and the longest joins of what is frequent.

    Parts of a long join that proves frequent are frequent and are not counted.
    """
    data = database(db, matrix, budget)
    found = data.count({(s,) for s in symbols_of(data)}, "level", 1)
    level = {p for p, x in found.items() if x >= threshold - TIE}
    out: dict[Pattern, float | None] = {p: found[p] for p in level}
    inferred: set[Pattern] = set()
    tried: set[Pattern] = set()
    k = 1
    while level and k < max_k:
        k += 1
        fresh = lattice.candidates(level, max_gap, max_span)
        if not fresh:
            break
        long = {p for p in phase2.chains(level, max_span) if lattice.size(p) <= max_k} - tried - out.keys() - inferred if k > 2 else set()
        tried |= long
        ask = {p for p in fresh if p not in inferred} | long
        found = data.count(ask, "level", k) if ask else {}
        for p in long:
            if found[p] >= threshold - TIE:
                out[p] = found[p]
                inferred |= lattice.below(p, max_gap) - {p}
        level = {p for p in fresh if p in inferred or found.get(p, 0.0) >= threshold - TIE}
        out |= {p: found.get(p) for p in level if p not in out}
    for p in inferred:
        out.setdefault(p, None)
    kept = {p: x for p, x in out.items() if lattice.size(p) <= max_k}
    return Result(kept, {p: "counted" if x is not None else "implied" for p, x in kept.items()}, data.ledger, max_gap=max_gap)


def prepared(db: DataFrame, matrix, threshold: float, n: int, delta: float, spread: str, bound: str, search: str, seed: int, budget: int, max_gap: int, max_span: int, max_k: int, symbols: list[int] | None = None):
    """Phases 1 and 2, which the three-phase miner and sampling with level-wise verification share."""
    data = database(db, matrix, budget)
    began = time.time()
    first = phase1.run(data.frame, data.matrix, n, seed, data.n)
    data.ledger.rows = first.n
    data.ledger.note("symbols and sample", 0, len(first.match), began, first.cpu)
    frequent = sorted(s for s, x in first.match.items() if x >= threshold - TIE)
    whole = first.sample_size >= first.n
    sample = phase2.Sample(first.sample, max(first.sample_size, 1), data.matrix, threshold, delta, spread, bound, first.match, first.top, population=first.n if whole else None)
    labels = phase2.discover(sample, frequent, search, max_gap, max_span, max_k) if frequent and first.sample_size else phase2.Labels()
    for s in frequent:  # counted exactly in the first pass
        labels.label[(s,)], labels.match[(s,)] = "frequent", first.match[s]
    return first, data, labels


def finished(data: Database, labels: phase2.Labels, settled: collapse.Settled, threshold: float, verify: bool, max_gap: int) -> Result:
    sure = labels.of("frequent")
    out: dict[Pattern, float | None] = {p: labels.match.get(p) for p in sure}
    source = {p: "sample" for p in sure}
    for p in settled.frequent:
        out[p] = settled.match.get(p, labels.match.get(p))
        source[p] = "counted" if p in settled.match else "implied"
    if verify and out:
        ask = {p for p in out if source[p] != "counted" and len(p) > 1}
        exact = data.count(ask, "verify") if ask else {}
        for p, x in exact.items():
            out[p], source[p] = x, "counted"
        out = {p: x for p, x in out.items() if p not in exact or x >= threshold - TIE}
    return Result(out, {p: source[p] for p in out}, data.ledger, labels, max_gap=max_gap)


def three_phase(
    db: DataFrame,
    matrix,
    threshold: float,
    n: int = 10_000,
    delta: float = 1e-4,
    spread: str = "restricted",
    bound: str = "chernoff",
    search: str = "bfs",
    order: str = "layers",
    store: str = "explicit",
    max_layers: int | None = None,
    seed: int = 42,
    budget: int = 2000,
    max_gap: int = 0,
    max_span: int = 64,
    max_k: int = 64,
    verify: bool = False,
) -> Result:
    """Exact symbol pass with sampling; labels by the sample; border collapsing for what is ambiguous.

    Frequent by the sample is frequent but for the bound's delta; ``verify`` counts
    these exactly in one more pass or a few.
    """
    first, data, labels = prepared(db, matrix, threshold, n, delta, spread, bound, search, seed, budget, max_gap, max_span, max_k)
    count = lambda probes, r: data.count(probes, "collapse", r)
    if store == "implicit":
        tops = border.maximal_of_any(labels.of("ambiguous"))
        settled = collapse.run_implicit(tops, border.maximal_of_any(labels.of("frequent")), threshold, count, budget, max_gap)
        settled.frequent -= labels.of("frequent")
    else:
        settled = collapse.run(labels.of("ambiguous"), threshold, count, budget, order, max_layers, max_gap)
    result = finished(data, labels, settled, threshold, verify, max_gap)
    dropped(first.sample)
    return result


def sampled_levelwise(db: DataFrame, matrix, threshold: float, n: int = 10_000, delta: float = 1e-4, spread: str = "restricted", bound: str = "chernoff", search: str = "bfs", seed: int = 42, budget: int = 2000, max_gap: int = 0, max_span: int = 64, max_k: int = 64, verify: bool = False) -> Result:
    """The same sampling, then the ambiguous patterns level by level over the full database, lowest first."""
    first, data, labels = prepared(db, matrix, threshold, n, delta, spread, bound, search, seed, budget, max_gap, max_span, max_k)
    open_, settled = labels.of("ambiguous"), collapse.Settled()
    while open_:
        k = min(map(lattice.size, open_))
        probes = {p for p in open_ if lattice.size(p) == k}
        found = data.count(probes, "level", k)
        settled.match |= found
        open_ -= probes
        for p, x in found.items():
            (settled.frequent if x >= threshold - TIE else settled.infrequent).add(p)
        low = {p for p in probes if found[p] < threshold - TIE}
        # what lies above an infrequent pattern of this level needs no count: level by level up
        fallen = low
        while fallen:
            fallen = {p for p in open_ if lattice.parents(p, max_gap) & fallen}
            settled.infrequent |= fallen
            open_ -= fallen
    result = finished(data, labels, settled, threshold, verify, max_gap)
    dropped(first.sample)
    return result


def brute(sequences: list[list[int]], entries: dict[tuple[int, int], float], threshold: float, max_k: int = 3, max_gap: int = 0) -> dict[Pattern, float]:
    """All frequent patterns by their definition, in plain Python: for tiny data and tests."""
    symbols, out = sorted({t for t, _ in entries}), {}
    for k in range(1, max_k + 1):
        for gaps in product(range(max_gap + 1), repeat=k - 1):
            for own in product(symbols, repeat=k):
                p = (own[0],) + tuple(x for g, s in zip(gaps, own[1:], strict=True) for x in (*(0,) * g, s))
                total = 0.0
                for seq in sequences:
                    best = 0.0
                    for i in range(len(seq) - len(p) + 1):
                        value = 1.0
                        for j, s in enumerate(p):
                            if s:
                                value *= entries.get((s, seq[i + j]), 0.0)
                        best = max(best, value)
                    total += best
                if total / max(len(sequences), 1) >= threshold - TIE:
                    out[p] = total / max(len(sequences), 1)
    return out
