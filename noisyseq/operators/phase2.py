"""The second phase: which patterns are frequent, ambiguous or infrequent by the sample.

Only patterns none of whose parts is infrequent are counted. Breadth-first goes level by
level; depth-first grows one family of patterns to its end before the next;
look-ahead also counts long joins, and takes all parts of one that is frequent as
frequent without counting them.
"""

from __future__ import annotations

import warnings
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from noisyseq.functions import bounds, lattice
from noisyseq.functions.compat import Blocks, Table
from noisyseq.functions.lattice import Pattern
from noisyseq.operators import border, match


@dataclass
class Labels:
    """Label, sample match, spread and half-width of each pattern that was looked at."""

    label: dict[Pattern, str] = field(default_factory=dict)
    match: dict[Pattern, float] = field(default_factory=dict)
    spread: dict[Pattern, float] = field(default_factory=dict)
    half: dict[Pattern, float] = field(default_factory=dict)
    counted: int = 0

    def of(self, label: str) -> set[Pattern]:
        return {p for p, x in self.label.items() if x == label}

    def possible(self) -> set[Pattern]:
        return {p for p, x in self.label.items() if x != "infrequent"}

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(lattice.pid(p), list(p), lattice.size(p), self.match.get(p), self.spread.get(p), self.half.get(p), x) for p, x in sorted(self.label.items())]
        return spark.createDataFrame(rows, "pid string, elems array<int>, k int, match double, spread double, eps double, label string")


@dataclass
class Sample:
    """A sample, and what decides labels."""

    frame: DataFrame
    n: int
    matrix: DataFrame | dict | Table | Blocks
    threshold: float
    delta: float = 1e-4
    spread: str = "restricted"
    bound: str = "chernoff"
    symbol_match: dict[int, float] = field(default_factory=dict)
    symbol_top: dict[int, float] = field(default_factory=dict)
    population: int | None = None
    delta_mode: str = "each"

    def spread_of(self, p: Pattern) -> float:
        """1; or the least match of p's symbols; or, soundly, the least of their largest values in a sequence."""
        if self.spread == "unit":
            return 1.0
        table = {"restricted": self.symbol_match, "sound": self.symbol_top}[self.spread]
        return min(table.get(s, 0.0) for s in p if s)

    def half_of(self, p: Pattern, mean: float, square: float, tested: int) -> float:
        r = self.spread_of(p)
        delta = bounds.per_pattern_delta(self.delta, tested, self.delta_mode)
        if self.bound == "bernstein":
            half = bounds.bernstein(r, max(square - mean * mean, 0.0) * self.n / max(self.n - 1, 1), delta, self.n)
        else:
            half = bounds.epsilon(r, delta, self.n)
        return bounds.finite_population(half, self.n, self.population) if self.population else half

    def check(self) -> None:
        """Warn where even unit spread reaches the threshold, so that pruning may never start."""
        widest = max((self.spread_of((s,)) for s in self.symbol_match), default=1.0)
        if self.bound == "chernoff" and bounds.epsilon(widest, self.delta, self.n) >= self.threshold:
            warnings.warn(f"half-width {bounds.epsilon(widest, self.delta, self.n):.4g} reaches the threshold {self.threshold:.4g}: take a larger sample or the bernstein bound", stacklevel=3)

    def judge(self, patterns: Iterable[Pattern], out: Labels) -> None:
        """Count patterns on the sample and label them. Those without any match there are infrequent: nothing speaks for them."""
        own = sorted(set(patterns) - out.label.keys())
        if not own:
            return
        found = match.measured(self.frame, own, self.matrix)
        out.counted += len(own)
        for p, (total, squares, _) in found.items():
            mean = total / max(self.n, 1)
            half = self.half_of(p, mean, squares / max(self.n, 1), len(own))
            out.match[p], out.spread[p], out.half[p] = mean, self.spread_of(p), half
            out.label[p] = "infrequent" if mean == 0 else bounds.label(mean, self.threshold, half)


def chains(found: set[Pattern], max_span: int) -> set[Pattern]:
    """Long joins: each pattern prolonged by one that begins as it ends, again and again, while there is one way to."""
    by_head: dict[Pattern, list[Pattern]] = {}
    for q in found:
        by_head.setdefault(lattice.canon(q[:-1]), []).append(q)
    out = set()
    for p in found:
        long, tail, seen = p, p, {p}
        while True:
            nxt = sorted(by_head.get(lattice.canon(tail[1:]), ()))
            step = next((q for q in nxt if q not in seen), None)
            if step is None:
                break
            core = len(lattice.canon(tail[1:]))
            if len(long) + len(step) - core > max_span:
                break
            long, tail = long + step[core:], step
            seen.add(step)
        if lattice.size(long) > lattice.size(p) + 1:
            out.add(long)
    return out


def discover(sample: Sample, symbols: Iterable[int], search: str = "bfs", max_gap: int = 0, max_span: int = 64, max_k: int = 64) -> Labels:
    """Labels of all patterns whose parts are all frequent or ambiguous."""
    sample.check()
    out = Labels()
    sample.judge({(s,) for s in symbols}, out)
    level = {p for p in out.possible() if len(p) == 1}
    if search == "dfs":
        depth_first(sample, sorted(level), out, max_gap, max_span, max_k)
    else:
        k = 1
        while level and k < max_k:
            k += 1
            fresh = lattice.candidates(level, max_gap, max_span)
            if search == "lookahead" and k > 2:
                long = {p for p in chains(level, max_span) if lattice.size(p) <= max_k} - out.label.keys()
                sample.judge(long, out)
                for p in sorted(long, key=lattice.size, reverse=True):
                    if out.label[p] == "frequent":
                        for q in lattice.below(p, max_gap):
                            out.label.setdefault(q, "frequent")
                    else:
                        # what is not frequent says nothing yet: its parts have to be seen first
                        del out.label[p]
            sample.judge(fresh, out)
            level = {p for p in fresh if out.label[p] != "infrequent"}
    close_labels(out, max_gap)
    return out


def depth_first(sample: Sample, symbols: list[Pattern], out: Labels, max_gap: int, max_span: int, max_k: int) -> None:
    """Families that share their first symbol, grown to their ends one after the other."""
    bad = lambda p: any(out.label.get(q) == "infrequent" for q in lattice.parents(p, max_gap))
    for first in symbols:
        family = {first}
        while family:
            grown = {p + (0,) * gap + s for p in family if lattice.size(p) < max_k for s in symbols for gap in range(max_gap + 1) if len(p) + gap + 1 <= max_span}
            grown = {p for p in grown if not bad(p)}
            sample.judge(grown, out)
            family = {p for p in grown if out.label[p] != "infrequent"}
    # a family may have been grown before a part of it was found infrequent
    for p in sorted(out.possible(), key=lattice.size):
        if bad(p):
            out.label[p] = "infrequent"


def close_labels(out: Labels, max_gap: int | None) -> None:
    """What lies under a frequent pattern is frequent, though its own half-width may be wider."""
    for p in border.maximal_of_any(out.of("frequent")):
        for q in lattice.below(p, max_gap):
            if q in out.label:
                out.label[q] = "frequent"
