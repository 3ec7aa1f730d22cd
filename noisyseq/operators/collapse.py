"""The third phase: settle ambiguous patterns in few passes over the full database.

Each pass counts as many patterns as fit the budget. They are chosen in layers: halfway
between the border of what is known to be frequent and the upper border of what is
undecided, then halfway between neighbouring layers, until the budget is full. So either
outcome settles many others: all parts of a frequent pattern are frequent, everything
above an infrequent one is infrequent. Or they are chosen greedily, by how many
others they settle whatever comes out. The undecided region is held explicitly while it is small, or
implicitly by its upper border, from which patterns are made as they are needed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from noisyseq.functions import lattice
from noisyseq.functions.bounds import TIE
from noisyseq.functions.lattice import Pattern
from noisyseq.operators import border

Counting = Callable[[list[Pattern], int], dict[Pattern, float]]
#: Patterns of an explicit region at most: who lies above whom takes a bit for each pair of them.
EXPLICIT_MOST = 20_000


@dataclass
class Settled:
    """What is known at the end: frequent patterns, exact matches of those counted, patterns counted in each round."""

    frequent: set[Pattern] = field(default_factory=set)
    infrequent: set[Pattern] = field(default_factory=set)
    match: dict[Pattern, float] = field(default_factory=dict)
    rounds: list[int] = field(default_factory=list)


class Region:
    """An explicit undecided region, with who lies above and below whom as bit sets."""

    def __init__(self, patterns: Iterable[Pattern], max_gap: int | None):
        self.own = sorted(set(patterns), key=lambda p: (lattice.size(p), p))
        self.max_gap = max_gap
        spots = {p: i for i, p in enumerate(self.own)}
        self.spots, self.down, self.up = spots, [0] * len(self.own), [0] * len(self.own)
        for i, p in enumerate(self.own):
            for q in lattice.parents(p, max_gap):
                if q in spots:
                    self.down[i] |= self.down[spots[q]] | 1 << spots[q]
        for i, bits in enumerate(self.down):
            while bits:
                low = bits & -bits
                self.up[low.bit_length() - 1] |= 1 << i
                bits ^= low
        self.open = (1 << len(self.own)) - 1

    def undecided(self) -> list[int]:
        return [i for i in range(len(self.own)) if self.open >> i & 1]

    def power(self, i: int) -> int:
        """Others that counting this one settles for certain."""
        return min((self.down[i] & self.open).bit_count(), (self.up[i] & self.open).bit_count())

    def greedy(self, budget: int) -> list[Pattern]:
        """By power, one after the other; what a choice would settle counts no more, in the likelier half of the cases."""
        left, chosen = set(self.undecided()), []
        covered = 0
        while left and len(chosen) < budget:
            best = max(left, key=lambda i: (min((self.down[i] & self.open & ~covered).bit_count(), (self.up[i] & self.open & ~covered).bit_count()), -i))
            chosen.append(self.own[best])
            left.discard(best)
            covered |= 1 << best
            smaller = self.down[best] if (self.down[best] & self.open).bit_count() <= (self.up[best] & self.open).bit_count() else self.up[best]
            covered |= smaller
        return chosen

    def lowest(self) -> list[int]:
        """Undecided patterns above no other."""
        return [i for i in self.undecided() if not self.down[i] & self.open]

    def highest(self) -> list[int]:
        return [i for i in self.undecided() if not self.up[i] & self.open]

    def layered(self, budget: int, max_layers: int | None) -> list[Pattern]:
        """Layers between the parents of the lowest undecided patterns, all frequent, and the highest ones; the lowest where there are no parents."""
        lowest = [self.own[i] for i in self.lowest()]
        under = {q for p in lowest for q in lattice.parents(p, self.max_gap)} | {p for p in lowest if lattice.size(p) == 1}
        is_open = lambda p: p in self.spots and self.open >> self.spots[p] & 1
        found = lattice.layers(sorted(under), [self.own[i] for i in reversed(self.highest())], budget, self.max_gap, is_open, max_layers)
        # a lowest pattern without any frequent part within the bounds lies between no two
        return [p for layer in found for p in layer] or lowest[:budget]

    def settle(self, p: Pattern, frequent: bool) -> list[Pattern]:
        """Mark p and all that follows; what it newly settles."""
        i = self.spots[p]
        bits = ((self.down[i] if frequent else self.up[i]) | 1 << i) & self.open
        self.open &= ~bits
        out = []
        while bits:
            low = bits & -bits
            out.append(self.own[low.bit_length() - 1])
            bits ^= low
        return out


def power(patterns: Iterable[Pattern], max_gap: int | None = None) -> dict[Pattern, int]:
    """Collapsing power of each pattern of an undecided set."""
    region = Region(patterns, max_gap)
    return {p: region.power(i) for i, p in enumerate(region.own)}


def propagate(undecided: set[Pattern], outcomes: dict[Pattern, bool], max_gap: int | None = None) -> set[Pattern]:
    """What is still undecided after some outcomes."""
    region = Region(undecided, max_gap)
    for p, frequent in outcomes.items():
        region.settle(p, frequent)
    return {region.own[i] for i in region.undecided()}


def run(ambiguous: Iterable[Pattern], threshold: float, count: Counting, budget: int = 2000, order: str = "layers", max_layers: int | None = None, max_gap: int | None = None) -> Settled:
    """Settle a set of patterns: explicitly up to EXPLICIT_MOST of them, else implicitly. One pass suffices where it fits the budget."""
    undecided, out = set(ambiguous), Settled()
    if len(undecided) > EXPLICIT_MOST:
        known = {q for p in border.minimal(undecided, max_gap) for q in lattice.parents(p, max_gap)}
        found = run_implicit(border.maximal_of_any(undecided), known, threshold, count, budget, max_gap, max_layers)
        found.infrequent = undecided - found.frequent
        found.frequent &= undecided
        return found
    region = Region(undecided, max_gap)
    while region.open:
        left = region.undecided()
        if len(left) <= budget and max_layers is None:
            probes = [region.own[i] for i in left]
        else:
            probes = region.greedy(budget) if order == "greedy" else region.layered(budget, max_layers)
        found = count(probes, len(out.rounds) + 1)
        out.match |= found
        out.rounds.append(len(probes))
        for p in probes:
            frequent = found[p] >= threshold - TIE
            (out.frequent if frequent else out.infrequent).update(region.settle(p, frequent))
    return out


def run_implicit(upper: Iterable[Pattern], known: Iterable[Pattern], threshold: float, count: Counting, budget: int = 2000, max_gap: int | None = None, max_layers: int | None = None) -> Settled:
    """Settle everything under ``upper`` that is not under ``known`` without listing it.

    Each round counts, within the budget, layers between what is known to be frequent and the
    upper border; then the border moves down past what proved infrequent. A top that
    is next to what is known is a layer of its own.
    """
    out, frequent, infrequent = Settled(), border.maximal_of_any(known), set()
    tops = {p for p in upper if not border.covers(frequent, p)}
    while tops:
        is_open = lambda r: not border.covers(frequent, r) and not any(lattice.is_sub(x, r) for x in infrequent)  # noqa: E731, B023
        lower: dict[Pattern, None] = {}
        for top in sorted(tops):
            under = [q for q in frequent if lattice.is_sub(q, top)]
            # what is frequent under a top may be part of a pattern that is not under it
            lower |= dict.fromkeys(under or {(s,) for s in top if s})
        found = lattice.layers(lower, sorted(tops, key=lambda p: (-lattice.size(p), p)), budget, max_gap, is_open, max_layers)
        probes = [p for layer in found for p in layer] or sorted(tops)[:budget]
        counted = count(probes, len(out.rounds) + 1)
        out.match |= counted
        out.rounds.append(len(probes))
        for p, value in counted.items():
            if value >= threshold - TIE:
                frequent = border.insert_maximal(frequent, p)
            else:
                infrequent = {q for q in infrequent if not lattice.is_sub(p, q)} | {p}
        moved, todo = set(), list(tops)
        seen = set(tops)
        while todo:
            p = todo.pop()
            if border.covers(frequent, p):
                continue
            if any(lattice.is_sub(x, p) for x in infrequent):
                for q in lattice.parents(p, max_gap) - seen:
                    seen.add(q)
                    todo.append(q)
            else:
                moved.add(p)
        tops = border.maximal_of_any(moved)
    out.frequent, out.infrequent = border.expand(frequent, max_gap), infrequent
    return out
