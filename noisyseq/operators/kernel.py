"""Batch kernel: the match of many patterns over Arrow batches of sequences.

Patterns form a prefix tree. For each node the windows that still have a value and
their products are kept; a child looks only at its parent's windows, so shared
prefixes cost once and zero products, plentiful when the matrix is sparse, end a
branch. Where many patterns share all but their last two symbols and the alphabet is small,
the last two steps are taken for whole sequences instead of window by window (``Ends``): the
largest value of each pair of observed symbols first, then the largest over the matrix's rows,
which gives the same values, as products with a factor keep their order. A batch's sequences lie in one flat array, with a symbol between them that
is compatible with nothing. One row for each pattern leaves a task: sum, sum of
squares and largest of the per-sequence values. ``Anchored`` counts pattern by pattern
instead, from the element with the fewest places on, and gives a window up as
soon as it can't beat the sequence's best: for few long patterns and sparse matrices.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa

from noisyseq.functions.compat import Table
from noisyseq.functions.lattice import Pattern

#: Symbols of a batch that are worked on at a time.
FLAT_SYMBOLS = 1 << 18


#: Symbols of an alphabet, and sequences at a time, for which all pairs of observed symbols are held.
PAIR_SYMBOLS, PAIR_SEQUENCES = 64, 1024


@dataclass
class Node:
    children: dict[tuple[int, int], Node] = field(default_factory=dict)
    spot: int = -1

    @cached_property
    def ends(self) -> Ends | None:
        """The last two steps below this node, if all patterns below it take them at the same two places."""
        firsts = {at for at, _ in self.children}
        seconds = {at for child in self.children.values() for at, _ in child.children}
        leaves = all(child.spot < 0 and not any(x.children for x in child.children.values()) for child in self.children.values())
        if len(firsts) != 1 or len(seconds) != 1 or not leaves:
            return None
        steps = {b: {c: leaf.spot for (_, c), leaf in child.children.items()} for (_, b), child in self.children.items()}
        return Ends(firsts.pop(), seconds.pop(), steps, sum(map(len, steps.values())))


@dataclass
class Ends:
    """Places of the last two symbols, and the patterns' spots by both."""

    first: int
    second: int
    steps: dict[int, dict[int, int]]
    n: int

    def pays(self, windows: int, sequences: int, entries: float, width: int) -> bool:
        """Whether whole sequences cost less than windows; nanoseconds as measured."""
        whole = 10 * windows + sequences * len(self.steps) * entries * width * 1.5 + self.n * (2 * entries + 4) * (800 * (sequences // PAIR_SEQUENCES + 1) + 0.5 * sequences)
        return whole < 9 * windows * (len(self.steps) + entries / width * self.n)


def prefix_tree(patterns: Iterable[Pattern]) -> Node:
    """Nodes by (offset, symbol) steps; wildcards need no step, they match with certainty."""
    root = Node()
    for spot, p in enumerate(patterns):
        node = root
        for i, s in enumerate(p):
            if s:
                node = node.children.setdefault((i, s), Node())
        node.spot = spot
    return root


#: Numbers that a task keeps of the matrix's rows; beyond it rows are made when they are needed.
ROW_CACHE = 1 << 24


class Matrix:
    """Rows of the compatibility matrix by true symbol, as arrays over observed symbols; made when first used."""

    def __init__(self, entries: dict[tuple[int, int], float] | Table, exact: bool = False):
        self.kind = np.int64 if exact else np.float64
        self.table = entries if isinstance(entries, Table) else Table.of(entries)
        self.width = int(self.table.observed.max(initial=0)) + 1
        self.rows: dict[int, np.ndarray] = {}
        self.lists: dict[int, list[tuple[int, float]]] = {}

    def listed(self, truth: int) -> list[tuple[int, float]]:
        """A row's entries, for small alphabets."""
        if truth not in self.lists:
            observed, p = self.table.row(truth)
            self.lists[truth] = [(o, x) for o, x in zip(observed.tolist(), p.astype(self.kind).tolist(), strict=True) if x]
        return self.lists[truth]

    def row(self, truth: int) -> np.ndarray:
        found = self.rows.get(truth)
        if found is None:
            found = np.zeros(self.width + 1, self.kind)
            observed, p = self.table.row(truth)
            found[observed] = p
            if len(self.rows) * self.width < ROW_CACHE:
                self.rows[truth] = found
        return found


class Counter:
    """Counts a tree of patterns over batches and keeps one sum, sum of squares and maximum for each."""

    def __init__(self, patterns: list[Pattern], matrix: Matrix):
        self.tree, self.matrix = prefix_tree(patterns), matrix
        self.span = max((len(p) for p in patterns), default=1)
        self.sums, self.squares = np.zeros(len(patterns), matrix.kind), np.zeros(len(patterns))
        self.tops = np.zeros(len(patterns), matrix.kind)
        #: Best values of pieces of sequences, whose maxima only the sequence's other pieces settle.
        self.pieces: list[tuple[int, np.ndarray, np.ndarray]] | None = None

    def add(self, column: pa.ListArray) -> None:
        lengths = column.value_lengths().fill_null(0).to_numpy()
        flat, start = column.flatten().to_numpy(zero_copy_only=False), 0
        ends = lengths.cumsum()
        first = 0
        while first < len(lengths):  # pieces of whole sequences
            last = max(first + 1, int(np.searchsorted(ends, start + FLAT_SYMBOLS, "right")))
            stop, self.first = int(ends[last - 1]), first
            self.add_flat(flat[start:stop], lengths[first:last])
            first, start = last, stop

    def add_flat(self, flat: np.ndarray, lengths: np.ndarray) -> None:
        gap = self.span
        owner = np.repeat(np.arange(len(lengths)), lengths + gap)
        shift = np.repeat(np.arange(len(lengths)) * gap, lengths)
        outside = self.matrix.width
        padded = np.full(len(flat) + gap * len(lengths), outside, np.int64)
        padded[np.arange(len(flat)) + shift] = np.where((flat < 1) | (flat > outside - 1), outside, flat)
        self.look(padded, owner)

    def look(self, padded: np.ndarray, owner: np.ndarray) -> None:
        self.places = None
        self.walk(self.tree, padded, owner, None, None)

    def starts(self, symbol: int, padded: np.ndarray) -> np.ndarray:
        """Places where a symbol has a value, in order; in small alphabets by one sorting of all places."""
        if self.matrix.width > PAIR_SYMBOLS:
            return np.flatnonzero(self.matrix.row(symbol)[padded])
        if self.places is None:
            order = np.argsort(padded.astype(np.uint8), kind="stable")
            self.places = np.split(order, np.bincount(padded, minlength=self.matrix.width + 1).cumsum()[:-1])
        own = [self.places[o] for o, _ in self.matrix.listed(symbol)]
        return own[0] if len(own) == 1 else np.sort(np.concatenate([np.zeros(0, np.int64), *own]))

    def found(self, spot: int, owners: np.ndarray, best: np.ndarray) -> None:
        """Best values of a pattern in the sequences that have any."""
        if self.pieces is not None:
            self.pieces.append((spot, owners + self.first, best))
            return
        self.sums[spot] += best.sum()
        self.squares[spot] += float((best.astype(float) ** 2).sum())
        self.tops[spot] = max(self.tops[spot], best.max())

    def walk(self, node: Node, padded: np.ndarray, owner: np.ndarray, spots: np.ndarray | None, values: np.ndarray | None) -> None:
        if node.spot >= 0 and spots is not None and len(spots):
            own = owner[spots]
            edges = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            self.found(node.spot, own[edges], np.maximum.reduceat(values, edges))
        if self.matrix.width <= PAIR_SYMBOLS and spots is None and len(node.children) > 1 and all(at == 0 and not child.children for (at, _), child in node.children.items()):
            self.alone({symbol: child.spot for (_, symbol), child in node.children.items()}, padded, owner)
            return
        if self.matrix.width <= PAIR_SYMBOLS and node.ends:
            sequences = int(owner[-1]) + 1 if spots is None else int(np.count_nonzero(np.diff(owner[spots]))) + 1
            if node.ends.pays(len(padded) if spots is None else len(spots), sequences, len(self.matrix.table) / self.matrix.width, self.matrix.width):
                self.whole(node.ends, padded, owner, spots, values)
                return
        for (offset, symbol), child in node.children.items():
            row = self.matrix.row(symbol)
            if spots is None:
                kept = self.starts(symbol, padded)
                self.walk(child, padded, owner, kept, row[padded[kept]])
            else:
                factors = row[padded[spots + offset]]
                kept = np.flatnonzero(factors)
                if len(kept):
                    self.walk(child, padded, owner, spots[kept], values[kept] * factors[kept])


    def whole(self, ends: Ends, padded: np.ndarray, owner: np.ndarray, spots: np.ndarray | None, values: np.ndarray | None) -> None:
        """The last two steps for all sequences that have windows, some at a time."""
        width = self.matrix.width
        if spots is None:
            spots = np.flatnonzero(padded[: len(padded) - ends.second] < width)
        a, b = padded[spots + ends.first], padded[spots + ends.second]
        inside = (a < width) & (b < width)
        pair, own = (a * width + b)[inside], owner[spots[inside]]
        values = None if values is None else values[inside]
        if not len(own):
            return
        fresh = np.concatenate([[True], own[1:] != own[:-1]])
        owners, line = own[fresh], fresh.cumsum() - 1
        for i in range(0, len(owners), PAIR_SEQUENCES):
            some = owners[i : i + PAIR_SEQUENCES]
            lo, hi = np.searchsorted(line, (i, i + PAIR_SEQUENCES))
            best, at = np.zeros((width, width, len(some)), self.matrix.kind), pair[lo:hi] * len(some) + line[lo:hi] - i
            if values is None:
                best.reshape(-1)[at] = 1
            else:
                np.maximum.at(best.reshape(-1), at, values[lo:hi])
            after, step = np.empty(best.shape[1:], self.matrix.kind), np.empty(best.shape[1:], self.matrix.kind)
            for symbol, leaves in ends.steps.items():
                if not self.largest(symbol, best, after, step):
                    continue
                tops = np.zeros((len(leaves), len(some)), self.matrix.kind)
                for last, out in zip(leaves, tops, strict=True):
                    self.largest(last, after, out, step[0])
                self.found_all(list(leaves.values()), some, tops)

    def alone(self, leaves: dict[int, int], padded: np.ndarray, owner: np.ndarray) -> None:
        """Patterns of one symbol, from the symbols that each sequence has."""
        n = int(owner[-1]) + 1 if len(owner) else 0
        for i in range(0, n, PAIR_SEQUENCES * PAIR_SYMBOLS):
            some = np.arange(i, min(n, i + PAIR_SEQUENCES * PAIR_SYMBOLS))
            lo, hi = np.searchsorted(owner, (i, i + len(some)))
            seen = np.zeros((self.matrix.width + 1, len(some)), self.matrix.kind)
            seen[padded[lo:hi], owner[lo:hi] - i] = 1
            tops, step = np.zeros((len(leaves), len(some)), self.matrix.kind), np.empty(len(some), self.matrix.kind)
            for symbol, out in zip(leaves, tops, strict=True):
                self.largest(symbol, seen, out, step)
            self.found_all(list(leaves.values()), some, tops)

    def largest(self, truth: int, values: np.ndarray, out: np.ndarray, step: np.ndarray) -> bool:
        """Largest product of a row's entries with the values, which lie by observed symbol; whether the row has any."""
        row = self.matrix.listed(truth)
        for i, (observed, p) in enumerate(row):
            if i:
                np.multiply(values[observed], p, out=step)
                np.maximum(out, step, out=out)
            else:
                np.multiply(values[observed], p, out=out)
        return bool(row)

    def found_all(self, spots: list[int], owners: np.ndarray, best: np.ndarray) -> None:
        """``found`` of several patterns; sequences without a value have 0."""
        if self.pieces is not None:
            for spot, own in zip(spots, best, strict=True):
                kept = np.flatnonzero(own)
                self.found(spot, owners[kept], own[kept])
            return
        self.sums[spots] += best.sum(1)
        real = best.astype(float, copy=False)
        self.squares[spots] += np.einsum("ij,ij->i", real, real)
        self.tops[spots] = np.maximum(self.tops[spots], best.max(1))


class Anchored(Counter):
    """The same counts, pattern by pattern. Entries may not exceed 1, so products only fall."""

    def __init__(self, patterns: list[Pattern], matrix: Matrix):
        super().__init__(patterns, matrix)
        self.patterns = patterns
        if matrix.kind is not np.float64:
            raise ValueError("anchors need entries of 1 at most, not units")

    def look(self, padded: np.ndarray, owner: np.ndarray) -> None:
        counts = np.bincount(padded, minlength=self.matrix.width + 1)
        for spot, p in enumerate(self.patterns):
            steps = sorted(((i, s) for i, s in enumerate(p) if s), key=lambda x: int(counts[self.matrix.row(x[1]) > 0].sum()))
            (at, symbol), *rest = steps
            row = self.matrix.row(symbol)
            starts = np.flatnonzero(row[padded] > 0) - at
            starts = starts[(starts >= 0) & (starts + len(p) <= len(padded))]
            if not len(starts):
                continue
            values, own = row[padded[starts + at]], owner[starts + at]
            edges = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            # the window with the best anchor of each sequence, whole: what the others have to beat
            order = np.lexsort((-values, own))[edges]
            best = np.zeros(owner[-1] + 1)
            best[own[order]] = values[order] * np.prod([self.matrix.row(s)[padded[starts[order] + i]] for i, s in rest], 0) if rest else values[order]
            for i, s in rest:
                kept = values > best[own]
                starts, values, own = starts[kept], values[kept], own[kept]
                values = values * self.matrix.row(s)[padded[starts + i]]
            np.maximum.at(best, own, values)
            owners = np.flatnonzero(best)
            if len(owners):
                self.found(spot, owners, best[owners])


def counted(batches: Iterator[pa.RecordBatch], patterns: list[Pattern], matrix: Matrix, kind: type[Counter] = Counter) -> Iterator[pa.RecordBatch]:
    """Partial rows (spot, total, squares, top) of one task over batches of syms; patterns without any value give none."""
    own = kind(patterns, matrix)
    for b in batches:
        own.add(b.column(0))
    spots = np.flatnonzero(own.sums)
    number = pa.int64() if matrix.kind is np.int64 else pa.float64()
    yield pa.RecordBatch.from_arrays(
        [pa.array(spots, pa.int32()), pa.array(own.sums[spots], number), pa.array(own.squares[spots], pa.float64()), pa.array(own.tops[spots], number)],
        names=["spot", "total", "squares", "top"],
    )


def best_of_pieces(batches: Iterator[pa.RecordBatch], patterns: list[Pattern], matrix: Matrix) -> Iterator[pa.RecordBatch]:
    """(sid, spot, best) of every piece of a sequence and pattern with a value, over batches of sid and syms."""
    own = Counter(patterns, matrix)
    number = pa.int64() if matrix.kind is np.int64 else pa.float64()
    for b in batches:
        own.pieces = []
        own.add(b.column(1))
        sids = b.column(0).to_numpy(zero_copy_only=False)
        spots = np.concatenate([np.zeros(0, np.int64), *(np.full(len(o), s) for s, o, _ in own.pieces)])
        owners = np.concatenate([np.zeros(0, np.int64), *(o for _, o, _ in own.pieces)])
        best = np.concatenate([np.zeros(0, matrix.kind), *(v for _, _, v in own.pieces)])
        yield pa.RecordBatch.from_arrays([pa.array(sids[owners], pa.int64()), pa.array(spots, pa.int32()), pa.array(best, number)], names=["sid", "spot", "best"])
