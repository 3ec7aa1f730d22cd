"""Patterns as tuples of symbols with 0 for the wildcard, and the order among them.

A pattern begins and ends with a symbol; k counts its symbols, span its length. p lies
below q if p fits into q at some shift, symbol on equal symbol and wildcards on
anything. Searches are bounded by ``max_gap`` wildcards in a row and by ``max_span``;
whatever lies between two patterns within the bounds is within them too.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from itertools import islice

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Pattern = tuple[int, ...]
SCHEMA = "pid string, elems array<int>, k int, span int"


def canon(elems: Iterable[int]) -> Pattern:
    """Without wildcards at the ends."""
    p = list(elems)
    while p and not p[0]:
        p.pop(0)
    while p and not p[-1]:
        p.pop()
    if not p:
        raise ValueError("a pattern needs a symbol")
    return tuple(p)


def size(p: Pattern) -> int:
    return sum(x != 0 for x in p)


def pid(p: Pattern) -> str:
    return ".".join(map(str, p))


def parse(text: str) -> Pattern:
    return tuple(map(int, text.split(".")))


def widest_gap(p: Pattern) -> int:
    """Most wildcards in a row."""
    best = run = 0
    for x in p:
        run = 0 if x else run + 1
        best = max(best, run)
    return best


def is_sub(p: Pattern, q: Pattern) -> bool:
    """Whether p fits into q at a shift of 0 or more."""
    return any(all(a == 0 or a == q[i + j] for i, a in enumerate(p)) for j in range(len(q) - len(p) + 1))


def parents(p: Pattern, max_gap: int | None = None) -> set[Pattern]:
    """Patterns with one symbol less, within the bound."""
    if size(p) < 2:
        return set()
    found = {canon(x if j != i else 0 for j, x in enumerate(p)) for i, a in enumerate(p) if a}
    return {q for q in found if max_gap is None or widest_gap(q) <= max_gap}


def children(p: Pattern, symbols: Iterable[int], max_gap: int = 0, max_span: int = 64) -> set[Pattern]:
    """Patterns with one symbol more: in a wildcard's place, or beyond an end."""
    found = set()
    for s in symbols:
        found |= {p[:i] + (s,) + p[i + 1 :] for i, x in enumerate(p) if not x}
        for gap in range(max_gap + 1):
            if len(p) + gap + 1 <= max_span:
                found |= {p + (0,) * gap + (s,), (s,) + (0,) * gap + p}
    return found


def pairs(symbols: Iterable[int], max_gap: int = 0, max_span: int = 64) -> set[Pattern]:
    own = list(symbols)
    return {(a, *(0,) * gap, b) for a in own for b in own for gap in range(min(max_gap, max_span - 2) + 1)} if max_span >= 2 else set()


def joined(found: set[Pattern], max_span: int = 64) -> set[Pattern]:
    """Patterns of one symbol more whose first and last symbol, dropped, leave patterns of ``found``."""
    by_head: dict[Pattern, list[Pattern]] = {}
    for q in found:
        by_head.setdefault(canon(q[:-1]), []).append(q)
    out = set()
    for p in found:
        core = canon(p[1:])
        out |= {p + q[len(core) :] for q in by_head.get(core, ()) if len(p) + len(q) - len(core) <= max_span}
    return out


def candidates(found: set[Pattern], max_gap: int = 0, max_span: int = 64) -> set[Pattern]:
    """Patterns of the next level all of whose parents within the bounds are in ``found``, patterns of one level."""
    if not found:
        return set()
    if size(next(iter(found))) == 1:
        return pairs((p[0] for p in found), max_gap, max_span)
    return {c for c in joined(found, max_span) if parents(c, max_gap) <= found}


def below(p: Pattern, max_gap: int | None = None) -> set[Pattern]:
    """Every pattern under p within the bound, itself included."""
    seen, todo = {p}, [p]
    while todo:
        for q in parents(todo.pop(), max_gap) - seen:
            seen.add(q)
            todo.append(q)
    return seen


def placements(p: Pattern, q: Pattern) -> Iterator[int]:
    for j in range(len(q) - len(p) + 1):
        if all(a == 0 or a == q[i + j] for i, a in enumerate(p)):
            yield j


def between(p: Pattern, q: Pattern, k: int, max_gap: int | None = None) -> Iterator[Pattern]:
    """Patterns of k symbols above p and below q within the bound, made one at a time."""
    seen, own = set(), [i for i, x in enumerate(q) if x]
    for j in placements(p, q):
        fixed = {i + j for i, a in enumerate(p) if a}
        for keep in kept_places(own, fixed, k, max_gap):
            r = tuple(q[i] if i in keep else 0 for i in range(min(keep), max(keep) + 1))
            if r not in seen:
                seen.add(r)
                yield r


def kept_places(places: list[int], fixed: set[int], k: int, max_gap: int | None) -> Iterator[set[int]]:
    """Sets of k of the places that hold all ``fixed`` ones, with no wider gap between neighbours than the bound; the bound prunes as they grow."""
    first, last = (min(fixed), max(fixed)) if fixed else (places[-1], places[0])

    def grow(chosen: list[int], i: int) -> Iterator[set[int]]:
        if len(chosen) == k:
            if chosen[-1] >= last and len(fixed.intersection(chosen)) == len(fixed):
                yield set(chosen)
            return
        for nxt in range(i, len(places) - (k - len(chosen)) + 1):
            at = places[nxt]
            if max_gap is not None and at - chosen[-1] - 1 > max_gap:
                return
            yield from grow([*chosen, at], nxt + 1)
            if at in fixed:  # the next ones would leave it out
                return

    for i, at in enumerate(places[: len(places) - k + 1] if k else ()):
        if at > first:
            return
        yield from grow([at], i + 1)


def interval(p: Pattern, q: Pattern, max_gap: int | None = None) -> Iterator[Pattern]:
    """Everything from p to q, level by level."""
    for k in range(size(p), size(q) + 1):
        yield from between(p, q, k, max_gap)


def halfway(lower: Iterable[Pattern], upper: Iterable[Pattern], limit: int | None = None, max_gap: int | None = None) -> list[Pattern]:
    """Patterns halfway, rounded up, between each p below q of the two sets; at most ``limit`` of them are made."""
    return list(islice(halfway_patterns(lower, upper, max_gap), limit))


def halfway_patterns(lower: Iterable[Pattern], upper: Iterable[Pattern], max_gap: int | None = None) -> Iterator[Pattern]:
    """``halfway``, one pattern at a time."""
    low, found = list(lower), set()
    for q in upper:
        for p in low:
            if size(p) <= size(q) and is_sub(p, q):
                for r in between(p, q, -(-(size(p) + size(q)) // 2), max_gap):
                    if r not in found:
                        found.add(r)
                        yield r


def layers(lower: Iterable[Pattern], upper: Iterable[Pattern], limit: int, max_gap: int | None = None, keep: Callable[[Pattern], bool] = lambda p: True, most: int | None = None) -> Iterator[list[Pattern]]:
    """Layers between two borders: the halfway one, then those halfway between neighbouring layers, a quarter and three quarters up, and so on.

    Only patterns that ``keep`` lets through count; the layers hold ``limit`` of them altogether, and
    there are ``most`` layers. The last layers between two neighbours are the upper ones themselves.
    """
    todo, seen, made = [(list(lower), list(upper))], set(), 0
    while todo and limit > 0 and (most is None or made < most):
        low, high = todo.pop(0)
        middle = list(islice((r for r in halfway_patterns(low, high, max_gap) if r not in seen and keep(r)), limit))
        if not middle:
            continue
        yield middle
        made += 1
        seen.update(middle)
        limit -= len(middle)
        todo += [(low, middle), (middle, high)]


def frame(spark: SparkSession, patterns: Iterable[Pattern]) -> DataFrame:
    """Patterns as rows of pid, elems, k, span."""
    return spark.createDataFrame([(pid(p), list(p), size(p), len(p)) for p in sorted(set(patterns))], SCHEMA)


def is_sub_column(p: Column, q: Column) -> Column:
    """``is_sub`` of two array columns."""
    shifts = F.when(F.size(q) >= F.size(p), F.sequence(F.lit(0), F.size(q) - F.size(p))).otherwise(F.array().cast("array<int>"))
    fits = lambda j: F.forall(F.zip_with(p, F.slice(q, j + 1, F.size(p)), lambda a, b: (a == 0) | (a == b)), lambda x: x)
    return F.exists(shifts, fits)


def parents_column(elems: Column) -> Column:
    """Array of canonical patterns with one symbol less."""
    spots = F.filter(F.sequence(F.lit(1), F.size(elems)), lambda i: F.element_at(elems, i) != 0)
    blanked = F.transform(spots, lambda i: F.transform(elems, lambda x, j: F.when(j + 1 == i, 0).otherwise(x)))
    return F.filter(F.array_distinct(F.transform(blanked, canon_column)), lambda x: F.size(x) > 0)


def canon_column(elems: Column) -> Column:
    first = F.array_position(F.transform(elems, lambda x: x != 0), True).cast("int")
    last = F.size(elems) - F.array_position(F.transform(F.reverse(elems), lambda x: x != 0), True).cast("int") + 1
    return F.when(first == 0, F.array().cast("array<int>")).otherwise(F.slice(elems, first, F.greatest(last - first + 1, F.lit(0))))
