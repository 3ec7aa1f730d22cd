"""Borders: the maximal patterns of a set that is closed downwards, and the minimal ones of a set."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyseq.functions import lattice
from noisyseq.functions.lattice import Pattern


def maximal(found: Iterable[Pattern], max_gap: int | None = None) -> set[Pattern]:
    """Patterns of a closed set that are no pattern's parent within it."""
    own = set(found)
    return own - {q for p in own for q in lattice.parents(p, max_gap)}


def maximal_of_any(found: Iterable[Pattern]) -> set[Pattern]:
    """Maximal patterns of a set that need not be closed."""
    out: list[Pattern] = []
    for p in sorted(set(found), key=lambda x: (-lattice.size(x), x)):
        if not any(lattice.is_sub(p, q) for q in out):
            out.append(p)
    return set(out)


def minimal(found: Iterable[Pattern], max_gap: int | None = None) -> set[Pattern]:
    """Patterns of a convex set none of whose parents is in it."""
    own = set(found)
    return {p for p in own if not lattice.parents(p, max_gap) & own}


def insert_maximal(border: set[Pattern], p: Pattern) -> set[Pattern]:
    """The border after p joined the set: p, unless it is covered, without what it covers."""
    if covers(border, p):
        return border
    return {q for q in border if not lattice.is_sub(q, p)} | {p}


def covers(border: Iterable[Pattern], p: Pattern) -> bool:
    return any(lattice.is_sub(p, q) for q in border)


def expand(border: Iterable[Pattern], max_gap: int | None = None) -> set[Pattern]:
    """Everything on and under a border."""
    return {q for p in border for q in lattice.below(p, max_gap)}


def maximal_frame(patterns: DataFrame) -> DataFrame:
    """``maximal`` of pattern rows: an anti-join with all their parents."""
    under = patterns.select(F.explode(lattice.parents_column(F.col("elems"))).alias("q")).select(F.concat_ws(".", F.transform("q", lambda x: x.cast("string"))).alias("pid"))
    return patterns.join(under.distinct(), "pid", "left_anti")


def covered_frame(patterns: DataFrame, border: DataFrame) -> DataFrame:
    """Rows of ``patterns`` under a border, which is small and is checked pattern by pattern."""
    tops = border.select(F.col("elems").alias("top"))
    return patterns.join(tops, lattice.is_sub_column(F.col("elems"), F.col("top")), "left_semi")
