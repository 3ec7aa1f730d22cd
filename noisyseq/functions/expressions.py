"""Match of segments and sequences as Catalyst expressions over array columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from noisyseq.functions.compat import WILDCARD, entries

#: Symbols of a matrix that is written into an expression at most.
MAX_LITERAL_SYMBOLS = 200


def dense(matrix: DataFrame, m: int) -> Column:
    """The matrix as a literal array, row by row; for small alphabets."""
    if m > MAX_LITERAL_SYMBOLS:
        raise ValueError("too many symbols for a literal matrix; use the arrow or relational engine")
    found = entries(matrix)
    return F.array(*(F.lit(found.get((t, o), 0.0)) for t in range(1, m + 1) for o in range(1, m + 1)))


def entry(table: Column, m: int, truth: Column, observed: Column) -> Column:
    """C(truth, observed): 1 for a wildcard, 0 for symbols outside the matrix."""
    known = observed.between(1, m) & truth.between(1, m)
    return F.when(truth == WILDCARD, 1.0).when(known, F.element_at(table, (truth - 1) * m + F.when(known, observed).otherwise(1))).otherwise(0.0)


def segment_match(elems: Column, segment: Column, table: Column, m: int) -> Column:
    """Product of the compatibilities of a segment as long as the pattern."""
    factors = F.zip_with(elems, segment, lambda t, o: entry(table, m, t, o))
    return F.aggregate(factors, F.lit(1.0), lambda acc, x: acc * x)


def segments(syms: Column, span: Column) -> Column:
    """All windows of ``span`` symbols; none if the sequence is shorter."""
    starts = F.when(F.size(syms) >= span, F.sequence(F.lit(1), F.size(syms) - span + 1)).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.slice(syms, i, span))


def window_matches(elems: Column, syms: Column, table: Column, m: int) -> Column:
    return F.transform(segments(syms, F.size(elems)), lambda s: segment_match(elems, s, table, m))


def sequence_match(elems: Column, syms: Column, table: Column, m: int) -> Column:
    """Largest window value; 0 for a sequence shorter than the pattern."""
    return F.coalesce(F.array_max(window_matches(elems, syms, table, m)), F.lit(0.0))


def log_sequence_match(elems: Column, syms: Column, table: Column, m: int) -> Column:
    """Largest sum of logarithms, null where no window matches: for patterns so long that products underflow."""
    logs = F.transform(
        segments(syms, F.size(elems)),
        lambda s: F.aggregate(
            F.zip_with(elems, s, lambda t, o: F.when(entry(table, m, t, o) > 0, F.log(F.greatest(entry(table, m, t, o), F.lit(1e-300))))), F.lit(0.0), lambda acc, x: acc + x
        ),
    )
    return F.array_max(F.filter(logs, lambda x: x.isNotNull()))


def matches(elems: Column, syms: Column, table: Column, m: int) -> Column:
    """Whether some window may truly be an occurrence."""
    return F.exists(window_matches(elems, syms, table, m), lambda p: p > 0)


def best_alignment(elems: Column, syms: Column, table: Column, m: int) -> Column:
    """struct(value, start) of the best window, the first one of equals; null if there is no window."""
    scored = F.transform(window_matches(elems, syms, table, m), lambda p, i: F.struct(p.alias("p"), (-i).alias("back")))
    top = F.array_max(scored)
    return F.when(top.isNotNull(), F.struct(top["p"].alias("value"), (F.lit(1) - top["back"]).cast("int").alias("start")))


def contains(elems: Column, syms: Column) -> Column:
    """Exact occurrence, wildcards free."""
    return F.exists(segments(syms, F.size(elems)), lambda s: F.forall(F.zip_with(elems, s, lambda a, b: (a == 0) | (a == b)), lambda x: x))
