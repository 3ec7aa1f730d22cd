"""SQL surface: functions of sequences and patterns that stay inside Catalyst, and table functions for patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from noisyseq.functions import lattice
from noisyseq.functions.compat import entries
from noisyseq.functions.expressions import MAX_LITERAL_SYMBOLS

WINDOWS = "transform(CASE WHEN size(syms) >= size(elems) THEN sequence(1, size(syms) - size(elems) + 1) ELSE CAST(array() AS ARRAY<INT>) END, i -> slice(syms, i, size(elems)))"


class SubPatterns:
    """Table function: every pattern under one, within a bound of wildcards in a row."""

    def eval(self, elems: list, max_gap: int):
        for p in sorted(lattice.below(tuple(elems), max_gap)):
            yield lattice.pid(p), list(p), lattice.size(p)


class Halfway:
    """Table function: patterns halfway between one and another above it."""

    def eval(self, low: list, high: list):
        for p in lattice.halfway([tuple(low)], [tuple(high)]):
            yield lattice.pid(p), list(p), lattice.size(p)


def register(spark: SparkSession, matrix: DataFrame, m: int) -> None:
    """match_of(syms, elems), support_of(syms, elems), is_subpattern(p, q), chernoff_eps(spread, delta, n); sub_patterns and halfway_patterns as tables."""
    if m > MAX_LITERAL_SYMBOLS:
        raise ValueError("too many symbols for a literal matrix")
    found = entries(matrix)
    table = ", ".join(f"{found.get((t, o), 0.0)}D" for t in range(1, m + 1) for o in range(1, m + 1))
    entry = f"CASE WHEN t = 0 THEN 1.0D WHEN t BETWEEN 1 AND {m} AND o BETWEEN 1 AND {m} THEN element_at(array({table}), (t - 1) * {m} + CASE WHEN t BETWEEN 1 AND {m} AND o BETWEEN 1 AND {m} THEN o ELSE 1 END) ELSE 0.0D END"
    product = f"aggregate(zip_with(elems, s, (t, o) -> {entry}), 1.0D, (acc, x) -> acc * x)"
    exact = "forall(zip_with(elems, s, (t, o) -> t = 0 OR t = o), x -> x)"
    fits = "exists(CASE WHEN size(q) >= size(p) THEN sequence(0, size(q) - size(p)) ELSE CAST(array() AS ARRAY<INT>) END, j -> forall(zip_with(p, slice(q, j + 1, size(p)), (a, b) -> a = 0 OR a = b), x -> x))"
    for name, arguments, kind, body in (
        ("match_of", "syms ARRAY<INT>, elems ARRAY<INT>", "DOUBLE", f"coalesce(array_max(transform({WINDOWS}, s -> {product})), 0.0D)"),
        ("support_of", "syms ARRAY<INT>, elems ARRAY<INT>", "BOOLEAN", f"exists({WINDOWS}, s -> {exact})"),
        ("is_subpattern", "p ARRAY<INT>, q ARRAY<INT>", "BOOLEAN", fits),
        ("chernoff_eps", "spread DOUBLE, delta DOUBLE, n BIGINT", "DOUBLE", "spread * sqrt(ln(1 / delta) / (2 * n))"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("sub_patterns", F.udtf(SubPatterns, returnType="pid string, elems array<int>, k int"))
    spark.udtf.register("halfway_patterns", F.udtf(Halfway, returnType="pid string, elems array<int>, k int"))
