"""DuckDB SQL that defines match and support by joins, for checking the engines."""

from __future__ import annotations

from collections.abc import Iterable, Sequence


def values_matrix(units: dict[tuple[int, int], int]) -> str:
    rows = ", ".join(f"({t}, {o}, {u})" for (t, o), u in sorted(units.items()))
    return f"SELECT * FROM (VALUES {rows}) AS c(truth, observed, u)"


def uniform_matrix(m: int, stay: int, other: int) -> str:
    """Diagonal and other entries in units."""
    keep = "" if other else " WHERE t.i = o.i"
    return f"SELECT CAST(t.i AS INT) AS truth, CAST(o.i AS INT) AS observed, CASE WHEN t.i = o.i THEN {stay} ELSE {other} END AS u FROM range(1, {m + 1}) AS t(i), range(1, {m + 1}) AS o(i){keep}"


def offsets(k: int, max_gap: int = 0) -> list[tuple[int, ...]]:
    """Places of k symbols with at most ``max_gap`` wildcards between neighbours."""
    found = [(0,)]
    for _ in range(k - 1):
        found = [(*own, own[-1] + 1 + gap) for own in found for gap in range(max_gap + 1)]
    return found


def chain(places: Sequence[int], placed: str = "p") -> str:
    """pid, k, span, total of all patterns with symbols at these places."""
    n = len(places)
    joins = "".join(f" JOIN {placed} a{i} ON a{i}.sid = a0.sid AND a{i}.pos = a0.pos + {places[i]}" for i in range(1, n))
    parts = ["a0.truth"]
    for i in range(1, n):
        parts += ["'" + "." + "0." * (places[i] - places[i - 1] - 1) + "'", f"a{i}.truth"]
    truths, product = ", ".join(f"a{i}.truth" for i in range(n)), " * ".join(f"a{i}.u" for i in range(n))
    best = f"SELECT a0.sid, {' || '.join(parts)} AS pid, max({product}) AS v FROM {placed} a0{joins} GROUP BY a0.sid, {truths}"
    return f"SELECT CAST(pid AS VARCHAR) AS pid, {n} AS k, {places[-1] + 1} AS span, CAST(sum(v) AS BIGINT) AS total FROM ({best}) GROUP BY pid"


def base(long: str, matrix: str) -> str:
    """Common tables: s the sequences, c the matrix, p the placed symbols, n the number of sequences."""
    return f"s AS ({long}), c AS ({matrix}), p AS (SELECT sid, pos, truth, u FROM s JOIN c ON sym = observed), n AS (SELECT count(DISTINCT sid) AS n FROM s)"


def patterns(k: int, max_gap: int = 0, placed: str = "p") -> str:
    return " UNION ALL ".join(chain(o, placed) for o in offsets(k, max_gap))


def frequent(max_k: int, scale: int, threshold: float, max_gap: int = 0, placed: str = "p", n: str = "n") -> str:
    """Patterns up to max_k symbols whose total reaches the threshold; ``scale`` is what stands for certainty."""
    all_levels = " UNION ALL ".join(patterns(k, max_gap, placed) for k in range(1, max_k + 1))
    return f"SELECT f.pid, f.k, f.span, f.total FROM ({all_levels}) f, {n} WHERE f.total >= {threshold} * n.n * power({scale}, f.k)"


def with_tables(tables: Iterable[str], select: str) -> str:
    return "WITH " + ", ".join(tables) + " " + select
