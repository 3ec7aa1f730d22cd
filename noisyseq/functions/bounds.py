"""Chernoff-type bounds for the mean of a bounded variable, and labels by them."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Differences below this do not decide a comparison of floating-point sums.
TIE = 1e-12


def epsilon(spread: float, delta: float, n: int) -> float:
    """Half-width: the mean of n values within ``spread`` deviates further on one side with probability at most delta."""
    if not 0 < delta <= 1 or n < 1:
        raise ValueError("0 < delta <= 1 and n >= 1 are needed")
    return spread * math.sqrt(math.log(1 / delta) / (2 * n))


def epsilon_column(spread: Column, delta: float, n: int) -> Column:
    return spread * F.lit(math.sqrt(math.log(1 / delta) / (2 * n)))


def bernstein(spread: float, variance: float, delta: float, n: int) -> float:
    """Empirical Bernstein half-width, one-sided: follows the variance seen."""
    log = math.log(2 / delta)
    return math.sqrt(2 * variance * log / n) + 7 * spread * log / (3 * max(n - 1, 1))


def interval(mean: float, half: float) -> tuple[float, float]:
    return mean - half, mean + half


def finite_population(half: float, n: int, total: int) -> float:
    """Half-width for a sample of n drawn without replacement from ``total``."""
    return half * math.sqrt(max(0.0, 1 - (n - 1) / total)) if total else half


def sample_size(half: float, spread: float, delta: float) -> int:
    """Least n with ``epsilon`` at most ``half``."""
    return math.ceil(spread * spread * math.log(1 / delta) / (2 * half * half))


def tail(distance: float, spread: float, n: int) -> float:
    """Bound of the probability that the sample mean is off by more than ``distance`` on one side."""
    return math.exp(-2 * n * (distance / spread) ** 2) if spread > 0 else float(distance <= 0)


def missed_tail(distance: float, half: float, spread: float, n: int) -> float:
    """The same for a pattern ``distance`` over the threshold that is labelled infrequent: it also has to clear the half-width."""
    return tail(distance + half, spread, n)


def per_pattern_delta(delta: float, patterns: int, mode: str = "each") -> float:
    """delta for one pattern: as it is, or shared among all (``union``)."""
    return delta / max(patterns, 1) if mode == "union" else delta


def label(mean: float, threshold: float, half: float) -> str:
    """frequent, infrequent or, on the borders and between them, ambiguous."""
    if mean > threshold + half + TIE:
        return "frequent"
    if mean < threshold - half - TIE:
        return "infrequent"
    return "ambiguous"


def label_column(mean: Column, threshold: float, half: Column) -> Column:
    frequent = mean > F.lit(threshold) + half + F.lit(TIE)
    infrequent = mean < F.lit(threshold) - half - F.lit(TIE)
    return F.when(frequent, "frequent").when(infrequent, "infrequent").otherwise("ambiguous")
