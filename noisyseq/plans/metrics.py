"""Measures of accuracy, of search effort and of errors, as rows."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from noisyseq.functions import lattice
from noisyseq.functions.lattice import Pattern
from noisyseq.operators.phase2 import Labels


def ratio(part: int, whole: int) -> float:
    """part / whole; nothing of nothing is all of it."""
    return part / whole if whole else 1.0


def accuracy(found: Iterable, reference: Iterable) -> float:
    """Share of what was found that is right."""
    own = set(found)
    return ratio(len(own & set(reference)), len(own))


def completeness(found: Iterable, reference: Iterable) -> float:
    """Share of what is right that was found."""
    own = set(reference)
    return ratio(len(own & set(found)), len(own))


def concealed(found: Iterable, reference: Iterable) -> float:
    """Share of the reference that noise hides."""
    return 1.0 - completeness(found, reference)


def agreement(found: DataFrame, reference: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """found, reference, common, accuracy, completeness of pattern frames, for each value of ``by``: one equi-join on pid."""
    keys = ["pid", *by]
    both = found.select(*keys).distinct().withColumn("f", F.lit(1)).join(reference.select(*keys).distinct().withColumn("r", F.lit(1)), keys, "full_outer")
    sums = [F.coalesce(F.sum(x), F.lit(0)) for x in ("f", "r")] + [F.coalesce(F.sum(F.col("f") * F.col("r")), F.lit(0))]
    out = (both.groupBy(*by) if by else both.groupBy()).agg(*(s.cast("long").alias(n) for s, n in zip(sums, ("found", "reference", "common"), strict=True)))
    share = lambda whole: F.when(F.col(whole) == 0, 1.0).otherwise(F.col("common") / F.col(whole))
    return out.withColumn("accuracy", share("found")).withColumn("completeness", share("reference"))


def candidates_per_level(levels: dict[int, int], spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(sorted(levels.items()), "k int, candidates long")


def ambiguous(labels: Labels) -> int:
    return len(labels.of("ambiguous"))


def average_spread(labels: Labels) -> dict[int, float]:
    """Mean spread of the candidates by number of symbols."""
    total, n = Counter(), Counter()
    for p, r in labels.spread.items():
        total[lattice.size(p)] += r
        n[lattice.size(p)] += 1
    return {k: total[k] / n[k] for k in n}


def ambiguous_ratio(restricted: Labels, unit: Labels) -> dict[int, float]:
    """Ambiguous patterns with one spread for each with another, by number of symbols."""
    a, b = (Counter(map(lattice.size, x.of("ambiguous"))) for x in (restricted, unit))
    return {k: a[k] / b[k] for k in b if b[k]}


def error_rate(labels: Labels, truth: dict[Pattern, float], threshold: float) -> dict[str, float]:
    """Mislabelled patterns for each truly frequent one: false frequent, false infrequent, both."""
    frequent = {p for p, x in truth.items() if x >= threshold}
    false_frequent = len(labels.of("frequent") - frequent)
    false_infrequent = len({p for p in frequent if labels.label.get(p, "infrequent") == "infrequent"})
    n = max(len(frequent), 1)
    return {"false_frequent": false_frequent / n, "false_infrequent": false_infrequent / n, "error_rate": (false_frequent + false_infrequent) / n}


def missed_histogram(found: Iterable[Pattern], truth: dict[Pattern, float], threshold: float, width: float = 0.05) -> dict[int, int]:
    """How far above the threshold missed patterns lie: counts by steps of ``width``, as shares of it."""
    own = set(found)
    return dict(Counter(int((x - threshold) / threshold / width) for p, x in truth.items() if x >= threshold and p not in own))


def level_decay(match: dict[Pattern, float | None]) -> dict[int, float]:
    """Mean match of a level for each of the level below."""
    total, n = Counter(), Counter()
    for p, x in match.items():
        if x is not None:
            total[lattice.size(p)] += x
            n[lattice.size(p)] += 1
    mean = {k: total[k] / n[k] for k in n}
    return {k: mean[k] / mean[k - 1] for k in mean if mean.get(k - 1)}


def border_gap(estimated: Iterable[Pattern], final: Iterable[Pattern]) -> int:
    """Levels between the top of the border by the sample and the final one."""
    return max(map(lattice.size, final), default=0) - max(map(lattice.size, estimated), default=0)
