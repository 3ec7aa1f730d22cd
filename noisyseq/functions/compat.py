"""Compatibility matrices: probability of a true symbol given an observed one, as sparse frames.

A frame has ``truth``, ``observed`` and ``p``; zero entries are absent and each observed
symbol's entries sum to 1. ``units`` beside or instead of ``p`` holds exact integers,
``p`` times a scale.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SCHEMA = "truth int, observed int, p double"
WILDCARD = 0
#: Bytes of one stored entry, as storage is reckoned.
ENTRY_BYTES = 4
#: Entries that are sent to the tasks at once, 12 bytes each; larger matrices go in blocks of true symbols.
MAX_BROADCAST_ENTRIES = 20_000_000


def draw(seed: int, sid: Column, pos: Column) -> Column:
    """A whole number from 0 to 2 ** 32 - 1 for each place of each sequence, which other engines can draw too."""
    text = F.concat_ws(":", F.lit(str(seed)), sid.cast("string"), pos.cast("string"))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def from_rows(spark: SparkSession, rows: Sequence[Sequence[float]]) -> DataFrame:
    """From a dense matrix: rows true, columns observed, symbols from 1."""
    found = [(t, o, float(p)) for t, row in enumerate(rows, 1) for o, p in enumerate(row, 1) if p]
    return spark.createDataFrame(found, SCHEMA)


def identity(spark: SparkSession, m: int) -> DataFrame:
    """No noise: match is support."""
    return spark.range(1, m + 1).select(F.col("id").cast("int").alias("truth"), F.col("id").cast("int").alias("observed"), F.lit(1.0).alias("p"))


def pairs(spark: SparkSession, m: int) -> DataFrame:
    """All (truth, observed); m * m rows made where they are used."""
    return spark.range(m * m).select((F.floor(F.col("id") / m) + 1).cast("int").alias("truth"), (F.col("id") % m + 1).cast("int").alias("observed"))


def uniform(spark: SparkSession, m: int) -> DataFrame:
    """Nothing but noise: every entry 1 / m."""
    return pairs(spark, m).withColumn("p", F.lit(1.0 / m))


def uniform_noise(spark: SparkSession, m: int, alpha: float) -> DataFrame:
    """A symbol stays with 1 - alpha, else becomes each other one alike."""
    if not 0 <= alpha <= 1:
        raise ValueError("alpha is a probability")
    off = alpha / (m - 1) if m > 1 else 0.0
    return pairs(spark, m).withColumn("p", F.when(F.col("truth") == F.col("observed"), 1 - alpha if m > 1 else 1.0).otherwise(off)).where("p > 0")


def neighbour(spark: SparkSession, m: int, alpha: float) -> DataFrame:
    """Confusion with the symbols beside: for quantised values, or letters in the order of keys."""
    near = spark.range(1, m + 1).select(F.col("id").cast("int").alias("observed"))
    spread = near.select("observed", F.explode(F.filter(F.array(F.col("observed") - 1, F.col("observed") + 1), lambda x: (x >= 1) & (x <= m))).alias("truth"))
    counts = spread.withColumn("n", F.count("*").over(Window.partitionBy("observed")))
    off = counts.select("truth", "observed", (F.lit(alpha) / F.col("n")).alias("p"))
    stay = near.select(F.col("observed").alias("truth"), "observed", F.lit(1 - alpha if m > 1 else 1.0).alias("p"))
    return stay.unionByName(off).where("p > 0")


def from_groups(symbols: DataFrame, alpha: float) -> DataFrame:
    """Confusion within groups: ``symbols`` has sym and grp; lone members of a group stay certain."""
    a, b = symbols.select(F.col("sym").alias("truth"), "grp"), symbols.select(F.col("sym").alias("observed"), "grp")
    sized = symbols.groupBy("grp").agg(F.count("*").alias("n"))
    p = F.when(F.col("n") == 1, 1.0).when(F.col("truth") == F.col("observed"), 1 - alpha).otherwise(F.lit(alpha) / (F.col("n") - 1))
    return a.join(b, "grp").join(sized, "grp").select("truth", "observed", p.alias("p")).where("p > 0")


def sparse_random(spark: SparkSession, m: int, density: float = 0.1, seed: int = 42, stay: float = 0.8) -> DataFrame:
    """Each symbol is compatible with a share ``density`` of the others, by a seeded hash of the pair."""
    chosen = (F.pmod(F.xxhash64(F.lit(seed), "truth", "observed"), F.lit(1_000_003)) < int(density * 1_000_003)) | (F.col("truth") == F.col("observed"))
    kept = pairs(spark, m).where(chosen)
    others = kept.groupBy("observed").agg((F.count("*") - 1).alias("n"))
    p = F.when(F.col("n") == 0, 1.0).when(F.col("truth") == F.col("observed"), stay).otherwise(F.lit(1 - stay) / F.col("n"))
    return kept.join(others, "observed").select("truth", "observed", p.alias("p"))


def posterior(channel: DataFrame, prior: DataFrame) -> DataFrame:
    """Bayes: ``channel`` (truth, observed, q: observed given true) and ``prior`` (sym, share) to true given observed."""
    joint = channel.join(prior, channel.truth == prior.sym).select("truth", "observed", (F.col("q") * F.col("share")).alias("joint"))
    total = Window.partitionBy("observed")
    return joint.withColumn("p", F.col("joint") / F.sum("joint").over(total)).where("p > 0").select("truth", "observed", "p")


def learn(labelled: DataFrame) -> DataFrame:
    """From observed pairs (truth, observed): relative frequencies of each observed symbol."""
    counts = labelled.groupBy("truth", "observed").agg(F.count("*").alias("n"))
    return counts.select("truth", "observed", (F.col("n") / F.sum("n").over(Window.partitionBy("observed"))).alias("p"))


def perturb(matrix: DataFrame, error: float, seed: int = 42) -> DataFrame:
    """A matrix in error: each column's diagonal goes up or down by the share ``error``, as likely, at most to 1; the rest of the column is rescaled."""
    up = draw(seed, F.col("observed"), F.lit(0)) % 2 == 0
    whole = Window.partitionBy("observed")
    on_diagonal = F.col("truth") == F.col("observed")
    moved = matrix.withColumn("diagonal", F.sum(F.when(on_diagonal, F.col("p")).otherwise(0.0)).over(whole))
    rest = F.lit(1.0) - F.col("diagonal")
    target = F.least(F.lit(1.0), F.when(up, F.col("diagonal") * (1 + error)).otherwise(F.col("diagonal") * (1 - error)))
    target = F.when(rest <= 1e-12, F.col("diagonal")).otherwise(target)
    p = F.when(on_diagonal, target).otherwise(F.col("p") * (1 - target) / F.when(rest <= 1e-12, 1.0).otherwise(rest))
    return moved.select("truth", "observed", p.alias("p")).where("p > 0")


def rescale_rows(matrix: DataFrame) -> DataFrame:
    """Each row by its maximum: a perfect occurrence scores 1. Columns then no longer sum to 1."""
    return matrix.select("truth", "observed", (F.col("p") / F.max("p").over(Window.partitionBy("truth"))).alias("p"))


def calibrated_threshold(t: float, k: Column | int, alpha: float, m: int) -> Column:
    """Expected match of a true k-pattern under uniform noise times ``t``: for filtering results, never for pruning."""
    return F.lit(t) * F.pow(F.lit((1 - alpha) ** 2 + alpha**2 / max(m - 1, 1)), k if isinstance(k, Column) else F.lit(k))


def validate(matrix: DataFrame, m: int | None = None, slack: float = 1e-9) -> DataFrame:
    """observed, problem: columns that do not sum to 1, entries outside [0, 1] or symbols outside 1..m; no rows for a good matrix."""
    sums = matrix.groupBy("observed").agg(F.sum("p").alias("total")).where(F.abs(F.col("total") - 1) > slack)
    odd = matrix.where((F.col("p") < 0) | (F.col("p") > 1 + slack))
    out = sums.select("observed", F.lit("column sum").alias("problem")).unionByName(odd.select("observed", F.lit("entry range").alias("problem")))
    if m is not None:
        out = out.unionByName(matrix.where(~F.col("truth").between(1, m) | ~F.col("observed").between(1, m)).select("observed", F.lit("unknown symbol").alias("problem")))
    return out.distinct()


def matrix_bytes(matrix: DataFrame) -> int:
    """Storage of the entries that are not zero."""
    return ENTRY_BYTES * matrix.where("p <> 0").count()


def units(matrix: DataFrame, scale: int) -> DataFrame:
    """Exact integers for exact sums: ``p`` times ``scale``."""
    return matrix.select("truth", "observed", F.round(F.col("p") * scale).cast("long").alias("units"))


class Table:
    """A matrix as arrays, true symbol by true symbol: for the driver and for tasks."""

    def __init__(self, truth: np.ndarray, observed: np.ndarray, p: np.ndarray):
        order = np.argsort(truth, kind="stable")
        self.symbols, starts = np.unique(truth[order], return_index=True)
        self.edges = np.append(starts, len(order))
        self.observed, self.p = observed[order].astype(np.int32), p[order]

    @classmethod
    def of(cls, entries: dict[tuple[int, int], float]) -> Table:
        keys = np.array(list(entries), np.int64).reshape(-1, 2)
        return cls(keys[:, 0], keys[:, 1], np.array(list(entries.values())))

    def __len__(self) -> int:
        return len(self.p)

    def truths(self) -> list[int]:
        return self.symbols.tolist()

    def row(self, truth: int) -> tuple[np.ndarray, np.ndarray]:
        """Observed symbols of a true one, and their entries."""
        i = int(np.searchsorted(self.symbols, truth))
        if i == len(self.symbols) or self.symbols[i] != truth:
            return self.observed[:0], self.p[:0]
        a, b = self.edges[i], self.edges[i + 1]
        return self.observed[a:b], self.p[a:b]

    def parts(self, patterns: Sequence[tuple[int, ...]]) -> Iterator[tuple[list, Table]]:
        """The patterns with what of the matrix they need: all of it."""
        yield list(patterns), self


class Blocks:
    """A matrix too large to be sent whole: it stays a frame, and batches of patterns get the rows of their symbols."""

    def __init__(self, matrix: DataFrame):
        self.matrix = matrix
        # a row for each symbol of the alphabet
        self.sizes = {r.truth: r.n for r in matrix.groupBy("truth").agg(F.count("*").alias("n")).collect()}

    def truths(self) -> list[int]:
        return sorted(self.sizes)

    def parts(self, patterns: Sequence[tuple[int, ...]]) -> Iterator[tuple[list, Table]]:
        """Patterns in groups whose symbols have MAX_BROADCAST_ENTRIES entries at most, one pattern at least."""
        held, symbols, size = [], set(), 0
        for p in sorted(patterns):
            new = {s for s in p if s} - symbols
            more = sum(self.sizes.get(s, 0) for s in new)
            if held and size + more > MAX_BROADCAST_ENTRIES:
                yield held, self.rows(symbols)
                held, symbols, size = [], set(), 0
                new = {s for s in p if s}
                more = sum(self.sizes.get(s, 0) for s in new)
            held.append(p)
            symbols |= new
            size += more
        if held:
            yield held, self.rows(symbols)

    def rows(self, symbols: set[int]) -> Table:
        return collected(self.matrix.where(F.col("truth").isin(sorted(symbols))))


def collected(matrix: DataFrame) -> Table:
    found = matrix.select("truth", "observed", "p").toArrow()
    return Table(*(found.column(c).to_numpy() for c in ("truth", "observed", "p")))


def source(matrix: DataFrame | dict | Table | Blocks) -> Table | Blocks:
    """What miners read a matrix from, by its size."""
    if isinstance(matrix, dict):
        return Table.of(matrix)
    if isinstance(matrix, Table | Blocks):
        return matrix
    return Blocks(matrix) if matrix.count() > MAX_BROADCAST_ENTRIES else collected(matrix)


def entries(matrix: DataFrame) -> dict[tuple[int, int], float]:
    """A small matrix as (truth, observed) -> p on the driver."""
    own = source(matrix)
    if isinstance(own, Blocks):
        raise ValueError("the matrix is too large for a dictionary; miners and match.totals take it as a frame")
    return {(t, o): p for t in own.truths() for o, p in zip(*(x.tolist() for x in own.row(t)), strict=True)}


def lookup(matrix: DataFrame, asked: DataFrame) -> DataFrame:
    """``p`` of each row of ``asked`` (truth, observed): 1 for the wildcard, 0 where no entry stands."""
    joined = asked.join(matrix, ["truth", "observed"], "left")
    return joined.withColumn("p", F.when(F.col("truth") == WILDCARD, 1.0).otherwise(F.coalesce("p", F.lit(0.0))))
